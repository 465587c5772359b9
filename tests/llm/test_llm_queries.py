"""Queries with SQL against DuckDB, and the shapes of the others."""

import pytest
from sqlcheck import connection, same

from standing.llm.queries import ORACLE_SQL, QUERIES


@pytest.mark.parametrize("name", sorted(ORACLE_SQL))
def test_rows_equal_the_sql(spark, sf_dir, name):
    same(QUERIES[name](spark, sf_dir), connection(sf_dir), ORACLE_SQL[name])


CONTRACT = {
    "op1_warc": ["page_id", "payload_bytes", "payload_digest", "record_type", "refers_to"], "op2_html_text": ["page_id", "url", "text", "n_chars"], "op3_simhash": ["doc_id", "fingerprint", "component_id"],
    "op4_secrets": ["doc_id", "n_assign", "n_access", "n_hex", "base_sha256", "spans"], "op6_quality_lines": ["doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept"],
    "op7_decontamination": ["doc_id", "n_words", "n_hit", "n_items", "items_sha256", "contaminated"], "op9_packing": ["doc_id", "piece", "start", "length", "ids_crc32", "sequence_id", "offset"], "op10_quality_rules": ["doc_id", "held_out", "score", "predicted"],
}


@pytest.mark.parametrize("name", sorted(CONTRACT))
def test_columns(spark, sf_dir, name):
    assert set(CONTRACT[name]) <= set(QUERIES[name](spark, sf_dir).columns)
