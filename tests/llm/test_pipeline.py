"""Each stage against a plain version, and the whole."""

import corpus_pipeline as P
import pytest
from fixtures import documents, odd_texts
from pyspark.sql import functions as F

from standing.llm import secrets, simhash
from standing.llm.common import written

SF = "/root/testdata/sf0.001"


def test_names_and_order():
    assert [n for n, _ in P.STAGES] == ["toxicity", "near_duplicates", "decontamination", "secrets", "packing"]


def test_stages_one_after_another(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    columns, sizes = docs.columns, [docs.count()]
    for name, stage in P.STAGES:
        before, docs = docs, written(stage(spark, docs, SF), f"test-{name}")
        if name != "packing":
            assert docs.columns == columns
            sizes.append(docs.count())
        if name == "near_duplicates":
            groups = {r["doc_id"]: r["component_id"] for r in simhash.near_duplicates(before).collect()}
            assert {r["doc_id"] for r in docs.collect()} == set(groups.values())
        if name == "secrets":
            old = {r["doc_id"]: r["text"] for r in before.collect()}
            for r in docs.collect():
                spans = secrets.scan([old[r["doc_id"]]])[0]
                assert r["text"] == (secrets.redact(old[r["doc_id"]], spans) if spans else old[r["doc_id"]]) and (not spans or r["n_chars"] == len(r["text"]))
        if name == "packing":
            assert {r["doc_id"] for r in docs.collect()} == {r["doc_id"] for r in before.collect()}
    assert sizes == sorted(sizes, reverse=True) and sizes[-1] > 0.5 * sizes[0]
    whole = P.run(spark, SF)
    assert whole.count() == docs.count()


@pytest.mark.parametrize("rows", [odd_texts(), []], ids=["odd", "none"])
def test_awkward_documents(spark, rows):
    docs = documents(spark, rows)
    for name, stage in P.STAGES:
        docs = written(stage(spark, docs, SF), f"odd-{name}")
    assert docs.count() >= (1 if rows else 0)


def test_one_of_each_group_stays(spark):
    text = "one two three four five six seven eight"
    docs = documents(spark, [text, text, text, "other words stand in here, quite different", text], [5, 3, 3, 9, None])
    kept = P.drop_near_duplicates(spark, docs, SF).collect()
    assert sorted(str(r["doc_id"]) for r in kept) == ["3", "9", "None"]


def test_columns_of_clashing_names_travel_along(spark):
    docs = documents(spark)
    for c in ("fingerprint", "component_id", "_gone", "_often", "_clean", "h1", "h2", "contaminated", "n_hit", "is_toxic", "print", "_salt", "_of"):
        docs = docs.withColumn(c, F.concat(F.lit(f"{c} "), F.coalesce(F.col("doc_id").cast("string"), F.lit("-"))))
    columns, before = docs.columns, {r["doc_id"]: r for r in docs.collect()}
    for name, stage in P.STAGES:
        docs = written(stage(spark, docs, SF), f"clash-{name}")
        if name != "packing":
            assert docs.columns == columns
            kept = docs.collect()
            assert kept and all(r[c] == before[r["doc_id"]][c] for r in kept for c in columns[5:])
