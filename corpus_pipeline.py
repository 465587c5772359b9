"""A training-data pipeline over documents: each stage works on all that the one before it kept.

STAGES are (name, function) pairs; a function takes (spark, docs, sf_dir) and returns a DataFrame, which run()
writes as Parquet and reads again as the next one's docs. All stages but the last return the columns of docs.
Null and empty texts pass the filters as they are (of empty ones, which share fingerprint zero, one stays);
extra columns travel along; of repeated rows the near-duplicate stage keeps one.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from standing.llm import contamination, packing, secrets, simhash, toxicity
from standing.llm.common import table, written


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the classifier chain finds toxic go. It is trained on the labelled documents of the input tables."""
    chain = toxicity.train(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))
    return toxicity.classify(docs, chain, keep_columns=True)


def without(docs: DataFrame, ids: DataFrame, tag: str) -> DataFrame:
    """docs less the rows whose doc_id is in the one column of ids. That is stored first: as a table of known size it is broadcast only below Spark's limit, and texts are shuffled only beyond it."""
    gone = written(ids.toDF("_gone").distinct(), tag)
    return docs.join(gone, docs["doc_id"] == gone["_gone"], "left_anti")


def drop_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each group of near-duplicates the document with the smallest doc_id stays; rows without a doc_id stay too, and of rows that share a doc_id equal ones become one."""
    groups = simhash.near_duplicates(docs)
    kept = without(docs, groups.where("doc_id <> component_id").select("doc_id"), "copies")
    repeated = written(groups.where("doc_id = component_id").groupBy("doc_id").count().where("count > 1").select(F.col("doc_id").alias("_often")), "repeated")
    if repeated.isEmpty():
        return kept
    often = kept["doc_id"] == repeated["_often"]
    return kept.join(repeated, often, "left_anti").unionByName(kept.join(repeated, often, "left_semi").dropDuplicates())


def drop_contaminated(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents with a window of a benchmark item go."""
    found = contamination.decontaminate(docs, table(spark, sf_dir, "benchmark"))
    return without(docs, found.where("contaminated").select("doc_id"), "contaminated")


def mask_secrets(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Secrets are masked in the text, and n_chars follows."""
    return secrets.masked(docs)


def pack_sequences(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token sequences of all documents left."""
    return packing.pack_documents(docs)


STAGES: list[tuple[str, Callable[[SparkSession, DataFrame, str], DataFrame]]] = [
    ("toxicity", drop_toxic),
    ("near_duplicates", drop_near_duplicates),
    ("decontamination", drop_contaminated),
    ("secrets", mask_secrets),
    ("packing", pack_sequences),
]

#: No SQL expresses tokenizers and trained models; tests hold the stages against brute-force versions.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages, one after another, over the documents of sf_dir."""
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = written(stage(spark, docs, sf_dir), f"stage-{name}")
    return STAGES[-1][1](spark, docs, sf_dir)
