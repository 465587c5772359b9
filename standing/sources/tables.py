"""Scans of files and tables, snapshots of a source, and scans that several plans share."""

from __future__ import annotations

from collections.abc import Iterator
from contextlib import contextmanager

from pyspark import StorageLevel
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def files(spark: SparkSession, path: str, fmt: str, schema: T.StructType | str, **options) -> DataFrame:
    """JSON, CSV, ORC or text files with a declared schema, so that nothing is read to infer one."""
    return spark.read.format(fmt).schema(schema).options(**options).load(path)


def xml(spark: SparkSession, path: str, row_tag: str, schema: T.StructType | str) -> DataFrame:
    """Documents of repeated elements; broken ones fail the read."""
    return spark.read.format("xml").option("rowTag", row_tag).option("mode", "FAILFAST").schema(schema).load(path)


def write_xml(df: DataFrame, path: str, root_tag: str, row_tag: str) -> None:
    df.write.format("xml").option("rootTag", root_tag).option("rowTag", row_tag).mode("overwrite").save(path)


@contextmanager
def shared(*frames: DataFrame) -> Iterator[tuple[DataFrame, ...]]:
    """Keep frames for one event, during which several plans read them; memory first, then disk."""
    kept = [f.persist(StorageLevel.MEMORY_AND_DISK) for f in frames]
    try:
        yield tuple(kept)
    finally:
        for f in kept:
            f.unpersist()


def checked_schema(df: DataFrame, expected: T.StructType) -> DataFrame:
    """df, if its columns are those of a registered source; a ValueError otherwise."""
    own, want = [(f.name, f.dataType) for f in df.schema], [(f.name, f.dataType) for f in expected]
    if own != want:
        raise ValueError(f"a change batch has columns {own}, its source has {want}")
    return df


# The pairs of sources of the experiments.


def quotes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """R of the main pair: orders as quotes with a price in cents and one of 500 segments."""
    return table(spark, sf_dir, "orders").select(
        F.col("o_orderkey").alias("order_id"), F.round(F.col("o_totalprice") * 100).cast("long").alias("price_cents"), F.pmod("o_custkey", F.lit(500)).cast("int").alias("segment"), F.col("o_orderstatus").alias("status")
    )


def profiles(spark: SparkSession, sf_dir: str) -> DataFrame:
    """S of the main pair: a row per order that has lines."""
    return table(spark, sf_dir, "lineitem").groupBy(F.col("l_orderkey").alias("order_id")).agg(F.count("*").alias("n_lines"), F.sum(F.col("l_quantity").cast("long")).alias("qty"))


def lines(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A bag: repeated join keys, and rows that can be equal."""
    return table(spark, sf_dir, "lineitem").select(F.col("l_orderkey").alias("order_id"), F.col("l_suppkey").alias("supp_id"), F.round(F.col("l_extendedprice") * 100).cast("long").alias("price_cents"), F.col("l_quantity").cast("long").alias("qty"))


def ticks(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The stream side: events with a value in cents and the number in their properties."""
    return table(spark, sf_dir, "events").select(
        "event_id", "ts", F.col("user_id").alias("cust_id"), "event_type", F.round(F.col("value") * 100).cast("long").alias("value_cents"), F.get_json_object("props", "$.k").cast("int").alias("k")
    )
