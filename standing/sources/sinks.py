"""Results of events: one relation by constant, and fan-out to queries only on delivery."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def write_results(results: DataFrame, path: str, event_id: str, *, partitioned: bool = False) -> None:
    """Results of one event under path/event=...; writing an event again replaces it. partitioned lays constants in folders, for few constants only."""
    w = results.write.mode("overwrite")
    if partitioned:
        w = w.partitionBy("const_id")
    w.parquet(f"{path}/event={event_id}")


def read_results(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.option("basePath", path).option("mergeSchema", "true").parquet(f"{path}/event=*")


def deliver(results: DataFrame, subscriptions: list[tuple[str, int]]) -> DataFrame:
    """A row per query and result row: the subscription relation joined in. It grows with the queries; Spark broadcasts it only if its size is below the session's limit."""
    subs = results.sparkSession.createDataFrame(subscriptions, "query_id string, const_id int")
    return results.join(subs, "const_id")


def drain(df: DataFrame) -> None:
    """Run a plan to its end and keep nothing."""
    df.write.format("noop").mode("overwrite").save()
