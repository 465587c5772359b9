"""Structured Streaming around the engine: a micro-batch is an update event."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..operators import match
from ..operators.delta import WEIGHT, apply_join, signed
from ..operators.match import Constants
from ..sources.scratch import scratch


def source(spark: SparkSession, path: str, schema: T.StructType, *, files_per_batch: int = 1, only: str | None = None) -> DataFrame:
    """New Parquet files under path, in batches of so many files."""
    reader = spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_batch)
    return (reader.option("pathGlobFilter", only) if only else reader).parquet(path)


def arrivals(rows: DataFrame, at: str, *, files: int = 8) -> tuple[str, int]:
    """A new folder of rows for source, in files by ranges of at that count as written in that order, and files per batch.

    Where ranges are dealt to more files than asked for, a batch has several.

    So a table stored in any way and order comes in several batches, none of them late for a watermark.
    """
    spark = rows.sparkSession
    path = scratch(spark, "arrivals")
    rows.repartitionByRange(files, at).sortWithinPartitions(at).write.parquet(path)
    folder = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    fs = folder.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration())
    made = lambda: sorted((f for f in fs.listStatus(folder) if f.getPath().getName().startswith("part-")), key=lambda f: f.getPath().getName())
    first = min((f.getModificationTime() for f in made()), default=0) - 1000 * files
    for k, f in enumerate(made()):
        fs.setTimes(f.getPath(), first + 1000 * k, -1)
    times = [f.getModificationTime() for f in made()]
    if times != sorted(set(times)):
        raise RuntimeError(f"the store of {path} keeps no file times: batches would come in another order")
    return path, max(1, -(-len(times) // files))


def run_to_end(stream: DataFrame, each: Callable[[DataFrame, int], None], checkpoint: str) -> None:
    """All that is there now, batch by batch. A batch that is repeated after a failure has its old number."""
    q = stream.writeStream.foreachBatch(each).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
    q.awaitTermination()


def feed_engine(engine, source_name: str, stream: DataFrame, checkpoint: str, *, interval: str | None = None):
    """Each micro-batch becomes a change event of the source, with the batch number as its id: a repeated batch is passed over.

    The registry is read at the start of every batch, so queries can come and go in between. Without a weight column rows are inserts.
    """

    def each(batch: DataFrame, number: int) -> None:
        delta = batch if WEIGHT in batch.columns else signed(batch)
        engine.on_change(source_name, delta, f"{source_name}-{number}", mark=(source_name, number))

    writer = stream.writeStream.foreachBatch(each).option("checkpointLocation", checkpoint)
    q = (writer.trigger(processingTime=interval) if interval else writer.trigger(availableNow=True)).start()
    if interval is None:
        q.awaitTermination()
    return q


def select_first_stream(stream: DataFrame, s: DataFrame, c: Constants, keys: list[str]) -> DataFrame:
    """Inserts of R against a static S, constants first: stateless, append mode."""
    return apply_join(match.match_constants(signed(stream), c), s, keys)


def join_first_stream(stream: DataFrame, s: DataFrame, c: Constants, keys: list[str], *, guard: bool = False) -> DataFrame:
    """The same with the shared join below the constants."""
    return match.match_constants(apply_join(match.guarded(signed(stream), c) if guard else signed(stream), s, keys), c)


def joined_logs(left: DataFrame, right: DataFrame, keys: list[str], left_at: str, right_at: str, reach: str) -> DataFrame:
    """Two streams of signed rows joined on keys and times within reach: symmetric hash join with bounded state; weights multiply.

    Spark joins streams on equal keys only; a comparison belongs to constants, which are static.
    """
    if not keys:
        raise ValueError("two streams need a key to join on: meet a comparison with static constants instead")
    a = left.withWatermark(left_at, reach).withColumnRenamed(WEIGHT, "_lw").alias("a")
    b = right.withWatermark(right_at, reach).withColumnRenamed(WEIGHT, "_rw").alias("b")
    on = F.expr(" and ".join([*(f"a.{k} = b.{k}" for k in keys), f"b.{right_at} between a.{left_at} - interval {reach} and a.{left_at} + interval {reach}"]))
    kept = [F.col(f"b.{c}") for c in right.columns if c not in (*keys, WEIGHT)]
    own = [F.col(f"a.{c}") for c in left.columns if c != WEIGHT]
    return a.join(b, on).select(*own, *kept, (F.col("_lw") * F.col("_rw")).alias(WEIGHT))


def windowed(results: DataFrame, at: str, keys: list[str], value: str, *, length: str = "1 day", slide: str | None = None, late: str = "1 hour") -> DataFrame:
    """Counts and sums per window and keys. Rows later than the watermark are dropped; only this operator needs event time."""
    w = F.window(at, length, slide) if slide else F.window(at, length)
    return results.withWatermark(at, late).groupBy(w, *keys).agg(F.count("*").alias("cnt"), F.sum(value).alias("total")).select(F.col("window.start").alias("start"), *keys, "cnt", "total")


def late_rows(q) -> int:
    """Rows that a finished or running query has dropped behind its watermark, by its progress reports."""
    return sum(o["numRowsDroppedByWatermark"] for p in q.recentProgress for o in p["stateOperators"])


def sessions(rows: DataFrame, at: str, keys: list[str], gap: str, *, late: str = "1 hour") -> DataFrame:
    return rows.withWatermark(at, late).groupBy(F.session_window(at, gap).alias("w"), *keys).agg(F.count("*").alias("cnt")).select(F.col("w.start").alias("start"), F.col("w.end").alias("end"), *keys, "cnt")


def without_replays(rows: DataFrame, key: str, at: str, *, late: str = "1 day") -> DataFrame:
    return rows.withWatermark(at, late).dropDuplicatesWithinWatermark([key])


def upserts_to_changes(stream: DataFrame, key: str, columns: list[str]) -> DataFrame:
    """A stream of new versions of keyed rows as signed rows: the version before goes as -1, the new one comes as +1. State: the last version per key."""
    own = [key, *columns]
    kinds = ", ".join(f"{c} {stream.schema[c].dataType.simpleString()}" for c in own)
    state = ", ".join(f"{c} {stream.schema[c].dataType.simpleString()}" for c in columns)

    def step(k: tuple, frames: Iterator[pd.DataFrame], held) -> Iterator[pd.DataFrame]:
        rows = []
        last = held.get if held.exists else None
        for f in frames:
            for values in f[columns].itertuples(index=False, name=None):
                if last is not None:
                    rows.append((*k, *last, -1))
                rows.append((*k, *values, 1))
                last = values
        held.update(last)
        yield pd.DataFrame(rows, columns=[*own, WEIGHT])

    return stream.select(*own).groupBy(key).applyInPandasWithState(step, f"{kinds}, {WEIGHT} int", state, "append", "NoTimeout")


def to_table(stream: DataFrame, tag: str, *, mode: str = "append") -> DataFrame:
    """A stream run over all that is there, and its rows read back from the shared folder: in complete mode those of the last batch."""
    spark = stream.sparkSession
    path, schema = scratch(spark, tag), stream.schema
    numbers: list[int] = []

    def each(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{path}/batch={number}")  # a repeated batch replaces itself
        numbers.append(number)

    q = stream.writeStream.outputMode(mode).foreachBatch(each).option("checkpointLocation", scratch(spark, f"{tag}-state")).trigger(availableNow=True).start()
    q.awaitTermination()
    if mode == "complete" and numbers:
        return spark.read.schema(schema).parquet(f"{path}/batch={max(numbers)}")
    return spark.read.schema(schema).option("basePath", path).parquet(f"{path}/batch=*") if q.recentProgress else spark.createDataFrame([], schema)
