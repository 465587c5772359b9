"""Helpers that the operators of this subpackage share: shared storage, table access, hashing of words."""

from __future__ import annotations

import ctypes
import functools
import io
import os
import uuid
import zipfile
from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..sources.scratch import drop_at_end, scratch, shared_dir, stored

PACKAGE = __name__.split(".")[0]


def ship_package(spark: SparkSession) -> None:
    """Give executors this package's sources, so that a cluster needs no installation of it."""
    sc = spark.sparkContext
    if getattr(sc, "_shipped_package", None) == PACKAGE:
        return
    root = os.path.dirname(os.path.dirname(os.path.abspath(__file__)))
    made = io.BytesIO()
    with zipfile.ZipFile(made, "w") as z:
        for folder, _, names in sorted(os.walk(root)):
            for name in sorted(names):
                if name.endswith(".py"):
                    path = os.path.join(folder, name)
                    z.write(path, os.path.join(PACKAGE, os.path.relpath(path, root)))
    path = f"{shared_dir(spark)}/{PACKAGE}-{uuid.uuid4().hex}.zip"
    there = sc._jvm.org.apache.hadoop.fs.Path(path)
    out = there.getFileSystem(sc._jsc.hadoopConfiguration()).create(there)
    out.write(bytearray(made.getvalue()))
    out.close()
    drop_at_end(spark, path)
    sc.addPyFile(path)
    sc._shipped_package = PACKAGE


def work_path(spark: SparkSession, tag: str) -> str:
    return scratch(spark, tag)


def remove(spark: SparkSession, path: str) -> None:
    """Delete a work table of ours once nothing reads it any more."""
    jvm = spark.sparkContext._jvm
    p = jvm.org.apache.hadoop.fs.Path(path)
    p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(p, True)


def written(df: DataFrame, tag: str) -> DataFrame:
    """df as a Parquet table in the shared folder, read again: cuts lineage, survives lost executors."""
    return stored(df, tag)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def dealt_join(rows: DataFrame, names: DataFrame, keys: list[str], named: list[str], *, count: str, by: str, share: int = 1000, salts: int = 64) -> DataFrame:
    """rows left-joined with names, which has one row per key and in `count` how many of rows have that key.

    Keys that hold more than a 1/share of all of them, fewer than share keys by that, are dealt over salts tasks by a
    hash of the column by and their names repeated for each; so a key of any number of rows makes no long task.
    names should be a stored table: Spark broadcasts it if its size is below the session's limit. Null keys match
    null keys. named are the columns of names that come along.
    """
    total = names.agg(F.sum(count)).first()[0] or 0
    hot = names.where(F.col(count) > total / share).select(*[F.col(k).alias(f"_hot_{i}") for i, k in enumerate(keys)], F.lit(True).alias("_is_hot"))
    alike = [rows[k].eqNullSafe(hot[f"_hot_{i}"]) for i, k in enumerate(keys)]
    marked = rows.join(F.broadcast(hot), alike, "left").drop(*[f"_hot_{i}" for i in range(len(keys))])
    marked = marked.withColumn("_salt", F.when(F.col("_is_hot"), F.pmod(F.xxhash64(by), F.lit(salts))).otherwise(0).cast("int")).drop("_is_hot")
    many = F.when(F.col(count) > total / share, F.sequence(F.lit(0), F.lit(salts - 1))).otherwise(F.array(F.lit(0)))
    side = names.select(*[F.col(k).alias(f"_key_{i}") for i, k in enumerate(keys)], *named, F.explode(many).alias("_of"))
    met = [marked[k].eqNullSafe(side[f"_key_{i}"]) for i, k in enumerate(keys)]
    return marked.join(side, [*met, marked["_salt"] == side["_of"]], "left").drop("_salt", "_of", *[f"_key_{i}" for i in range(len(keys))])


def utf8(text: str | None) -> bytes:
    return b"" if text is None else text.encode("utf-8", "surrogatepass")


def give_back() -> None:
    """Return memory that is free to the system, as far as the allocators here can."""
    pa.default_memory_pool().release_unused()
    if trim := getattr(ctypes.CDLL(None), "malloc_trim", None):  # glibc
        trim(0)


def giving_back(run: Callable[[Iterator], Iterator]) -> Callable[[Iterator], Iterator]:
    """run, a function of a partition's batches, with give_back at its end: Python workers live on and would keep what their largest batch took."""

    @functools.wraps(run)
    def ran(batches):
        yield from run(batches)
        give_back()

    return ran
