"""Arrow functions, a table function and SQL functions that the operators and users can call."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F


def rank_function(constants: list, op: str):
    """An Arrow function: how many of the values a value meets; all are integers, floats (NaN is the largest) or strings.

    Values are not null. The array travels with the function once per task.
    """
    import numpy as np

    kind = "int64" if isinstance(constants[0], int) else "float64" if isinstance(constants[0], float) else object
    values = np.sort(np.array(constants, dtype=kind))

    @F.pandas_udf("int")
    def rank(v: pd.Series) -> pd.Series:
        x, n = v.to_numpy(dtype=kind), len(values)
        if op in (">", ">="):
            found = np.searchsorted(values, x, side="left" if op == ">" else "right")
        else:
            found = n - np.searchsorted(values, x, side="right" if op == "<" else "left")
        return pd.Series(np.asarray(found).astype("int32"))

    return rank


def bloom_guard(values: list, attr: Column, *, bits_per_value: int = 16) -> Column:
    """Membership as a bit table with no false negatives; an exact check has to stand above it."""
    n = max(64, 1 << (bits_per_value * max(1, len(values)) - 1).bit_length())
    spark = SparkSession.active()
    kind = "long" if all(isinstance(v, int) for v in values) else "string"
    hashed = spark.createDataFrame([(v,) for v in values], f"v {kind}").select(F.pmod(F.xxhash64(F.col("v").cast("string")), F.lit(n)).alias("h"))
    places = sorted({r[0] for r in hashed.collect()})  # as many as constants
    words: dict[int, int] = {}
    for p in places:
        words[p >> 6] = words.get(p >> 6, 0) | 1 << (p & 63)
    table = F.array(*[F.lit(w - (1 << 64) if w >> 63 else w).cast("long") for w in (words.get(k, 0) for k in range(n >> 6))])
    h = F.pmod(F.xxhash64(attr.cast("string")), F.lit(n))
    word = F.get(table, F.shiftright(h, 6).cast("int"))
    return attr.isNotNull() & (F.expr("1L") == F.call_function("shiftright", word, F.pmod(h, F.lit(64)).cast("int")).bitwiseAND(F.lit(1).cast("long")))


def register_sql(spark: SparkSession) -> None:
    """yao_pages(pages, touched): pages that hold so many tuples of a file."""
    spark.sql("create or replace temporary function yao_pages(m double, k double) returns double return case when m <= 0 or k <= 0 then 0.0d when m <= 1 then m else m * (1 - power(1 - 1 / m, k)) end")


def yao_pages(m: Column, k: Column) -> Column:
    return F.when((m <= 0) | (k <= 0), F.lit(0.0)).when(m <= 1, m).otherwise(m * (1 - F.pow(1 - 1 / m, k)))


def signed_checksum(df: DataFrame, weight: str = "_w") -> DataFrame:
    """The checksum of operators.delta as a grouped Arrow aggregate, over hashes that the JVM has made."""
    own = sorted(c for c in df.columns if c != weight)

    @F.pandas_udf("long")
    def folded(h: pd.Series, w: pd.Series) -> int:
        total = int((h.astype("int64").to_numpy(copy=True).view("uint64") * w.astype("int64").to_numpy().view("uint64")).sum() & 0xFFFFFFFFFFFFFFFF)
        return total - (1 << 64) if total >> 63 else total

    hashed = df.select(F.xxhash64(*[F.coalesce(F.col(c).cast("string"), F.lit("\0null")) for c in own]).alias("h"), F.col(weight).alias("w"))
    parts = hashed.withColumn("part", F.pmod("h", F.lit(64))).groupBy("part").agg(folded("h", "w").alias("c"))
    return parts.agg(F.bit_xor("c").alias("c"))


def split_rows(constants: list[tuple[int, int]], op: str):
    """A Python table function: for a value a row per constant that it meets."""
    ordered = sorted(constants, key=lambda r: r[1])

    @F.udtf(returnType="const_id int")
    class Split:
        def eval(self, value: int):
            if value is None:
                return
            for i, c in ordered:
                if {">": value > c, "<": value < c, ">=": value >= c, "<=": value <= c, "=": value == c}[op]:
                    yield (i,)

    return Split
