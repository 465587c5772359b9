"""Joins that Spark has no operator for."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def asof(left: DataFrame, right: DataFrame, by: list[str], at: str, right_at: str, columns: list[str]) -> DataFrame:
    """left with columns of the latest right row not after it, per key. One shuffle: both sides in one ordered stream, the last seen value carried on.

    At equal times the right row comes first; of several the one with the largest values. Rows without one get nulls.
    """
    packed = right.select(*by, F.col(right_at).alias("_at"), F.lit(0).alias("_side"), F.struct(*columns).alias("_right"), F.lit(None).cast(left.select(F.struct(*left.columns)).schema[0].dataType).alias("_left"))
    own = left.select(*by, F.col(at).alias("_at"), F.lit(1).alias("_side"), F.lit(None).cast(packed.schema["_right"].dataType).alias("_right"), F.struct(*left.columns).alias("_left"))
    w = Window.partitionBy(*by).orderBy("_at", "_side", "_right").rowsBetween(Window.unboundedPreceding, 0)
    seen = packed.unionByName(own).withColumn("_seen", F.last("_right", ignorenulls=True).over(w)).where("_side = 1")
    return seen.select("_left.*", *[F.col(f"_seen.{c}").alias(c) for c in columns])


def band(left: DataFrame, right: DataFrame, key: str, right_key: str, reach: int) -> DataFrame:
    """Pairs whose keys differ by at most reach: bins of that width, each right row in its bin and both neighbours, then the exact check."""
    a = left.withColumn("_bin", F.floor(F.col(key) / max(1, reach)))
    b = right.withColumn("_bin", F.explode(F.expr(f"array(floor({right_key} / {max(1, reach)}) - 1, floor({right_key} / {max(1, reach)}), floor({right_key} / {max(1, reach)}) + 1)")))
    return a.join(b, "_bin").where(F.abs(F.col(key) - F.col(right_key)) <= reach).drop("_bin")


def salted(big: DataFrame, small: DataFrame, keys: list[str], salts: int) -> DataFrame:
    """Inner join for a hot key where the small side can't be broadcast: big rows are dealt over salts, small rows repeated for each."""
    a = big.withColumn("_salt", F.pmod(F.xxhash64(*big.columns), F.lit(salts)).cast("int"))
    b = small.withColumn("_salt", F.explode(F.expr(f"sequence(0, {salts - 1})")))
    return a.join(b, [*keys, "_salt"]).drop("_salt")
