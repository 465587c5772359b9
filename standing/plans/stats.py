"""Measured parameters: selectivities of predicates and joins, and how many upper groups an event fires."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..operators import match
from ..operators.match import Constants


def selectivities(df: DataFrame, c: Constants) -> DataFrame:
    """(const_id, matched, total) of all constants, from one histogram of ranks or values and a running sum: one pass, no row doubled."""
    if c.op == "=":
        # Only values that are constants are counted, so no more rows than constants are left after the aggregation.
        hist = match.match_constants(df, c).groupBy("const_id").agg(F.count("*").alias("n"))
        ids = df.sparkSession.createDataFrame([(i,) for i, _ in c.rows], "const_id int")
        met = ids.join(hist, "const_id", "left").select("const_id", F.coalesce("n", F.lit(0)).alias("matched"))
    else:
        hist = match.rank_constants(df, c).groupBy(F.col(match.RANKED).alias("rank")).agg(F.count("*").alias("n"))
        order = df.sparkSession.createDataFrame([(i, k + 1) for k, (i, _) in enumerate(c.weakest_first())], "const_id int, rank int")
        # At most as many rows as constants reach this window.
        w = Window.orderBy(F.col("rank").desc())
        met = order.join(hist, "rank", "left").withColumn("matched", F.sum(F.coalesce("n", F.lit(0))).over(w)).select("const_id", "matched")
    return met.crossJoin(df.agg(F.count("*").alias("total"))).select("const_id", F.col("matched").cast("long").alias("matched"), "total")


def union_selectivity(df: DataFrame, c: Constants) -> DataFrame:
    """(matched, total) of the guard."""
    return df.agg(F.count_if(F.coalesce(match.guard(c), F.lit(False))).alias("matched"), F.count("*").alias("total"))


def join_selectivity(left: DataFrame, right: DataFrame, keys: list[str]) -> DataFrame:
    """(matches, n_left, n_right): counts per key first, so a hot key makes no pairs."""
    a = left.groupBy(*keys).agg(F.count("*").alias("a"))
    b = right.groupBy(*keys).agg(F.count("*").alias("b"))
    return a.join(b, keys, "full_outer").agg(F.coalesce(F.sum(F.col("a") * F.col("b")), F.lit(0)).cast("long").alias("matches"), F.coalesce(F.sum("a"), F.lit(0)).cast("long").alias("n_left"), F.coalesce(F.sum("b"), F.lit(0)).cast("long").alias("n_right"))


def fired_share(delta_r: DataFrame, c: Constants) -> float:
    """Share of constants that a change batch meets."""
    return match.match_constants(delta_r, c).select("const_id").distinct().count() / max(1, len(c))
