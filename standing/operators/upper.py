"""Operators above a group: aggregates kept up by signed changes, and those that read live results."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .delta import WEIGHT, live


def group_change(results: DataFrame, keys: list[str], sums: list[str]) -> DataFrame:
    """What a change batch adds to counts and sums of groups: count, sum_<c>. Deletes subtract."""
    w = F.col(WEIGHT)
    return results.groupBy(*keys).agg(F.sum(w).cast("long").alias("cnt"), *[F.sum(w * F.col(c)).cast("long").alias(f"sum_{c}") for c in sums])


def merge_groups(state: DataFrame, change: DataFrame, keys: list[str]) -> DataFrame:
    """State after a change; groups without rows go."""
    return added_up(state.unionByName(change), keys)


def added_up(log: DataFrame, keys: list[str]) -> DataFrame:
    """A state kept as a log of changes: counts and sums of groups added up, groups without rows gone."""
    values = [c for c in log.columns if c not in keys]
    return log.groupBy(*keys).agg(*[F.sum(c).cast("long").alias(c) for c in values]).where("cnt <> 0")


def ranked(results: DataFrame, keys: list[str], by: str, tie: str) -> DataFrame:
    """Live results with `place`, their number within a constant's group of keys by the largest `by`, ties by the smallest `tie`."""
    w = Window.partitionBy("const_id", *keys).orderBy(F.col(by).desc(), F.col(tie))
    return live(results).withColumn("place", F.row_number().over(w)).withColumn(WEIGHT, F.lit(1))


def extremes(results: DataFrame, keys: list[str], column: str) -> DataFrame:
    """Smallest and largest value per group of live results."""
    return live(results).groupBy(*keys).agg(F.min(column).alias("lo"), F.max(column).alias("hi"))


def refresh_extremes(state: DataFrame, change: DataFrame, after: DataFrame, keys: list[str], column: str) -> DataFrame:
    """Extremes under deletes: groups that a change touches are computed again from the live rows after it, the others stay."""
    touched = change.select(*keys).distinct()
    return state.join(touched, keys, "left_anti").unionByName(extremes(after.join(touched, keys, "left_semi"), keys, column))


def top_k(results: DataFrame, by: str, k: int, *, tie: str) -> DataFrame:
    """The k rows with the largest `by` of each constant; ties by the smallest `tie`."""
    w = Window.partitionBy("const_id").orderBy(F.col(by).desc(), F.col(tie))
    return live(results).withColumn("place", F.row_number().over(w)).where(F.col("place") <= k)


def moving_average(rows: DataFrame, by: list[str], at: str, column: str, reach: int) -> DataFrame:
    """Sum and count of column over rows of the same group not more than reach before, in units of `at`."""
    w = Window.partitionBy(*by).orderBy(F.col(at)).rangeBetween(-reach, 0)
    return rows.withColumn("moving_sum", F.sum(column).over(w)).withColumn("moving_count", F.count(column).over(w))


def latest(rows: DataFrame, keys: list[str], version: str) -> DataFrame:
    """The row with the highest version per key."""
    w = Window.partitionBy(*keys).orderBy(F.col(version).desc())
    return rows.withColumn("_n", F.row_number().over(w)).where("_n = 1").drop("_n")


def steps(rows: DataFrame, keys: list[str], at: str, column: str) -> DataFrame:
    """Rows whose value differs from the one before it of the same key, with the change."""
    w = Window.partitionBy(*keys).orderBy(at)
    before = rows.withColumn("_before", F.lag(column).over(w))
    return before.where(F.col("_before").isNotNull() & (F.col("_before") != F.col(column))).withColumn("step", F.col(column) - F.col("_before")).drop("_before")
