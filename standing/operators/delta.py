"""Change batches: rows with a weight, +1 for an insert and -1 for a delete; an update is both."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from . import joins

WEIGHT = "_w"


def columns_of(df: DataFrame) -> list[str]:
    return [c for c in df.columns if c != WEIGHT]


def consolidate(df: DataFrame) -> DataFrame:
    """Equal rows summed, those of weight zero gone: partial sums before one shuffle."""
    return df.groupBy(*columns_of(df)).agg(F.sum(WEIGHT).cast("int").alias(WEIGHT)).where(F.col(WEIGHT) != 0)


def live(df: DataFrame, *, consolidated: bool = False) -> DataFrame:
    """The bag that a signed log stands for."""
    summed = df if consolidated else consolidate(df)
    own = columns_of(df)
    return summed.where(f"{WEIGHT} > 0").select(*own, F.explode(F.expr(f"sequence(1, {WEIGHT})")).alias("_copy")).drop("_copy")


def signed(df: DataFrame, w: int = 1) -> DataFrame:
    return df.withColumn(WEIGHT, F.lit(w))


def diff(old: DataFrame, new: DataFrame) -> DataFrame:
    """Changes from one snapshot to another as bags of whole rows. Null equals null."""
    return consolidate(signed(new).unionByName(signed(old, -1)))


def diff_keyed(old: DataFrame, new: DataFrame, keys: list[str]) -> DataFrame:
    """Changes of keyed snapshots; an update gives its old row and its new row. Null is a key like others.

    Rows that are equal but for their key meet in one join, which compares them whole.
    """
    rest = [c for c in new.columns if c not in keys]
    side = lambda df, name: df.select(F.struct(*keys).alias(f"{name}_key"), F.struct(*rest).alias(name) if rest else F.lit(True).alias(name))
    a, b = side(old, "_old"), side(new, "_new")
    # A struct is never null itself, and in comparisons of structs null fields are equal: keys with nulls meet.
    both = a.join(b, F.col("_old_key") == F.col("_new_key"), "full_outer")
    changed = both.where(~F.col("_old").eqNullSafe(F.col("_new")))
    sides = F.array(F.struct(F.lit(-1).alias("w"), F.col("_old_key").alias("k"), F.col("_old").alias("r")), F.struct(F.lit(1).alias("w"), F.col("_new_key").alias("k"), F.col("_new").alias("r")))
    rows = changed.select(F.explode(sides).alias("s")).where("s.k is not null")
    return rows.select(*[F.col(f"s.k.{c}").alias(c) for c in keys], *[F.col(f"s.r.{c}").alias(c) for c in rest], F.col("s.w").alias(WEIGHT))


def apply_select(delta: DataFrame, condition: Column) -> DataFrame:
    return delta.where(condition)


def apply_join(left: DataFrame, right: DataFrame, keys: list[str], *, hint: str | None = None, salts: int = 0) -> DataFrame:
    """Inner join where either side may carry weights; they multiply. hint: `broadcast_left`, `shuffle_hash` or `merge`.

    salts deals each key of left over so many tasks and repeats right for them, where adaptive skew joins are off or can't help.
    """
    lw, rw = WEIGHT in left.columns, WEIGHT in right.columns
    left = left.withColumnRenamed(WEIGHT, "_lw") if lw else left
    right = right.withColumnRenamed(WEIGHT, "_rw") if rw else right
    if hint == "broadcast_left":
        left = F.broadcast(left)
    elif hint:
        right = right.hint(hint)
    weight = F.col("_lw") * F.col("_rw") if lw and rw else F.col("_lw") if lw else F.col("_rw") if rw else F.lit(1)
    met = joins.salted(left, right, keys, salts) if salts > 1 else left.join(right, keys)
    return met.withColumn(WEIGHT, weight.cast("int")).drop("_lw", "_rw")


def apply_changes(old: DataFrame, delta: DataFrame) -> DataFrame:
    """The snapshot after the changes."""
    return live(signed(old).unionByName(delta))


def checksum(df: DataFrame) -> DataFrame:
    """One row that is equal for equal signed bags: order and split of weights don't matter."""
    own = sorted(columns_of(df))
    w = F.col(WEIGHT) if WEIGHT in df.columns else F.lit(1)
    h = F.xxhash64(*[F.coalesce(F.col(c).cast("string"), F.lit("\0null")) for c in own])
    return df.agg(F.coalesce(F.sum(w), F.lit(0)).cast("long").alias("rows"), F.coalesce(F.sum(w.cast("decimal(38,0)") * h.cast("decimal(38,0)")), F.lit(0)).cast("string").alias("sum"))
