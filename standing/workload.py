"""Workloads: constants, queries, snapshots, change batches and event sequences, all deterministic."""

from __future__ import annotations

import bisect
import itertools
import math
import random

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .operators.delta import WEIGHT
from .operators.match import Constants
from .sources.scratch import stored

#: Places that the snapshots of S are shifted by, so that changes of R and S don't coincide.
S_OFFSET = 500


def bucket(key: str, offset: int = 0) -> Column:
    """0 to 999, from the key alone."""
    return F.pmod(F.col(key).cast("long") * 7919 + 104729 + offset, F.lit(1000))


def bucket_sql(key: str, offset: int = 0) -> str:
    return f"(({key} * 7919 + {104729 + offset}) % 1000)"


def in_old(key: str, x: int = 100, offset: int = 0) -> Column:
    """Rows of the old snapshot."""
    return bucket(key, offset) >= x


def in_delta(key: str, x: int = 100, offset: int = 0) -> Column:
    """Rows that a change batch inserts or deletes."""
    return bucket(key, offset) < 2 * x


def old_snapshot(df: DataFrame, key: str, x: int = 100, offset: int = 0) -> DataFrame:
    return df.where(in_old(key, x, offset))


def new_snapshot(df: DataFrame, key: str, x: int = 100, offset: int = 0, y: int = 0, value: str | None = None) -> DataFrame:
    """y: thousandths of rows whose value goes up as well."""
    b = bucket(key, offset)
    kept = df.where((b < x) | (b >= 2 * x))
    if y:
        kept = kept.withColumn(value, F.when((b >= 2 * x) & (b < 2 * x + y), F.col(value) + 100 * (1 + b % 7)).otherwise(F.col(value)))
    return kept


def make_delta(df: DataFrame, key: str, x: int = 100, offset: int = 0, where: Column | None = None) -> DataFrame:
    """As many inserts as deletes, x thousandths each; where confines both."""
    rows = df if where is None else df.where(where)
    return rows.where(in_delta(key, x, offset)).withColumn(WEIGHT, F.when(bucket(key, offset) < x, 1).otherwise(-1))


def share_to_x(share: float) -> int:
    """The x at which inserts and deletes are that share of the old snapshot."""
    return round(1000 * (share / 2) / (1 + share / 2))


def present(df: DataFrame, key: str, events_done: int, offset: int = 0) -> DataFrame:
    """The state after so many events of a sequence of five: of each of the first five hundreds of buckets half appears and half disappears at its event."""
    b = bucket(key, offset)
    band, early = F.floor(b / 100), b % 100 < 50
    return df.where((band >= 5) | F.when(band < events_done, early).otherwise(~early))


def sequence_delta(df: DataFrame, key: str, event: int, offset: int = 0) -> DataFrame:
    b = bucket(key, offset)
    return df.where(F.floor(b / 100) == event).withColumn(WEIGHT, F.when(b % 100 < 50, 1).otherwise(-1))


def selectivity_targets(m: int, mean: float) -> list[float]:
    """Evenly over 0 to twice the mean, or from twice the mean less one to 1."""
    low, high = (0.0, 2 * mean) if mean < 0.5 else (2 * mean - 1, 1.0)
    return [low + (high - low) * (k + 0.5) / m for k in range(m)]


def union_targets(m: int, mean: float, u: float) -> list[float]:
    """One predicate at u and the others spread evenly so that the mean holds; u is mean or more."""
    if u < mean:
        raise ValueError("the union of predicates is no less selective than their mean")
    rest = (m * mean - u) / (m - 1)
    low, high = max(0.0, 2 * rest - u), min(u, 2 * rest)
    return [*(low + (high - low) * (k + 0.5) / (m - 1) for k in range(m - 1)), u]


def quantiles(df: DataFrame, attr: str, points: list[float]) -> list[float]:
    """Exact quantiles of a column of numbers, interpolated between neighbours; none without values.

    The distinct values are laid out in order and counted off by partition: no task or driver holds all of them, and
    what a quantile costs does not depend on their number.
    """
    counted = df.where(F.col(attr).isNotNull()).groupBy(F.col(attr).alias("v")).agg(F.count("*").alias("n"))
    laid = stored(counted.repartitionByRange("v").withColumn("part", F.spark_partition_id()), "ordered")
    starts, total = [], 0
    for part, n in sorted(tuple(r) for r in laid.groupBy("part").agg(F.sum("n")).collect()):  # as many as partitions
        starts.append((total, part))
        total += n
    if not total:
        return []
    places = [(total - 1) * p for p in points]
    wanted = sorted({f(p) for p in places for f in (math.floor, math.ceil)})
    in_part = [(k, *starts[bisect.bisect_right(starts, (k, math.inf)) - 1]) for k in wanted]
    places_in = df.sparkSession.createDataFrame([(part, k, k - start) for k, start, part in in_part], "part int, place long, at long")
    below = laid.withColumn("below", F.sum("n").over(Window.partitionBy("part").orderBy("v")) - F.col("n"))
    met = below.join(F.broadcast(places_in), "part").where("at >= below and at < below + n")
    value = {r["place"]: float(r["v"]) for r in met.select("place", "v").collect()}  # at most two a point
    found = []
    for p in places:
        low, high = value[math.floor(p)], value[math.ceil(p)]
        found.append(low if low == high else (math.ceil(p) - p) * low + (p - math.floor(p)) * high)
    return found


def constants_at(df: DataFrame, attr: str, op: str, targets: list[float], *, exact: bool = True) -> Constants:
    """Constants whose predicates have the target selectivities: quantiles of the attribute."""
    return constants_sets(df, attr, op, [targets], exact=exact)[0]


def constants_sets(df: DataFrame, attr: str, op: str, sets: list[list[float]], *, exact: bool = True) -> list[Constants]:
    """Constants for several lists of targets, from one set of quantiles."""
    points = [1 - t if op in (">", ">=") else t for targets in sets for t in targets]
    values = quantiles(df, attr, points) if exact else df.agg(F.percentile_approx(attr, points, 10000).alias("q")).first()["q"] or []
    values = iter([math.floor(round(float(v), 3)) for v in values])  # rounded first, so that engines that interpolate in another order agree
    return [Constants.of(attr, op, list(dict.fromkeys(itertools.islice(values, len(targets))))) for targets in sets]


def range_constants(df: DataFrame, attr: str, op: str, m: int, mean: float, *, exact: bool = True) -> Constants:
    return constants_at(df, attr, op, selectivity_targets(m, mean), exact=exact)


def equality_constants(attr: str, m: int, values: int = 500, seed: int | None = None) -> Constants:
    """m of the values 0 to values-1: evenly spaced, or drawn with a seed."""
    chosen = random.Random(seed).sample(range(values), m) if seed is not None else [k * (values // m) for k in range(m)]
    return Constants.of(attr, "=", chosen)


def query_constants(c: Constants, n: int) -> list[tuple[str, int, object]]:
    """n queries over the constants in turn."""
    return [(f"q{i}", *c.rows[i % len(c)]) for i in range(n)]


def event_sequence(s_per_r: float, n: int) -> list[str]:
    """n update events, R and S mixed as evenly as their frequencies allow."""
    out, r, s = [], 0, 0
    for _ in range(n):
        if (r + 1) * s_per_r <= s + 1e-9 or s_per_r < 1 and s >= (r + 1) * s_per_r - 1e-9:
            out.append("R")
            r += 1
        elif s < s_per_r * (r + 1):
            out.append("S")
            s += 1
    return out


