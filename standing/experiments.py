"""The study's experiments on the given tables: one parameter swept at a time, priced by counted units, and timed.

Quotes stand for the selected source and order profiles for the other one. Units are counted on the rows that each
step of the faithful plans handles (one join per constant under select-first) and priced at the model's unit
costs, so orderings and crossovers can be read off at any scale; times are Spark's, of the Spark-first plans.
"""

from __future__ import annotations

import time
from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from . import workload as W
from .operators import match, strategies
from .operators.match import Constants
from .plans import counters
from .sources import tables
from .sources.scratch import stored
from .sources.sinks import drain

KEY = ["order_id"]
#: The default share of the old snapshot that changes, half inserts and half deletes.
SHARE = 0.2


def sources(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame]:
    """R and S, stored once so that sweeps don't roll lines up again for each point."""
    return tables.quotes(spark, sf_dir).drop("status"), stored(tables.profiles(spark, sf_dir), "profiles")


@dataclass(frozen=True)
class Point:
    """One parameter setting of a sweep."""

    x: float
    c: Constants
    share: float = SHARE
    s_per_r: float = 1.0
    queries: int = 1000
    where: Column | None = None


def _settings(points: list[Point]) -> list[counters.Setting]:
    """Points as settings; those of one share have their conditions in common."""
    key = KEY[0]
    of = {n: (W.in_old(key, n), W.in_delta(key, n), W.in_old(key, n, W.S_OFFSET), W.in_delta(key, n, W.S_OFFSET)) for n in {W.share_to_x(p.share) for p in points}}
    found = []
    for p in points:
        old_r, changed_r, old_s, changed_s = of[W.share_to_x(p.share)]
        found.append(counters.Setting(p.c, old_r, changed_r if p.where is None else changed_r & p.where, old_s, changed_s))
    return found


def _sweep(spark: SparkSession, sf_dir: str, points: list[Point]) -> DataFrame:
    """Priced counters of all points, counted together: R and S are read and joined once, S without what only results carry."""
    s = stored(tables.profiles(spark, sf_dir).select(*KEY), "profile-keys")
    given = spark.createDataFrame([(i, float(p.x), float(p.s_per_r), p.queries) for i, p in enumerate(points)], "setting int, x double, s_per_r double, queries long")
    n = counters.setting_counts(tables.quotes(spark, sf_dir), s, _settings(points), KEY).join(F.broadcast(given), "setting")
    units = counters.units_of(n, points[0].c.op, keep=("x", "s_per_r"))
    return counters.priced(units, F.col("s_per_r"), by=("x", "s_per_r")).select("x", "strategy", *[F.round(c, 4).alias(c) for c in ("r_seconds", "s_seconds", "seconds")])


def ranged(r: DataFrame, m: int, mean: float) -> Constants:
    return W.range_constants(r, "price_cents", ">", m, mean)


def _prices(spark: SparkSession, sf_dir: str, sets: list[list[float]]) -> list[Constants]:
    """Constants of prices for several lists of selectivities."""
    return W.constants_sets(tables.quotes(spark, sf_dir), "price_cents", ">", sets)


def _default(spark: SparkSession, sf_dir: str) -> Constants:
    return ranged(tables.quotes(spark, sf_dir), 100, 0.2)


def guard(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Selectivity of the union, at a constant mean of 0.2."""
    unions = (0.21, 0.4, 0.6, 0.8, 1.0)
    return _sweep(spark, sf_dir, [Point(u, c) for u, c in zip(unions, _prices(spark, sf_dir, [W.union_targets(100, 0.2, u) for u in unions]), strict=True)])


def constants(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Number of distinct constants, at a constant sum of selectivities of 20."""
    counts = (25, 50, 100, 200, 300)
    return _sweep(spark, sf_dir, [Point(m, c) for m, c in zip(counts, _prices(spark, sf_dir, [W.selectivity_targets(m, 20 / m) for m in counts]), strict=True)])


def overlap(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Sum of selectivities, at 100 constants."""
    sums = (5, 10, 20, 40, 70, 90)
    return _sweep(spark, sf_dir, [Point(g, c) for g, c in zip(sums, _prices(spark, sf_dir, [W.selectivity_targets(100, g / 100) for g in sums]), strict=True)])


def batch(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Share of the sources that an event changes."""
    c = _default(spark, sf_dir)
    return _sweep(spark, sf_dir, [Point(x, c, share=x) for x in (0.02, 0.2, 0.4, 0.8)])


def frequency(spark: SparkSession, sf_dir: str) -> DataFrame:
    """S events per R event: both kinds counted once, weighted differently."""
    c = _default(spark, sf_dir)
    return _sweep(spark, sf_dir, [Point(f, c, s_per_r=f) for f in (0.1, 0.5, 1.0, 2.0, 10.0)])


def fired(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Share of upper groups that R events fire: their changes are confined to prices below a quantile."""
    c = _default(spark, sf_dir)
    values = [v for _, v in c.weakest_first()]
    found = []
    for k in (0.0, 0.02, 0.1, 0.5, 1.0):
        top = values[min(len(values) - 1, round(k * len(values)))] if k else values[0]
        found.append(Point(k, c, where=None if k == 1 else F.col("price_cents") <= top))
    return _sweep(spark, sf_dir, found)


def equality_constants(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Number of constants of equality predicates over 500 values."""
    return _sweep(spark, sf_dir, [Point(m, W.equality_constants("segment", m)) for m in (1, 2, 5, 10, 25, 50)])


def equality_fired(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Share of upper groups fired, under 50 equality predicates."""
    c = W.equality_constants("segment", 50)
    found = []
    for k in (0.0, 0.02, 0.1, 0.5, 1.0):
        some = [v for _, v in c.rows[: round(k * 50)]]
        found.append(Point(k, c, where=None if k == 1 else F.col("segment").isin(some) | (F.col("segment") % 10 != 0)))
    return _sweep(spark, sf_dir, found)


def queries(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Number of standing queries over the same 100 constants: grouped costs stay, independent ones grow with it."""
    c = _default(spark, sf_dir)
    return _sweep(spark, sf_dir, [Point(n, c, queries=n) for n in (100, 1000, 10000)])


SWEEPS: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "sweep_guard": guard, "sweep_constants": constants, "sweep_overlap": overlap, "sweep_batch": batch, "sweep_frequency": frequency, "sweep_fired": fired,
    "sweep_equality_constants": equality_constants, "sweep_equality_fired": equality_fired, "sweep_queries": queries,
}


# Times.


def timed(run: Callable[[], DataFrame], repeats: int = 1) -> float:
    """Seconds of a plan run to its end, the best of some repeats."""
    best = float("inf")
    for _ in range(repeats):
        start = time.perf_counter()
        drain(run())
        best = min(best, time.perf_counter() - start)
    return best


def event_times(spark: SparkSession, sf_dir: str, c: Constants | None = None, *, share: float = SHARE, independent: int = 20) -> dict[str, float]:
    """Seconds of an R and an S event under every strategy's plan; independent queries are a sample to be extrapolated."""
    r, s = sources(spark, sf_dir)
    c = c or ranged(r, 100, 0.2)
    x = W.share_to_x(share)
    r_old, s_old = stored(W.old_snapshot(r, "order_id", x), "r-old"), stored(W.old_snapshot(s, "order_id", x, W.S_OFFSET), "s-old")
    dr, ds = stored(W.make_delta(r, "order_id", x), "dr"), stored(W.make_delta(s, "order_id", x, W.S_OFFSET), "ds")
    tagged = stored(match.match_constants(r_old, c), "tagged")
    ranked = stored(match.rank_constants(r_old, c), "ranked") if c.op != "=" else tagged
    variant = "rank" if c.op != "=" else "tagged"
    some = W.query_constants(c, independent)
    runs = {
        "select_first_R_per_group": lambda: strategies.select_first_r(dr, s_old, c, KEY, variant="per_group"), "select_first_R": lambda: strategies.select_first_r(dr, s_old, c, KEY), "select_first_R_rank": lambda: strategies.select_first_r(dr, s_old, c, KEY, variant=variant),
        "select_first_S": lambda: strategies.select_first_s(tagged, ds, KEY), "select_first_S_rank": lambda: strategies.select_first_s(ranked, ds, KEY, variant=variant, c=c),
        "join_first_R": lambda: strategies.join_first(dr, s_old, c, KEY), "join_first_S": lambda: strategies.join_first(r_old, ds, c, KEY), "join_first_R_nested": lambda: strategies.join_first(dr, s_old, c, KEY, method=match.HASH if c.op == "=" else match.NESTED),
        "guarded_join_first_R": lambda: strategies.guarded_join_first_r(dr, s_old, c, KEY), "guarded_join_first_S": lambda: strategies.guarded_join_first_s(r_old, ds, c, KEY),
        f"independent_R_{independent}_queries": lambda: strategies.independent(dr, s_old, some, c.attr, c.op, KEY),
    }
    drain(runs["join_first_R"]())  # warm
    return {k: round(timed(f), 3) for k, f in runs.items()}


def settings(r: DataFrame) -> dict[str, list[tuple[float, Constants, float, object]]]:
    """The study's measured sweeps around its defaults (100 constants, mean selectivity 0.2): x, constants, share of changed rows and what confines R's changes."""
    c, e = ranged(r, 100, 0.2), W.equality_constants("segment", 50)
    values = [v for _, v in c.weakest_first()]
    below = lambda k: None if k == 1 else F.col("price_cents") <= values[min(len(values) - 1, round(k * len(values)))]
    among = lambda k: None if k == 1 else F.col("segment").isin([v for _, v in e.rows[: round(k * 50)]]) | (F.col("segment") % 10 != 0)
    return {
        "guard": [(u, W.constants_at(r, "price_cents", ">", W.union_targets(100, 0.2, u)), SHARE, None) for u in (0.21, 0.4, 0.6, 0.8, 1.0)], "constants": [(m, ranged(r, m, 20 / m), SHARE, None) for m in (25, 50, 100, 200, 300)],
        "overlap": [(g, ranged(r, 100, g / 100), SHARE, None) for g in (5, 20, 40, 70, 90)], "batch": [(x, c, x, None) for x in (0.02, 0.2, 0.4, 0.8)], "fired": [(k, c, SHARE, below(k)) for k in (0.0, 0.1, 0.5, 1.0)],
        "equality_constants": [(m, W.equality_constants("segment", m), SHARE, None) for m in (1, 5, 10, 25, 50)], "equality_fired": [(k, e, SHARE, among(k)) for k in (0.0, 0.1, 0.5, 1.0)],
    }


def measured(spark: SparkSession, sf_dir: str, *, sweeps: tuple[str, ...] | None = None, repeats: int = 2, per_group: int = 0) -> list[dict]:
    """Seconds of Spark at each point of the sweeps: a record per point with times by strategy and event, and the counted units of the point.

    Times are of the Spark-first forms: one tagged join, one join of ranked rows, join-first, guarded, and of up to
    per_group constants one join per constant as well. What the events read is stored first, as in the study.
    """
    r, s = sources(spark, sf_dir)
    found: list[dict] = []
    for name, points in settings(r).items():
        if sweeps is not None and name not in sweeps:
            continue
        for x, c, share, where in points:
            n = W.share_to_x(share)
            r_old, s_old = stored(W.old_snapshot(r, "order_id", n), "r-old"), stored(W.old_snapshot(s, "order_id", n, W.S_OFFSET), "s-old")
            dr, ds = stored(W.make_delta(r, "order_id", n, where=where), "dr"), stored(W.make_delta(s, "order_id", n, W.S_OFFSET), "ds")
            tagged = stored(match.match_constants(r_old, c), "tagged")
            runs = {
                ("select_first", "R"): lambda: strategies.select_first_r(dr, s_old, c, KEY), ("select_first", "S"): lambda: strategies.select_first_s(tagged, ds, KEY),  # noqa: B023
                ("join_first", "R"): lambda: strategies.join_first(dr, s_old, c, KEY, method=match.NESTED if c.op != "=" else match.HASH), ("join_first", "S"): lambda: strategies.join_first(r_old, ds, c, KEY, method=match.NESTED if c.op != "=" else match.HASH),  # noqa: B023
                ("guarded_join_first", "R"): lambda: strategies.guarded_join_first_r(dr, s_old, c, KEY, method=match.NESTED if c.op != "=" else match.HASH), ("guarded_join_first", "S"): lambda: strategies.guarded_join_first_s(r_old, ds, c, KEY, method=match.NESTED if c.op != "=" else match.HASH),  # noqa: B023
            }
            if c.op != "=":
                ranked = stored(match.rank_constants(r_old, c), "ranked")
                runs |= {
                    ("select_first_rank", "R"): lambda: strategies.select_first_r(dr, s_old, c, KEY, variant="rank"), ("select_first_rank", "S"): lambda: strategies.select_first_s(ranked, ds, KEY, variant="rank", c=c),  # noqa: B023
                    ("join_first_rank", "R"): lambda: strategies.join_first(dr, s_old, c, KEY), ("join_first_rank", "S"): lambda: strategies.join_first(r_old, ds, c, KEY),  # noqa: B023
                    ("guarded_join_first_rank", "R"): lambda: strategies.guarded_join_first_r(dr, s_old, c, KEY), ("guarded_join_first_rank", "S"): lambda: strategies.guarded_join_first_s(r_old, ds, c, KEY),  # noqa: B023
                }
            if len(c) <= per_group:
                runs["select_first_per_group", "R"] = lambda: strategies.select_first_r(dr, s_old, c, KEY, variant="per_group")  # noqa: B023
            if not found:
                drain(runs["join_first", "R"]())  # warm
            times = {f"{a}/{b}": round(timed(f, repeats), 4) for (a, b), f in runs.items()}
            units = counters.sweep_units(r_old, dr, s_old, ds, c, KEY, queries=1000).groupBy("strategy", "event").agg(F.sum("predicate_evals").alias("evals"), F.sum("hash_steps").alias("hashes"), F.sum(F.col("pages_read") + F.col("pages_written")).alias("pages"))
            found.append({"sweep": name, "x": float(x), "seconds": times, "units": {f"{u['strategy']}/{u['event']}": (u["evals"], u["hashes"], u["pages"]) for u in units.collect()}})
    return found


def report(records: list[dict]) -> dict:
    """What measured sweeps say: fitted unit costs, how the model priced with them orders the strategies, and ratios between strategies.

    The units of join_first and guarded_join_first are of their nested plans, those of select_first of one join per
    constant; the tagged form hashes the other side once and is left out of the fit.
    """
    rows = [(t, *rec["units"][k]) for rec in records for k, t in rec["seconds"].items() if k.split("/")[0] in ("join_first", "guarded_join_first")]
    fixed, per_eval, per_hash, per_page = calibrated(*[[row[j] for row in rows] for j in range(4)])
    price = lambda u: fixed + per_eval * u[0] + per_hash * u[1] + per_page * u[2]
    errors = [abs(price(row[1:]) - row[0]) / row[0] for row in rows]
    fits = [agreement({k: price(rec["units"][k]) for k in rec["seconds"] if k in rec["units"]}, {k: v for k, v in rec["seconds"].items() if k in rec["units"]})["pairs"] for rec in records]
    ratio = lambda a, b: [rec["seconds"][f"{a}/{e}"] / rec["seconds"][f"{b}/{e}"] for rec in records for e in ("R", "S") if f"{a}/{e}" in rec["seconds"] and f"{b}/{e}" in rec["seconds"]]
    shown = lambda v: {"mean": round(sum(v) / len(v), 2), "most": round(max(v), 2)} if v else None
    pairs = {"select_first by join_first": ("select_first", "join_first"), "per group by join_first": ("select_first_per_group", "join_first"), "join_first by guarded": ("join_first", "guarded_join_first"), "nested by rank": ("join_first", "join_first_rank")}
    return {
        "unit costs": {"fixed_s": fixed, "predicate_s": per_eval, "hash_s": per_hash, "page_s": per_page}, "mean relative error": round(sum(errors) / len(errors), 3), "pairs ordered alike": round(sum(fits) / len(fits), 3),
        "ratios": {k: shown(ratio(a, b)) for k, (a, b) in pairs.items()}, "spread": {k: round(spread([rec["seconds"][k] for rec in records if k in rec["seconds"]]), 1) for k in sorted({k for rec in records for k in rec["seconds"]})},
    }


def calibrated(times: list[float], evals: list[float], hashes: list[float], pages: list[float]) -> tuple[float, float, float, float]:
    """Unit costs (fixed, per evaluation, per hash step, per page) that fit measured times, by least squares without negative parts."""
    import numpy as np

    x = np.column_stack([np.ones(len(times)), evals, hashes, pages])
    y, used = np.asarray(times), [0, 1, 2, 3]
    out = np.zeros(4)
    while used:
        w = np.linalg.lstsq(x[:, used], y, rcond=None)[0]
        if (w >= 0).all():
            out[used] = w
            break
        used.pop(int(np.argmin(w)))
    return tuple(float(v) for v in out)


def spread(values: list[float]) -> float:
    """How far a strategy's cost moves over a sweep: largest by smallest."""
    return max(values) / max(min(values), 1e-12)


def agreement(modelled: dict[str, float], measured: dict[str, float]) -> dict[str, float]:
    """How well a model orders and predicts what was measured, strategy by strategy.

    pairs: share of pairs of strategies that both order alike; error: mean relative error once the model is scaled by
    the one factor that fits best, as its unit costs belong to another machine.
    """
    names = sorted(modelled.keys() & measured.keys())
    pairs = [(a, b) for i, a in enumerate(names) for b in names[i + 1 :]]
    alike = sum((modelled[a] - modelled[b]) * (measured[a] - measured[b]) >= 0 for a, b in pairs)
    scale = sum(modelled[n] * measured[n] for n in names) / max(1e-12, sum(modelled[n] ** 2 for n in names))
    return {"pairs": alike / max(1, len(pairs)), "error": sum(abs(scale * modelled[n] - measured[n]) / measured[n] for n in names) / max(1, len(names))}
