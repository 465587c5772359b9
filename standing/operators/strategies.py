"""The placements of a shared selection in a group over R join S, evaluated on change batches.

All give the same signed results: const_id, the columns of R and of S, and the weight. R carries the selection.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import match
from .delta import WEIGHT, apply_join, consolidate, signed
from .match import Constants

#: Beyond so many plans in one union the driver's planning outweighs the work; the fused forms give the same rows.
MOST_PLANS = 500


# Selection first: constants, then joins.


def selected(r: DataFrame, c: Constants, method: str = match.AUTO) -> DataFrame:
    """The intermediates of all constants as one tagged relation."""
    return match.match_constants(r, c, method)


def selected_ranked(r: DataFrame, c: Constants) -> DataFrame:
    """The intermediates of nested predicates without their overlap: each row once, with its rank."""
    return match.rank_constants(r, c)


def fired(tagged: DataFrame) -> list[int]:
    """Constants whose change intermediate has rows: at most as many as there are constants."""
    return sorted(r[0] for r in tagged.select("const_id").distinct().collect())


def select_first_r(delta_r: DataFrame, s: DataFrame, c: Constants, keys: list[str], *, variant: str = "tagged", method: str = match.AUTO) -> DataFrame:
    """R event. tagged: one join of the tagged changes; per_group: one join for each fired constant; rank: join once per row, constants last."""
    if variant == "rank":
        return match.expand_ranks(apply_join(selected_ranked(delta_r, c), s, keys), c)
    tagged = selected(delta_r, c, method)
    if variant == "tagged":
        return apply_join(tagged, s, keys)
    if variant != "per_group":
        raise ValueError(f"no variant {variant!r}")
    groups = fired(tagged)
    return _per_group(tagged, s, groups, keys) if groups else apply_join(tagged, s, keys)


def select_first_s(tagged_r: DataFrame, delta_s: DataFrame, keys: list[str], *, variant: str = "tagged", c: Constants | None = None) -> DataFrame:
    """S event: every intermediate meets the change; the intermediates stay as they are."""
    if variant == "rank":
        return match.expand_ranks(apply_join(tagged_r, delta_s, keys), c)
    if variant == "per_group" and c:
        return _per_group(tagged_r, delta_s, [i for i, _ in c.rows], keys)
    return apply_join(tagged_r, delta_s, keys)


def _per_group(tagged: DataFrame, s: DataFrame, groups: list[int], keys: list[str]) -> DataFrame:
    if len(groups) > MOST_PLANS:
        raise ValueError(f"{len(groups)} separate joins; take the tagged or the rank form beyond {MOST_PLANS}")
    out = None
    for g in groups:
        one = apply_join(tagged.where(F.col("const_id") == g), s, keys)
        out = one if out is None else out.unionByName(one)
    return out


# Join first: one join, then the constants.


def joined(r: DataFrame, s: DataFrame, keys: list[str], c: Constants | None = None, *, guard: str = "auto") -> DataFrame:
    """The one intermediate; with constants only what their guard lets through."""
    return apply_join(match.guarded(r, c, guard) if c is not None else r, s, keys)


def join_first(change: DataFrame, other: DataFrame, c: Constants, keys: list[str], *, method: str = match.AUTO) -> DataFrame:
    """R or S event: join the change, then meet the constants. No rule of Spark moves the constants' join below, so the placement holds."""
    return match.match_constants(apply_join(change, other, keys), c, method)


def guarded_join_first_r(delta_r: DataFrame, s: DataFrame, c: Constants, keys: list[str], *, guard: str = "auto", method: str = match.AUTO) -> DataFrame:
    return join_first(match.guarded(delta_r, c, guard), s, c, keys, method=method)


def guarded_join_first_s(r: DataFrame, delta_s: DataFrame, c: Constants, keys: list[str], *, guard: str = "auto", method: str = match.AUTO) -> DataFrame:
    return join_first(match.guarded(r, c, guard), delta_s, c, keys, method=method)


def widen_backfill(r: DataFrame, s: DataFrame, old: Constants, new: Constants, keys: list[str]) -> DataFrame:
    """What a wider guard adds to the stored intermediate: rows between the guards, joined."""
    return apply_join(r.where(match.widened(old, new, r.schema[new.attr].dataType)), s, keys)


# Baselines.


def independent(change: DataFrame, other: DataFrame, queries: list[tuple[str, int, object]], attr: str, op: str, keys: list[str], *, select_on_change: bool = True) -> DataFrame:
    """Every query (id, constant's id, constant) on its own: a filter and a join each, with query_id in the result."""
    if len(queries) > MOST_PLANS:
        raise ValueError(f"{len(queries)} separate plans; measure at most {MOST_PLANS} and extrapolate")
    out = None
    for query_id, const_id, value in queries:
        a, b = (change.where(match.holds(F.col(attr), op, F.lit(value))), other) if select_on_change else (other.where(match.holds(F.col(attr), op, F.lit(value))), change)
        one = apply_join(a, b, keys).withColumn("const_id", F.lit(const_id)).withColumn("query_id", F.lit(query_id))
        out = one if out is None else out.unionByName(one)
    return out


def full(r: DataFrame, s: DataFrame, c: Constants, keys: list[str]) -> DataFrame:
    """All results of one state of the sources."""
    return match.match_constants(apply_join(r, s, keys), c, match.HASH if c.op == "=" else match.NESTED)


def recompute_diff(r_old: DataFrame, r_new: DataFrame, s_old: DataFrame, s_new: DataFrame, c: Constants, keys: list[str]) -> DataFrame:
    """Brute force: results after minus results before."""
    after, before = full(r_new, s_new, c, keys), full(r_old, s_old, c, keys)
    return consolidate(after.unionByName(before.withColumn(WEIGHT, -F.col(WEIGHT))))


def both_sources(delta_r: DataFrame, s_old: DataFrame, r_new: DataFrame, delta_s: DataFrame, c: Constants, keys: list[str]) -> DataFrame:
    """Changes of both sources at once: the new rows of R against the old S, then the new R against S's changes."""
    left = guarded_join_first_r(delta_r, s_old, c, keys)
    right = guarded_join_first_s(signed(r_new), delta_s, c, keys)
    return consolidate(left.unionByName(right.select(*left.columns)))


# Chains of joins.


def chain(change: DataFrame, others: list[tuple[DataFrame, list[str]]], c: Constants, *, select_position: int, guard: bool = False) -> DataFrame:
    """change joined with each of others in order; the shared selection stands above the first select_position joins (0: selection first)."""
    if not 0 <= select_position <= len(others):
        raise ValueError(f"a chain of {len(others)} joins has no position {select_position}")
    out = match.guarded(change, c) if guard else change
    for k, (other, keys) in enumerate(others):
        if k == select_position:
            out = match.match_constants(out, c)
        out = apply_join(out, other, keys)
    return match.match_constants(out, c) if select_position == len(others) else out
