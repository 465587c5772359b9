"""Choice of a strategy from the cost models."""

from __future__ import annotations

from dataclasses import replace

from ..model import StandingQuery
from . import cost
from .cost import CostParams

GROUPED = ("select_first", "join_first", "guarded_join_first")


def choose(p: CostParams, among: tuple[str, ...] = GROUPED) -> tuple[str, dict[str, float]]:
    """The cheapest strategy for known parameters, and the seconds of all. Ties go to the first named."""
    seconds = {s: cost.average(s, p) for s in among}
    return min(among, key=lambda s: seconds[s]), seconds


def initial_strategy(q: StandingQuery, *, expected_constants: int | None = None, most_joins: int = 5) -> str:
    """Where to start while the workload is unknown.

    The loss of a wrong join-first choice is smaller than that of a wrong select-first one as long as the joined
    result stays bounded, so a guarded shared join is the default; a handful of constants, or a long chain of joins, start select-first.
    """
    if q.select is None:
        return "join_first"
    if expected_constants is not None and expected_constants <= 3 or len(q.joins) > most_joins:
        return "select_first"
    return "guarded_join_first"


def crossover(p: CostParams, parameter: str, low: float, high: float, *, a: str = "select_first", b: str = "join_first", event: str | None = None) -> float | None:
    """The value of a parameter at which a and b cost the same, by bisection; None if the sign doesn't change."""

    def gap(x: float) -> float:
        q = replace(p, **{parameter: x})
        if event:
            return cost.evaluate(a, q, event).total - cost.evaluate(b, q, event).total
        return cost.average(a, q) - cost.average(b, q)

    g = gap(low)
    if g * gap(high) > 0:
        return None
    for _ in range(60):
        mid = (low + high) / 2
        if g * gap(mid) > 0:
            low = mid
        else:
            high = mid
    return (low + high) / 2
