"""Moving existing groups to another strategy as the workload changes."""

from __future__ import annotations

from ..registry import Registry
from . import advisor
from .cost import CostParams


def propose(registry: Registry, measured: dict[str, CostParams], *, gain: float = 1.5) -> list[tuple[str, str, str, float]]:
    """(group, strategy now, better strategy, ratio of seconds) where the better one is cheaper by more than the factor gain."""
    out = []
    for gid, p in measured.items():
        now = registry.groups[gid].strategy
        best, seconds = advisor.choose(p)
        if now in seconds and best != now and seconds[now] > gain * seconds[best]:
            out.append((gid, now, best, seconds[now] / seconds[best]))
    return out
