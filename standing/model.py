"""Standing queries: a selection with a constant over a join of changing sources, and what stands on top."""

from __future__ import annotations

from dataclasses import dataclass

RANGE_OPS = (">", "<", ">=", "<=")
OPS = (*RANGE_OPS, "=")


@dataclass(frozen=True)
class SelectPredicate:
    """`attr op const` on a source."""

    source: str
    attr: str
    op: str
    const: object

    def __post_init__(self) -> None:
        if self.op not in OPS:
            raise ValueError(f"operator {self.op!r} is not one of {OPS}")


@dataclass(frozen=True)
class JoinSpec:
    """Inner equi join of two sources on columns of the same names."""

    left: str
    right: str
    keys: tuple[str, ...]
    how: str = "inner"

    def __post_init__(self) -> None:
        if self.how != "inner":
            raise ValueError(f"changes can't be carried through a {self.how} join; only inner joins stand in a group")


@dataclass(frozen=True)
class GroupBy:
    """count and sums over groups of a group's results."""

    keys: tuple[str, ...]
    sums: tuple[str, ...] = ()


@dataclass(frozen=True)
class TopK:
    k: int
    by: str


@dataclass(frozen=True)
class Project:
    columns: tuple[str, ...]


@dataclass(frozen=True)
class Filter:
    """What a query asks of a group's results besides the shared selection: any condition of Spark SQL, IN, LIKE and null tests among them."""

    condition: str


@dataclass(frozen=True)
class Ranked:
    """Rows numbered within groups by a column, largest first, ties by another: `place` counts from 1. Of live results only."""

    keys: tuple[str, ...]
    by: str
    tie: str


@dataclass(frozen=True)
class StandingQuery:
    """select may be None; joins go from left to right; upper are the operators on top, lowest first."""

    query_id: str
    select: SelectPredicate | None
    joins: tuple[JoinSpec, ...]
    upper: tuple = ()
