"""Expression signatures: what queries have in common once their constants are taken out."""

from __future__ import annotations

from dataclasses import dataclass

from .model import SelectPredicate, StandingQuery


@dataclass(frozen=True)
class SelectSignature:
    """Selections with equal source, attribute and operator share a group; `<` and `>` don't."""

    source: str
    attr: str
    op: str

    def __str__(self) -> str:
        return f"select({self.source}.{self.attr} {self.op} ?)"


@dataclass(frozen=True)
class JoinSignature:
    """Joins with equal inputs and keys. The inputs are named, so a join above a selection's group differs from one of base sources."""

    left: str
    right: str
    keys: tuple[str, ...]

    def __str__(self) -> str:
        return f"join({self.left}, {self.right} on {','.join(self.keys)})"


def select_signature(q: StandingQuery | SelectPredicate) -> tuple[SelectSignature, object] | None:
    p = q.select if isinstance(q, StandingQuery) else q
    return None if p is None else (SelectSignature(p.source, p.attr, p.op), p.const)


def join_signatures(q: StandingQuery) -> tuple[JoinSignature, ...]:
    return tuple(JoinSignature(j.left, j.right, j.keys) for j in q.joins)
