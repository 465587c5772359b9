"""Groups, their constants and the queries that subscribe to them: driver-side records, never as large as data."""

from __future__ import annotations

import datetime
import json
from dataclasses import dataclass, field
from decimal import Decimal

from .model import Filter, GroupBy, JoinSpec, Project, Ranked, TopK
from .signature import JoinSignature, SelectSignature


#: Values of constants that JSON doesn't know, by the name they are written under.
_KINDS = {"decimal": (Decimal, str, Decimal), "timestamp": (datetime.datetime, datetime.datetime.isoformat, datetime.datetime.fromisoformat), "date": (datetime.date, datetime.date.isoformat, datetime.date.fromisoformat)}


def _written(value: object) -> object:
    for name, (kind, put, _) in _KINDS.items():
        if isinstance(value, kind):
            return {name: put(value)}
    return value


def _read(value: object) -> object:
    if isinstance(value, dict):
        (name, said), = value.items()
        return _KINDS[name][2](said)
    return value


@dataclass
class Constant:
    const_id: int
    value: object
    refcount: int = 0


@dataclass
class Group:
    """A selection signature over a chain of joins, with its constant table and the strategy it runs under."""

    group_id: str
    select: SelectSignature | None
    joins: tuple[JoinSignature, ...]
    strategy: str = "guarded_join_first"
    constants: dict[int, Constant] = field(default_factory=dict)
    by_value: dict[object, int] = field(default_factory=dict)
    next_id: int = 0

    def add_constant(self, value: object) -> tuple[int, bool]:
        """The constant's id, and whether it is new. Equal constants share one id and so one destination."""
        new = value not in self.by_value
        if new:
            self.by_value[value] = self.next_id
            self.constants[self.next_id] = Constant(self.next_id, value)
            self.next_id += 1
        c = self.constants[self.by_value[value]]
        c.refcount += 1
        return c.const_id, new

    def drop_constant(self, const_id: int) -> bool:
        """Release a constant; whether it went with its last query."""
        c = self.constants[const_id]
        c.refcount -= 1
        if c.refcount:
            return False
        del self.constants[const_id], self.by_value[c.value]
        return True

    def rows(self) -> list[tuple[int, object]]:
        return sorted((c.const_id, c.value) for c in self.constants.values())


@dataclass
class Subscription:
    query_id: str
    group_id: str
    const_id: int | None
    upper: tuple = ()


class Registry:
    """version goes up with every change, so that running streams notice it."""

    def __init__(self) -> None:
        self.groups: dict[str, Group] = {}
        self.by_signature: dict[tuple, list[str]] = {}  # several only where the cost policy keeps a signature under several strategies
        self.subscriptions: dict[str, Subscription] = {}
        self.version = 0

    def group_for(self, select: SelectSignature | None, joins: tuple[JoinSignature, ...], strategy: str, *, apart: bool = False) -> tuple[Group, bool]:
        """The signature's first group, a new one if there is none; apart: the one under that strategy."""
        key = (select, joins)
        known = [self.groups[g] for g in self.by_signature.get(key, [])]
        fit = [g for g in known if g.strategy == strategy] if apart else known
        if fit:
            return fit[0], False
        made = Group(f"g{len(self.groups)}", select, joins, strategy)
        self.groups[made.group_id] = made
        self.by_signature.setdefault(key, []).append(made.group_id)
        self.version += 1
        return made, True

    def subscribe(self, s: Subscription) -> None:
        self.subscriptions[s.query_id] = s
        self.version += 1

    def unsubscribe(self, query_id: str) -> Subscription:
        self.version += 1
        return self.subscriptions.pop(query_id)

    def members(self, group_id: str) -> list[Subscription]:
        return [s for s in self.subscriptions.values() if s.group_id == group_id]

    def dump(self) -> str:
        upper = lambda u: [type(u).__name__, vars(u)]
        return json.dumps({
            "version": self.version,
            "groups": [{"id": g.group_id, "select": vars(g.select) if g.select else None, "joins": [vars(j) for j in g.joins], "strategy": g.strategy, "next": g.next_id, "constants": [vars(c) | {"value": _written(c.value)} for c in g.constants.values()]} for g in self.groups.values()],
            "subscriptions": [{"query": s.query_id, "group": s.group_id, "const": s.const_id, "upper": [upper(u) for u in s.upper]} for s in self.subscriptions.values()],
        })

    @staticmethod
    def load(text: str) -> "Registry":
        kinds = {k.__name__: k for k in (GroupBy, TopK, Project, Filter, Ranked)}
        listed = lambda d: {k: tuple(v) if isinstance(v, list) else v for k, v in d.items()}
        said, r = json.loads(text), Registry()
        for g in said["groups"]:
            select = SelectSignature(**g["select"]) if g["select"] else None
            joins = tuple(JoinSignature(**listed(j)) for j in g["joins"])
            own = Group(g["id"], select, joins, g["strategy"], {c["const_id"]: Constant(**(c | {"value": _read(c["value"])})) for c in g["constants"]}, {_read(c["value"]): c["const_id"] for c in g["constants"]}, g["next"])
            r.groups[own.group_id] = own
            r.by_signature.setdefault((select, joins), []).append(own.group_id)
        for s in said["subscriptions"]:
            r.subscriptions[s["query"]] = Subscription(s["query"], s["group"], s["const"], tuple(kinds[k](**listed(v)) for k, v in s["upper"]))
        r.version = said["version"]
        return r


def join_specs(joins: tuple[JoinSignature, ...]) -> tuple[JoinSpec, ...]:
    return tuple(JoinSpec(j.left, j.right, j.keys) for j in joins)
