"""The engine: sources, groups and their intermediates, kept up by change batches, with results per constant.

Joins read signed logs: a change batch meets the other side as it was appended, weights multiply, and only what comes
out is summed up. So an event moves rows in proportion to its changes; bases are scanned, never shuffled to fold them.
Everything that outlives a process, the registry among it, is in one manifest that is replaced at the end of an event:
a failed event leaves the state before it, and a new engine on the same folder goes on where the last one stopped.
"""

from __future__ import annotations

import copy
import hashlib
import re
from collections.abc import Iterator
from contextlib import contextmanager
from dataclasses import replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .model import Filter, GroupBy, Project, Ranked, StandingQuery, TopK
from .operators import match, strategies, upper
from .operators.delta import WEIGHT, apply_join, consolidate, live, signed
from .operators.match import Constants
from .plans.optimizer import IncrementalGrouper, Placement
from .registry import Group, Registry, Subscription
from .sources.sinks import read_results, write_results
from .sources.store import Store
from .sources.tables import checked_schema, shared

#: Names that results carry; sources can't have columns of these names.
RESERVED = {WEIGHT, match.TAG, match.RANKED}


class Engine:
    """strategy `auto` lets the grouper choose per group; otherwise all groups run under the one named.

    prune keeps in intermediates and results only the columns that some query of the group asks for.
    """

    def __init__(self, spark: SparkSession, root: str, *, strategy: str = "auto", registry: Registry | None = None, policy: str = "heuristic", prune: bool = True) -> None:
        self.spark, self.root, self.strategy, self.prune = spark, root.rstrip("/"), strategy, prune
        self.store = Store(spark, f"{self.root}/store")
        if registry is None and self.store.manifest["registry"]:
            registry = Registry.load(self.store.manifest["registry"])
        self.grouper = IncrementalGrouper(registry, policy=policy)
        self.last_fired: dict[str, list[int]] = {}

    @property
    def registry(self) -> Registry:
        return self.grouper.registry

    @property
    def schemas(self) -> dict[str, T.StructType]:
        """Of the registered sources, as the store has them."""
        return {n[4:]: T.StructType([f for f in self.store.schema(n) if f.name != WEIGHT]) for n in self.store.manifest["relations"] if n.startswith("src_")}

    @contextmanager
    def _step(self) -> Iterator[None]:
        """One change of queries or sources, published at its end; if it fails, registry and store are as before."""
        before = copy.deepcopy(self.grouper.registry)
        try:
            with self.store.draft():
                yield
                self.store.manifest["registry"] = self.registry.dump()
                self.store.commit()
        except BaseException:
            self.grouper.registry = before
            raise

    # Sources and queries.

    def register_source(self, name: str, df: DataFrame | str, *, replace: bool = False) -> None:
        """A source's rows, stored; or the Parquet folder that holds them, which stays where it is.

        A source that the store knows already, as after a restart, keeps its rows and changes; with replace it starts anew.
        """
        schema = (self.spark.read.parquet(df) if isinstance(df, str) else df).schema
        taken = RESERVED & set(schema.names)
        if taken:
            raise ValueError(f"source {name} has columns {sorted(taken)}, which results carry; rename them")
        if f"src_{name}" in self.store and not replace:
            checked_schema(self.spark.createDataFrame([], schema), self.schemas[name])
            return
        with self._step():
            if isinstance(df, str):
                self.store.put_folder(f"src_{name}", df)
            else:
                self.store.put(f"src_{name}", df)

    def source(self, name: str) -> DataFrame:
        """Live rows; for reading by users, as it sums the log up."""
        return self.store.read(f"src_{name}")

    def install(self, q: StandingQuery) -> Placement:
        """Place a query and bring the group's intermediate up to its constant; existing queries and intermediates of others stay."""
        if q.select is not None and q.select.attr not in self.schemas[q.select.source].names:
            # A selection on the other side is not shared: it stands on the results.
            value = "'" + q.select.const.replace("'", "''") + "'" if isinstance(q.select.const, str) else q.select.const
            q = replace(q, select=None, upper=(Filter(f"{q.select.attr} {q.select.op} {value}"), *q.upper))
        with self._step():
            held = {g.group_id: g.rows() for g in self.registry.groups.values()}
            p = self.grouper.add(q)
            g = self.registry.groups[p.group_id]
            before = Constants(g.select.attr, g.select.op, tuple(held[p.group_id])) if g.select is not None and p.group_id in held else None
            if p.new_group and self.strategy != "auto":
                g.strategy = self.strategy
            if p.new_group or before is not None and not len(before):
                self._fill(g)  # a group without constants has missed events
            elif self._stored_columns(g) is not None and (self._columns(g) is None or set(self._columns(g)) - set(self._stored_columns(g))):
                self._fill(g)  # the query asks for columns that were not kept
            elif p.new_constant:
                self._extend(g, before, p.const_id)
            self._fill_state(self.registry.subscriptions[q.query_id])
        return p

    def uninstall(self, query_id: str) -> bool:
        """Remove a query; whether its constant went too. Rows of dropped constants stay until the guard widens again: no result shows them."""
        with self._step():
            state = self._state(self.registry.subscriptions[query_id])
            g, _, gone = self.grouper.remove(query_id)
            if state is not None and state not in {self._state(s) for s in self.registry.members(g.group_id)}:
                self.store.drop(state)  # nobody keeps it up from now on
            if gone:
                self.store.manifest["relations"][self._name(g)]["narrowed"] = True
        return gone

    def constants(self, g: Group) -> Constants:
        return Constants(g.select.attr, g.select.op, tuple(g.rows()))

    def migrate(self, group_id: str, strategy: str) -> None:
        """Put a group under another strategy; its intermediate is built anew."""
        with self._step():
            g = self.registry.groups[group_id]
            g.strategy = strategy
            self._fill(g)
            self.registry.version += 1

    # Intermediates.

    def _name(self, g: Group) -> str:
        return f"mid_{g.group_id}"

    def _log(self, name: str) -> DataFrame:
        return self.store.log(f"src_{name}")

    def _others(self, g: Group, changed: str | None = None, delta: DataFrame | None = None) -> list[tuple[DataFrame, list[str]]]:
        return [(delta if j.right == changed else self._log(j.right), list(j.keys)) for j in g.joins]

    def _chain(self, base: DataFrame, g: Group, changed: str | None = None, delta: DataFrame | None = None) -> DataFrame:
        out = base
        for other, keys in self._others(g, changed, delta):
            out = apply_join(out, other, keys)
        return out if WEIGHT in out.columns else signed(out)

    def _base(self, g: Group) -> str:
        return g.joins[0].left if g.joins else g.select.source

    def _columns(self, g: Group) -> list[str] | None:
        """The columns that the group's queries need, those of the selection and of joins still to come among them; None: all."""
        if not self.prune:
            return None
        needed: set[str] = {g.select.attr} if g.select is not None else set()
        if g.strategy == "select_first":
            needed |= {k for j in g.joins for k in j.keys}
        for s in self.registry.members(g.group_id):
            own = self._asked(s.upper)
            if own is None:
                return None
            needed |= own
        return sorted(needed)

    @staticmethod
    def _asked(uppers: tuple) -> set[str] | None:
        """The columns that a query's upper operators read, None if it returns all of them."""
        found: set[str] = set()
        for u in uppers:
            if isinstance(u, Project):
                return found | set(u.columns)
            if isinstance(u, GroupBy):
                return found | set(u.keys) | set(u.sums)
            if not isinstance(u, Filter):
                return None
            found |= set(re.findall(r"\w+", re.sub(r"'(?:[^']|'')*'", " ", u.condition)))
        return None

    def _kept(self, df: DataFrame, g: Group) -> DataFrame:
        """df with the columns that the group's intermediate has; names that no column has are of functions and keywords in conditions."""
        columns = self._stored_columns(g)
        if columns is None:
            return df
        wanted = {c.lower() for c in columns} | {WEIGHT, match.TAG}
        return df.select(*[c for c in df.columns if c.lower() in wanted])

    def _stored_columns(self, g: Group) -> list[str] | None:
        return self.store.manifest["relations"][self._name(g)].get("columns")

    def _fill(self, g: Group) -> None:
        self.store.manifest["relations"].setdefault(self._name(g), {"version": 0})["columns"] = self._columns(g)
        r = self._log(self._base(g))
        if g.strategy == "select_first":
            c = self.constants(g)
            rows, by = self._kept(match.match_constants(r, c), g), (match.TAG,)
        elif g.select is None:
            rows, by = self._kept(self._chain(r, g), g), ()
        else:
            r = match.guarded(r, self.constants(g)) if g.strategy == "guarded_join_first" else r
            rows, by = self._kept(self._chain(r, g), g), (g.select.attr,)
        columns = self._stored_columns(g)
        self.store.put(self._name(g), rows, cluster_by=by)
        self.store.manifest["relations"][self._name(g)]["columns"] = columns

    def _extend(self, g: Group, before: Constants, const_id: int) -> None:
        now, name = self.constants(g), self._name(g)
        r = self._log(self._base(g))
        kind = r.schema[g.select.attr].dataType
        if g.strategy == "select_first":
            self.store.merge(name, self._kept(match.match_constants(r, now.only([const_id])), g))
        elif g.strategy == "guarded_join_first":
            if self.store.manifest["relations"][name].get("narrowed"):  # rows that an earlier, wider guard let in are not kept up any more
                columns = self._stored_columns(g)
                self.store.put(name, consolidate(self.store.log(name).where(match.guard(before, kind))), cluster_by=(g.select.attr,))
                self.store.manifest["relations"][name]["columns"] = columns
            self.store.merge(name, self._kept(self._chain(r.where(match.widened(before, now, kind)), g), g))
        # join_first has all rows stored already

    # States of aggregates.

    @staticmethod
    def _grouped(uppers: tuple) -> tuple[tuple, GroupBy] | None:
        """The filters below a query's first GROUP BY, and that; None if it has none or something else stands below."""
        for k, u in enumerate(uppers):
            if isinstance(u, GroupBy):
                return uppers[:k], u
            if not isinstance(u, Filter):
                return None
        return None

    def _state(self, s: Subscription) -> str | None:
        """The relation of a query's aggregate; queries with one group, filters and GROUP BY share it, whatever their constants."""
        found = self._grouped(s.upper)
        return None if found is None else f"agg_{s.group_id}_{hashlib.sha256(repr(found).encode()).hexdigest()[:12]}"

    def _aggregated(self, rows: DataFrame, s: Subscription) -> DataFrame:
        below, by = self._grouped(s.upper)
        return upper.group_change(self._finish(rows, below, whole=False), [match.TAG, *by.keys], list(by.sums)).withColumn(WEIGHT, F.lit(1))

    def _fill_state(self, s: Subscription) -> None:
        """Bring a query's aggregate up to its constant. The state's rows are added up when it is read."""
        name = self._state(s)
        if name is None:
            return
        covered = self.store.manifest["relations"].get(name, {}).get("constants", [])
        if s.const_id in covered and name in self.store:
            return
        rows = self._aggregated(self._rows_now(s), s)
        if name in self.store:
            self.store.merge(name, rows, compact_share=float("inf"))
        else:
            self.store.put(name, rows)
        self.store.manifest["relations"][name]["constants"] = [*covered, s.const_id]

    def _advance_states(self, g: Group, results: DataFrame) -> None:
        by_name = {self._state(s): s for s in self.registry.members(g.group_id) if self._state(s)}
        for name, s in by_name.items():
            covered = self.store.manifest["relations"][name]["constants"]
            rows = results if g.select is None else results.where(F.col(match.TAG).isin(covered))
            self.store.merge(name, self._aggregated(rows, s), compact_share=float("inf"))
            parts = self.store.manifest["relations"][name]["parts"]
            if len(parts) > 8:  # as many small parts are folded into one
                kept = self.store.manifest["relations"][name]["constants"]
                self.store.put(name, self._state_now(s))
                self.store.manifest["relations"][name]["constants"] = kept

    def _state_now(self, s: Subscription) -> DataFrame:
        by = self._grouped(s.upper)[1]
        return upper.added_up(self.store.log(self._state(s)).drop(WEIGHT), [match.TAG, *by.keys])

    def aggregate(self, query_id: str) -> DataFrame:
        """A query's GROUP BY now, read from its kept state: no scan of results or bases."""
        s = self.registry.subscriptions[query_id]
        if self._state(s) is None:
            raise ValueError(f"query {query_id} has no GROUP BY on its results")
        rows = self._state_now(s)
        return rows.where(F.col(match.TAG).eqNullSafe(F.lit(s.const_id))).where("cnt <> 0").drop(match.TAG)

    # Changes.

    def on_change(self, source: str, delta: DataFrame, event_id: str, *, mark: tuple[str, int] | None = None) -> dict[str, DataFrame]:
        """Apply a change batch of one source: results of every group that reads it, and all intermediates brought up to date.

        An event id that has been applied is not applied again; its results are read back. mark (a stream's name and
        batch number) stands for the id in the record of applied events, so that streams leave one entry in all.
        """
        groups = [g for g in self.registry.groups.values() if g.constants or g.select is None]
        groups = [g for g in groups if source == self._base(g) or any(j.right == source for j in g.joins)]
        if self.store.applied(event_id, mark):
            return {g.group_id: read_results(self.spark, f"{self.root}/results/{g.group_id}").where(F.col("event") == event_id) for g in groups}
        checked_schema(delta.drop(WEIGHT), self.schemas[source])
        out: dict[str, DataFrame] = {}
        with self.store.draft(), shared(delta) as (d,):
            for g in groups:
                results, middle = self._event(g, source, d)
                path = f"{self.root}/results/{g.group_id}"
                write_results(results, path, event_id)
                out[g.group_id] = self.spark.read.schema(results.schema).parquet(f"{path}/event={event_id}")
                if middle is not None:
                    self.store.merge(self._name(g), middle)
                self._advance_states(g, out[g.group_id])
            self.store.merge(f"src_{source}", d)
            self.store.commit(event_id, mark=mark)
        return out

    def _event(self, g: Group, source: str, delta: DataFrame) -> tuple[DataFrame, DataFrame | None]:
        """Results of an event, and what it adds to the group's intermediate (None: nothing). Both are as large as the changes make them, so they are summed up."""
        base = self._base(g)
        if g.select is None:
            changed = consolidate(self._kept(self._chain(delta, g) if source == base else self._chain(self._log(base), g, source, delta), g))
            return changed.withColumn(match.TAG, F.lit(None).cast("int")), changed
        c = self.constants(g)
        if g.strategy == "select_first":
            if source == base:
                tagged = match.match_constants(delta, c)
                self.last_fired[g.group_id] = strategies.fired(tagged)
                if not self.last_fired[g.group_id]:  # nothing for the upper joins to do
                    return self._kept(self._chain(tagged.limit(0), g), g), self._kept(tagged, g)
                return consolidate(self._kept(self._chain(tagged, g), g)), self._kept(tagged, g)
            tagged = self.store.log(self._name(g)).where(F.col(match.TAG).isin([i for i, _ in c.rows]))
            return consolidate(self._kept(self._chain(tagged, g, source, delta), g)), None
        guard = (lambda df: match.guarded(df, c)) if g.strategy == "guarded_join_first" else (lambda df: df)
        changed = self._chain(guard(delta), g) if source == base else self._chain(guard(self._log(base)), g, source, delta)
        changed = consolidate(self._kept(changed, g))
        # The stored change is the barrier between the join and the constants.
        return match.match_constants(changed, c), changed

    def expire(self, *, keep_events: int = 0) -> int:
        """Remove results but those of the last keep_events events of each group, and folders that no relation names any more; how many went.

        Change batches themselves are parts of their source's log and go when it is folded.
        """
        gone = self.store.expire()
        fs, path = self.store._fs, self.store._path
        top = path(f"{self.root}/results")
        if fs.exists(top):
            for group in fs.listStatus(top):
                events = sorted(fs.listStatus(group.getPath()), key=lambda x: (x.getModificationTime(), x.getPath().getName()))
                for x in events[: len(events) - keep_events]:
                    gone += fs.delete(x.getPath(), True)
        return gone

    # Answers.

    def _rows_now(self, s: Subscription) -> DataFrame:
        """All rows of a query's constant, signed, below its upper operators: from its group's intermediate; under select_first the join is done here."""
        g = self.registry.groups[s.group_id]
        log = self.store.log(self._name(g))
        if g.select is None:
            return log.withColumn(match.TAG, F.lit(None).cast("int"))
        if g.strategy == "select_first":
            return self._chain(log.where(F.col(match.TAG) == s.const_id), g)
        return match.match_constants(log, self.constants(g).only([s.const_id]))

    def snapshot(self, query_id: str) -> DataFrame:
        """All results of a query now, live rows with `_w` 1: no scan of base tables but under select_first. Aggregates come from their state."""
        s = self.registry.subscriptions[query_id]
        found = self._grouped(s.upper)
        if found is not None:
            return self._finish(self.aggregate(query_id), s.upper[len(found[0]) + 1 :], whole=True)
        return self._finish(signed(live(self._rows_now(s))), s.upper, whole=True)

    def results(self, query_id: str, event_id: str | None = None, *, since_event: str | None = None) -> DataFrame:
        """New results of a query by one event, or by all events after since_event (all kept ones, if neither is given): signed rows, or signed group changes under a GROUP BY."""
        s = self.registry.subscriptions[query_id]
        rows = read_results(self.spark, f"{self.root}/results/{s.group_id}")
        if event_id is not None:
            rows = rows.where(F.col("event") == event_id)
        elif since_event is not None:
            events = self.store.manifest["events"]
            rows = rows.where(F.col("event").isin(events[events.index(since_event) + 1 :]))
        rows = rows.drop("event")
        if s.const_id is not None:
            rows = rows.where(F.col(match.TAG) == s.const_id)
        return self._finish(rows, s.upper, whole=False)

    @staticmethod
    def _finish(rows: DataFrame, uppers: tuple, *, whole: bool) -> DataFrame:
        for u in uppers:
            if isinstance(u, Filter):
                rows = rows.where(u.condition)
            elif isinstance(u, GroupBy):
                rows = upper.group_change(rows, list(u.keys), list(u.sums))
                rows = rows.where("cnt <> 0") if whole else rows
            elif isinstance(u, TopK):
                rows = upper.top_k(rows, u.by, u.k, tie=sorted(set(rows.columns) - {u.by, WEIGHT})[0]) if whole else rows
            elif isinstance(u, Ranked):
                rows = upper.ranked(rows, list(u.keys), u.by, u.tie) if whole else rows
            elif isinstance(u, Project):
                rows = rows.select(*u.columns, WEIGHT)
        return rows

    def explain(self, query_id: str) -> str:
        """The query's group, its strategy and the model's seconds of all strategies at the registry's size."""
        from .plans import advisor, cost

        s = self.registry.subscriptions[query_id]
        g = self.registry.groups[s.group_id]
        m = max(1, len(g.constants))
        p = replace(cost.CostParams(), m=m, g=0.2 * m) if g.select is None or g.select.op != "=" else cost.CostParams.equality(m)
        best, seconds = advisor.choose(p)
        head = f"{g.group_id}: {g.select} over {', '.join(map(str, g.joins))}; {g.strategy}; constant {s.const_id} of {m}; upper {s.upper}"
        return "\n".join([head, *(f"  {k}: {v:.2f} s per event{' (cheapest)' if k == best else ''}" for k, v in seconds.items())])

    def register_views(self) -> list[str]:
        """Temporary views of sources and intermediates."""
        names = []
        for name in self.store.manifest["relations"]:
            self.store.read(name).createOrReplaceTempView(name)
            names.append(name)
        return names
