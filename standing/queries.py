"""Every method, variant, baseline, measure and surface operator as a query over the given tables, with the SQL of its rows.

The SQL of a strategy is always the definition: results on the state after the event less results before it.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from . import workload as W
from .functions import udfs
from .model import GroupBy, JoinSpec, SelectPredicate, StandingQuery
from .operators import delta as D
from .operators import joins, match, strategies, upper
from .operators.delta import WEIGHT, apply_join, consolidate, signed
from .operators.match import Constants
from .plans import cost, counters, stats
from .sources import tables
from .sources.scratch import scratch, stored
from .sources.tables import table
from .streaming import stream

X = 100
KEY = ["order_id"]
#: Prices lie evenly between 1,000 and 500,000; in cents. Twenty constants with selectivities up to 0.4.
LOW, HIGH = 100_000, 50_000_000
RANGE = Constants.of("price_cents", ">", [HIGH - int((HIGH - LOW) * t) for t in W.selectivity_targets(20, 0.2)])
BELOW = Constants.of("price_cents", "<", [LOW + int((HIGH - LOW) * t) for t in W.selectivity_targets(20, 0.2)])
EQUAL = W.equality_constants("segment", 25)
EXAMPLE = Constants.of("price_cents", ">", [9_000_000, 10_000_000])
WIDER = Constants.of("price_cents", ">", [9_000_000, 10_000_000, 7_000_000])
R_COLS, S_COLS = ["order_id", "price_cents", "segment"], ["n_lines", "qty"]
OUT = ["const_id", *R_COLS, *S_COLS, WEIGHT]

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLE_SQL: dict[str, str] = {}


def query(sql: str | None = None, name: str | None = None):
    def add(f):
        QUERIES[name or f.__name__] = f
        if sql is not None:
            ORACLE_SQL[name or f.__name__] = sql
        return f

    return add


# Sources and their states.


def quotes(spark: SparkSession, sf_dir: str) -> DataFrame:
    return tables.quotes(spark, sf_dir).select(*R_COLS)


class Pair:
    """The main pair with both snapshots and change batches of each source."""

    def __init__(self, spark: SparkSession, sf_dir: str, x: int = X) -> None:
        r, s = quotes(spark, sf_dir), tables.profiles(spark, sf_dir)
        self.r, self.s = r, s
        self.r_old, self.r_new, self.dr = W.old_snapshot(r, "order_id", x), W.new_snapshot(r, "order_id", x), W.make_delta(r, "order_id", x)
        self.s_old, self.s_new, self.ds = W.old_snapshot(s, "order_id", x, W.S_OFFSET), W.new_snapshot(s, "order_id", x, W.S_OFFSET), W.make_delta(s, "order_id", x, W.S_OFFSET)


def out(df: DataFrame, *more: str) -> DataFrame:
    return df.select(*more, *OUT)


def values_sql(c: Constants) -> str:
    rows = ", ".join(f"({i}, {v if isinstance(v, int) else repr(v)})" for i, v in c.rows)
    return f"(values {rows}) as c(const_id, const_val)"


def pair_sql(x: int = X) -> str:
    """Common table expressions of the pair and its states."""
    rb, sb = W.bucket_sql("order_id"), W.bucket_sql("order_id", W.S_OFFSET)
    return f"""with r as (select o_orderkey as order_id, cast(round(o_totalprice * 100) as bigint) as price_cents, cast(o_custkey % 500 as integer) as segment from orders),
s as (select l_orderkey as order_id, count(*) as n_lines, cast(sum(cast(l_quantity as bigint)) as bigint) as qty from lineitem group by l_orderkey),
r_old as (select * from r where {rb} >= {x}), r_new as (select * from r where {rb} < {x} or {rb} >= {2 * x}),
s_old as (select * from s where {sb} >= {x}), s_new as (select * from s where {sb} < {x} or {sb} >= {2 * x})"""


def full_sql(r: str, s: str, c: Constants, sign: int = 1) -> str:
    return f"select c.const_id, r.order_id, r.price_cents, r.segment, s.n_lines, s.qty, {sign} as w from {r} r join {s} s using (order_id) join {values_sql(c)} on r.{c.attr} {c.op} c.const_val"


def change_sql(c: Constants, after: tuple[str, str], before: tuple[str, str]) -> str:
    cols = ", ".join(OUT[:-1])
    return f"{pair_sql()} select {cols}, cast(sum(w) as integer) as _w from ({full_sql(*after, c)} union all {full_sql(*before, c, -1)}) group by {cols} having sum(w) <> 0"


def r_event_sql(c: Constants) -> str:
    return change_sql(c, ("r_new", "s_old"), ("r_old", "s_old"))


def s_event_sql(c: Constants) -> str:
    return change_sql(c, ("r_old", "s_new"), ("r_old", "s_old"))


# Matching.


def _matched_sql(c: Constants, source: str = "r_old") -> str:
    return f"{pair_sql()} select c.const_id, r.* from {source} r join {values_sql(c)} on r.{c.attr} {c.op} c.const_val"


def _matcher(name: str, c: Constants, method: str) -> None:
    query(_matched_sql(c), name)(lambda spark, d, c=c, method=method: match.match_constants(Pair(spark, d).r_old, c, method).select("const_id", *R_COLS))


_matcher("match_range_gt", RANGE, match.NESTED)
_matcher("match_rank_gt", RANGE, match.RANK)
_matcher("match_range_lt", BELOW, match.NESTED)
_matcher("match_rank_lt", BELOW, match.RANK)
_matcher("match_equality", EQUAL, match.HASH)
_matcher("match_range_ge", Constants("price_cents", ">=", RANGE.rows), match.RANK)
_matcher("match_range_le", Constants("price_cents", "<=", BELOW.rows), match.RANK)

MANY = Constants.of("price_cents", ">", [LOW + k * 24_950 for k in range(1100, 2000)] + [HIGH - 100 * k for k in range(200)])


@query(f"{pair_sql()} select const_id, count(*) as n from r_old r join {values_sql(MANY)} on r.price_cents > c.const_val group by const_id")
def match_rank_arrow(spark: SparkSession, sf_dir: str) -> DataFrame:
    """So many constants that ranks come from the Arrow function; the histogram of ranks gives the counts."""
    return stats.selectivities(Pair(spark, sf_dir).r_old, MANY).where("matched > 0").select("const_id", F.col("matched").alias("n"))


# Constants of many kinds and numbers: beyond a thousand, against large numbers, strings and fractions.

BIG = 1 << 60
MANY_BIG = Constants.of("big", ">", [BIG + LOW + k * 25_000 + 1 for k in range(2000)])


@query(f"{pair_sql()}, b as (select order_id, price_cents + {BIG} as big from r_old), c as (select * from {values_sql(MANY_BIG)}) select const_id, count(*) as n, cast(sum(order_id) as bigint) as orders from b join c on big > const_val group by const_id")
def match_rank_bigint_2000(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Numbers beyond 2^53, which doubles would round together."""
    b = Pair(spark, sf_dir).r_old.select("order_id", (F.col("price_cents") + F.lit(BIG)).alias("big"))
    return match.match_constants(b, MANY_BIG).groupBy("const_id").agg(F.count("*").alias("n"), F.sum("order_id").alias("orders"))


FRACTIONS = {op: Constants.of("price_cents", op, [LOW + 2_495_000 * k + f for k, f in enumerate([0.5, 0, 0.25, -0.5, 0.999, 1e-6] * 3)]) for op in (">", ">=", "<", "<=")}


def _fractions_sql() -> str:
    one = lambda op, c: f"select '{op}' as op, c.const_id, r.order_id from r_old r join (values {', '.join(f'({i}, {v!r}::double)' for i, v in c.rows)}) as c(const_id, const_val) on cast(r.price_cents as double) {op} c.const_val"
    return f"{pair_sql()} select op, const_id, count(*) as n, cast(sum(order_id) as bigint) as orders from ({' union all '.join(one(op, c) for op, c in FRACTIONS.items())}) group by op, const_id"


@query(_fractions_sql())
def match_fractional(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Constants with fractions against whole cents, by ranks and by nested loops in turn."""
    r, rows = Pair(spark, sf_dir).r_old, None
    for k, (op, c) in enumerate(FRACTIONS.items()):
        one = match.match_constants(r, c, (match.RANK, match.NESTED)[k % 2]).groupBy("const_id").agg(F.count("*").alias("n"), F.sum("order_id").alias("orders")).withColumn("op", F.lit(op))
        rows = one if rows is None else rows.unionByName(one)
    return rows


MANY_NAMES = Constants.of("name", "<=", [f"Customer#{k * 37 % 1500:09d}" for k in range(1500)])


@query(f"select const_id, count(*) as n, min(name) as first, max(name) as last from (select c_name as name from customer) join {values_sql(MANY_NAMES)} on name <= c.const_val group by const_id")
def match_strings_1500(spark: SparkSession, sf_dir: str) -> DataFrame:
    names = table(spark, sf_dir, "customer").select(F.col("c_name").alias("name"))
    return match.match_constants(names, MANY_NAMES).groupBy("const_id").agg(F.count("*").alias("n"), F.min("name").alias("first"), F.max("name").alias("last"))


BANDS = [(i, LOW + i * 4_000_000, LOW + i * 4_000_000 + 6_000_000) for i in range(12)]
_BANDS_SQL = ", ".join(str(b) for b in BANDS)


@query(f"{pair_sql()} select const_id, r.* from r_old r join (values {_BANDS_SQL}) as c(const_id, low, high) on r.price_cents between low and high")
def match_between(spark: SparkSession, sf_dir: str) -> DataFrame:
    return match.match_between(Pair(spark, sf_dir).r_old, "price_cents", BANDS, width=4_000_000).select("const_id", *R_COLS)


@query(f"{pair_sql()} select c.const_id, count(r.order_id) as matched, (select count(*) from r_old) as total from {values_sql(RANGE)} left join r_old r on r.price_cents > c.const_val group by c.const_id")
def selectivity_profile(spark: SparkSession, sf_dir: str) -> DataFrame:
    return stats.selectivities(Pair(spark, sf_dir).r_old, RANGE)


@query(f"{pair_sql()} select c.const_id, count(r.order_id) as matched, (select count(*) from r_old) as total from {values_sql(EQUAL)} left join r_old r on r.segment = c.const_val group by c.const_id")
def selectivity_profile_equality(spark: SparkSession, sf_dir: str) -> DataFrame:
    return stats.selectivities(Pair(spark, sf_dir).r_old, EQUAL)


@query(f"{pair_sql()} select count(*) filter (where price_cents > {min(v for _, v in RANGE.rows)}) as matched, count(*) as total from r_old")
def union_selectivity(spark: SparkSession, sf_dir: str) -> DataFrame:
    return stats.union_selectivity(Pair(spark, sf_dir).r_old, RANGE)


@query(f"{pair_sql()} select (select count(*) from r_old join s_old using (order_id)) as matches, (select count(*) from r_old) as n_left, (select count(*) from s_old) as n_right")
def join_selectivity(spark: SparkSession, sf_dir: str) -> DataFrame:
    p = Pair(spark, sf_dir)
    return stats.join_selectivity(p.r_old, p.s_old, KEY)


# Change batches.

_UPDATED = f"select order_id, price_cents + case when {W.bucket_sql('order_id')} between 200 and 249 then 100 * (1 + {W.bucket_sql('order_id')} % 7) else 0 end as price_cents, segment from r_new"


@query(f"{pair_sql()} select order_id, price_cents, segment, cast(sum(w) as integer) as _w from (select *, 1 as w from ({_UPDATED}) union all select *, -1 from r_old) group by all having sum(w) <> 0")
def diff_keyed_orders(spark: SparkSession, sf_dir: str) -> DataFrame:
    r = quotes(spark, sf_dir)
    return D.diff_keyed(W.old_snapshot(r, "order_id", X), W.new_snapshot(r, "order_id", X, y=50, value="price_cents"), KEY)


_BAG = f"with t as (select l_suppkey as supp_id, cast(l_quantity as bigint) as qty, {W.bucket_sql('l_orderkey')} as b from lineitem)"


@query(f"{_BAG} select supp_id, qty, cast(sum(w) as integer) as _w from (select supp_id, qty, 1 as w from t where b < 100 or b >= 200 union all select supp_id, qty, -1 from t where b >= 100) group by all having sum(w) <> 0")
def diff_bag_lineitem(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Rows with duplicates: the difference of bags."""
    t = tables.lines(spark, sf_dir)
    take = lambda df: df.select("supp_id", "qty")
    return D.diff(take(W.old_snapshot(t, "order_id", X)), take(W.new_snapshot(t, "order_id", X)))


@query(f"with p as (select page_id, md5(html) as h, {W.bucket_sql('page_id')} as b from pages) select page_id, h, 1 as _w from p where b < 100 union all select page_id, h, -1 from p where b between 100 and 199")
def diff_pages_hash(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Documents are compared by a digest, so that only keys and digests move."""
    p = table(spark, sf_dir, "pages").select("page_id", F.md5("html").alias("h"))
    return D.diff_keyed(W.old_snapshot(p, "page_id", X), W.new_snapshot(p, "page_id", X), ["page_id"])


def _joined_sql(after: tuple[str, str], before: tuple[str, str]) -> str:
    one = lambda a, b, w: f"select r.*, s.n_lines, s.qty, {w} as w from {a} r join {b} s using (order_id)"
    return f"{pair_sql()} select order_id, price_cents, segment, n_lines, qty, cast(sum(w) as integer) as _w from ({one(*after, 1)} union all {one(*before, -1)}) group by all having sum(w) <> 0"


@query(_joined_sql(("r_new", "s_old"), ("r_old", "s_old")))
def apply_join_delta_r(spark: SparkSession, sf_dir: str) -> DataFrame:
    p = Pair(spark, sf_dir)
    return apply_join(p.dr, p.s_old, KEY, hint="broadcast_left")


@query(_joined_sql(("r_old", "s_new"), ("r_old", "s_old")))
def apply_join_delta_s(spark: SparkSession, sf_dir: str) -> DataFrame:
    p = Pair(spark, sf_dir)
    return apply_join(p.r_old, p.ds, KEY, hint="shuffle_hash")


@query(f"{pair_sql()} select r.*, s.n_lines, s.qty from r_new r join s_old s using (order_id)")
def merge_intermediate(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The stored join after an R event, through the versioned store."""
    from .sources.store import Store

    p, store = Pair(spark, sf_dir), Store(spark, scratch(spark, "store"))
    store.put("joined", strategies.joined(p.r_old, p.s_old, KEY), cluster_by=("price_cents",))
    store.merge("joined", apply_join(p.dr, p.s_old, KEY))
    store.commit("e1")
    return store.read("joined")


@query(f"{_BAG} select supp_id, qty, cast(sum(case when b % 2 = 0 then 1 else -1 end) as integer) as _w from t group by all having sum(case when b % 2 = 0 then 1 else -1 end) <> 0")
def consolidate_signed(spark: SparkSession, sf_dir: str) -> DataFrame:
    t = tables.lines(spark, sf_dir)
    return consolidate(t.select("supp_id", "qty", F.when(W.bucket("order_id") % 2 == 0, 1).otherwise(-1).alias(WEIGHT)))


@query(f"{pair_sql()} select * from r_new")
def apply_changes(spark: SparkSession, sf_dir: str) -> DataFrame:
    p = Pair(spark, sf_dir)
    return D.apply_changes(p.r_old, D.diff(p.r_old, p.r_new))


# Selection first.


def _select_first(name: str, c: Constants, event: str, variant: str) -> None:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        p = Pair(spark, sf_dir)
        if event == "R":
            return out(strategies.select_first_r(p.dr, p.s_old, c, KEY, variant=variant))
        store = strategies.selected_ranked(p.r_old, c) if variant == "rank" else strategies.selected(p.r_old, c)
        return out(strategies.select_first_s(store, p.ds, KEY, variant=variant, c=c))

    query(r_event_sql(c) if event == "R" else s_event_sql(c), name)(run)


_select_first("sf_r_event", RANGE, "R", "tagged")
_select_first("sf_r_event_per_group", RANGE, "R", "per_group")
_select_first("sf_r_event_rank", RANGE, "R", "rank")
_select_first("sf_r_event_lt", BELOW, "R", "tagged")
_select_first("sf_s_event", RANGE, "S", "tagged")
_select_first("sf_s_event_per_group", RANGE, "S", "per_group")
_select_first("sf_s_event_rank", RANGE, "S", "rank")
_select_first("sf_equality_r_event", EQUAL, "R", "tagged")
_select_first("sf_equality_s_event", EQUAL, "S", "tagged")

_CONFINED = "price_cents > 40000000"


@query(f"{pair_sql()} select distinct c.const_id from r join {values_sql(RANGE)} on r.price_cents > c.const_val where {W.bucket_sql('order_id')} < 200 and price_cents < 40000000")
def sf_fired_groups(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Upper groups that a change batch confined to a price band fires."""
    d = W.make_delta(quotes(spark, sf_dir), "order_id", X, where=F.col("price_cents") < 40_000_000)
    return match.match_constants(d, RANGE).select("const_id").distinct()


@query(f"{pair_sql()} select const_id, count(*) as n_rows, count(*) filter (where first) as n_first from (select c.const_id, row_number() over (partition by r.order_id order by c.const_val) = 1 as first from r_old r join {values_sql(RANGE)} on r.price_cents > c.const_val) group by const_id")
def sf_intermediates(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Rows of each intermediate, and how many of them are in no weaker one: the rest is overlap."""
    ranked = match.rank_constants(Pair(spark, sf_dir).r_old, RANGE)
    first = RANGE.weakest_first()[0][0]
    return match.expand_ranks(ranked, RANGE).groupBy("const_id").agg(F.count("*").alias("n_rows")).withColumn("n_first", F.when(F.col("const_id") == first, F.col("n_rows")).otherwise(F.lit(0).cast("long")))


# Join first, plain and guarded.


def _join_first(name: str, c: Constants, event: str, guard: str | None, method: str = match.AUTO, x: int = X) -> None:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        p = Pair(spark, sf_dir)
        if event == "R":
            d = match.guarded(p.dr, c, guard) if guard else p.dr
            return out(strategies.join_first(d, p.s_old, c, KEY, method=method))
        r = match.guarded(p.r_old, c, guard) if guard else p.r_old
        return out(strategies.join_first(r, p.ds, c, KEY, method=method))

    query(r_event_sql(c) if event == "R" else s_event_sql(c), name)(run)


_join_first("jf_r_event", RANGE, "R", None)
_join_first("jf_r_event_nested", RANGE, "R", None, match.NESTED)
_join_first("jf_r_event_lt", BELOW, "R", None)
_join_first("jf_s_event", RANGE, "S", None)
_join_first("jf_equality_r_event", EQUAL, "R", None)
_join_first("jf_equality_s_event", EQUAL, "S", None)
_join_first("gjf_r_event", RANGE, "R", "minmax")
_join_first("gjf_r_event_lt", BELOW, "R", "minmax")
_join_first("gjf_s_event", RANGE, "S", "minmax")
_join_first("gjf_equality_r_event", EQUAL, "R", "isin")
_join_first("gjf_equality_r_event_semi", EQUAL, "R", "semi")
_join_first("gjf_equality_r_event_bloom", EQUAL, "R", "bloom")
_join_first("gjf_equality_s_event", EQUAL, "S", "semi")


@query(r_event_sql(RANGE))
def jf_r_event_stored(spark: SparkSession, sf_dir: str) -> DataFrame:
    """With the change intermediate stored between the join and the constants."""
    p = Pair(spark, sf_dir)
    return out(match.match_constants(stored(apply_join(p.dr, p.s_old, KEY), "joined-change"), RANGE))


@query(f"{pair_sql()} select r.*, s.n_lines, s.qty from r_old r join s_old s using (order_id)")
def jf_intermediate(spark: SparkSession, sf_dir: str) -> DataFrame:
    p = Pair(spark, sf_dir)
    return strategies.joined(p.r_old, p.s_old, KEY).drop(WEIGHT)


@query(f"{pair_sql()} select 0 as const_id, r.*, s.n_lines, s.qty, 1 as _w from r_old r join s_old s using (order_id) where r.price_cents > 12345678")
def jf_new_constant(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A new constant answered from the stored join alone."""
    p = Pair(spark, sf_dir)
    kept = stored(strategies.joined(p.r_old, p.s_old, KEY), "joined")
    return out(match.match_constants(kept, Constants.of("price_cents", ">", [12_345_678])))


@query(f"{pair_sql()} select r.*, s.n_lines, s.qty from r_old r join s_old s using (order_id) where r.price_cents > {min(v for _, v in RANGE.rows)}")
def gjf_intermediate(spark: SparkSession, sf_dir: str) -> DataFrame:
    p = Pair(spark, sf_dir)
    return strategies.joined(p.r_old, p.s_old, KEY, RANGE).drop(WEIGHT)


@query(f"{pair_sql()} select r.*, s.n_lines, s.qty from r_old r join s_old s using (order_id) where r.price_cents > 7000000 and not r.price_cents > 9000000")
def gjf_widen_backfill(spark: SparkSession, sf_dir: str) -> DataFrame:
    p = Pair(spark, sf_dir)
    return strategies.widen_backfill(p.r_old, p.s_old, EXAMPLE, WIDER, KEY).drop(WEIGHT)


# The study's defaults: a hundred constants, mean selectivity 0.2, union 0.8.

STUDY = Constants.of("price_cents", ">", [HIGH - int((HIGH - LOW) * t) for t in W.union_targets(100, 0.2, 0.8)])
_select_first("study_sf_r_event", STUDY, "R", "tagged")
_select_first("study_sf_r_event_rank", STUDY, "R", "rank")
_select_first("study_sf_s_event", STUDY, "S", "tagged")
_join_first("study_jf_r_event", STUDY, "R", None)
_join_first("study_jf_r_event_nested", STUDY, "R", None, match.NESTED)
_join_first("study_jf_s_event", STUDY, "S", None)
_join_first("study_gjf_r_event", STUDY, "R", "minmax")
_join_first("study_gjf_s_event", STUDY, "S", "minmax")


# Baselines.

_QUERIES_40 = W.query_constants(RANGE, 40)
_NAMES = "(values " + ", ".join(f"('{q}', {i})" for q, i, _ in _QUERIES_40) + ") as q(query_id, const_id)"


@query(f"select q.query_id, e.* from ({r_event_sql(RANGE)}) e join {_NAMES} using (const_id)")
def ind_r_event(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Forty queries over twenty constants, each with its own filter and join."""
    p = Pair(spark, sf_dir)
    return out(strategies.independent(p.dr, p.s_old, _QUERIES_40, "price_cents", ">", KEY), "query_id")


@query(f"select q.query_id, e.* from ({s_event_sql(RANGE)}) e join {_NAMES} using (const_id)")
def ind_s_event(spark: SparkSession, sf_dir: str) -> DataFrame:
    p = Pair(spark, sf_dir)
    return out(strategies.independent(p.ds, p.r_old, _QUERIES_40, "price_cents", ">", KEY, select_on_change=False), "query_id")


@query(f"select q.query_id, e.* from ({r_event_sql(RANGE)}) e join {_NAMES} using (const_id)")
def grouped_delivery(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The same forty queries from one group: results by constant, fan-out to subscribers on delivery."""
    from .sources.sinks import deliver

    p = Pair(spark, sf_dir)
    return out(deliver(strategies.guarded_join_first_r(p.dr, p.s_old, RANGE, KEY), [(q, i) for q, i, _ in _QUERIES_40]), "query_id")


@query(r_event_sql(RANGE))
def full_recompute_diff(spark: SparkSession, sf_dir: str) -> DataFrame:
    p = Pair(spark, sf_dir)
    return out(strategies.recompute_diff(p.r_old, p.r_new, p.s_old, p.s_old, RANGE, KEY))


# Events on both sources, and sequences.


@query(change_sql(RANGE, ("r_new", "s_new"), ("r_old", "s_old")))
def both_sources_event(spark: SparkSession, sf_dir: str) -> DataFrame:
    p = Pair(spark, sf_dir)
    return out(strategies.both_sources(p.dr, p.s_old, p.r_new, p.ds, RANGE, KEY))


def _present_sql(name: str, offset: int, done: int) -> str:
    b = W.bucket_sql("order_id", offset)
    return f"(select * from {name} where {b} >= 500 or case when {b} // 100 < {done} then {b} % 100 < 50 else {b} % 100 >= 50 end)"


def _sequence_sql(done: int) -> str:
    a = full_sql(_present_sql("r", 0, done), _present_sql("s", W.S_OFFSET, done), EXAMPLE)
    b = full_sql(_present_sql("r", 0, 0), _present_sql("s", W.S_OFFSET, 0), EXAMPLE, -1)
    cols = ", ".join(OUT[:-1])
    return f"{pair_sql()} select {cols}, cast(sum(w) as integer) as _w from ({a} union all {b}) group by {cols} having sum(w) <> 0"


@query(_sequence_sql(3))
def event_sequence_final(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Net result of three R and three S events in turn under the guarded strategy."""
    r, s = quotes(spark, sf_dir), tables.profiles(spark, sf_dir)
    logs = []
    for e in range(3):
        logs.append(strategies.guarded_join_first_r(W.sequence_delta(r, "order_id", e), W.present(s, "order_id", e, W.S_OFFSET), EXAMPLE, KEY).select(*OUT))
        logs.append(strategies.guarded_join_first_s(W.present(r, "order_id", e + 1), W.sequence_delta(s, "order_id", e, W.S_OFFSET), EXAMPLE, KEY).select(*OUT))
    total = logs[0]
    for log in logs[1:]:
        total = total.unionByName(log)
    return consolidate(total)


# Chains of joins: lines, orders, customers.

LINES = Constants.of("price_cents", ">", [6_000_000, 7_000_000, 8_000_000, 9_000_000])
_CHAIN_COLS = ["const_id", "order_id", "supp_id", "price_cents", "qty", "cust_id", "nation_id", WEIGHT]
_CHAIN_SQL = f"""with t as (select l_orderkey as order_id, l_suppkey as supp_id, cast(round(l_extendedprice * 100) as bigint) as price_cents, cast(l_quantity as bigint) as qty from lineitem where {W.bucket_sql('l_orderkey')} < 200)
select c.const_id, t.*, o_custkey as cust_id, c_nationkey as nation_id, case when {W.bucket_sql('order_id')} < 100 then 1 else -1 end as _w
from t join orders on order_id = o_orderkey join customer on o_custkey = c_custkey join {values_sql(LINES)} on price_cents > c.const_val"""


def _chain(name: str, position: int, guard: bool = False) -> None:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        o = table(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("order_id"), F.col("o_custkey").alias("cust_id"))
        c = table(spark, sf_dir, "customer").select(F.col("c_custkey").alias("cust_id"), F.col("c_nationkey").alias("nation_id"))
        d = W.make_delta(tables.lines(spark, sf_dir), "order_id", X)
        return strategies.chain(d, [(o, ["order_id"]), (c, ["cust_id"])], LINES, select_position=position, guard=guard).select(*_CHAIN_COLS)

    query(_CHAIN_SQL, name)(run)


_chain("chain_sf", 0)
_chain("chain_mid", 1)
_chain("chain_jf", 2)
_chain("chain_gjf", 2, True)


# Upper operators.


@query(f"select segment, const_id, cast(sum(_w) as bigint) as cnt, cast(sum(_w * price_cents) as bigint) as sum_price_cents from ({r_event_sql(EXAMPLE)}) group by segment, const_id")
def upper_group_by_segment(spark: SparkSession, sf_dir: str) -> DataFrame:
    p = Pair(spark, sf_dir)
    return upper.group_change(strategies.guarded_join_first_r(p.dr, p.s_old, EXAMPLE, KEY), ["segment", "const_id"], ["price_cents"])


_AFTER = f"{pair_sql()} select * exclude (w) from ({full_sql('r_new', 's_old', EXAMPLE)})"


@query(f"select segment, const_id, count(*) as cnt, cast(sum(price_cents) as bigint) as sum_price_cents from ({_AFTER}) group by segment, const_id")
def upper_group_by_merged(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The aggregate after the event: stored state plus its change."""
    p = Pair(spark, sf_dir)
    state = upper.group_change(strategies.full(p.r_old, p.s_old, EXAMPLE, KEY), ["segment", "const_id"], ["price_cents"])
    return upper.merge_groups(state, upper.group_change(strategies.guarded_join_first_r(p.dr, p.s_old, EXAMPLE, KEY), ["segment", "const_id"], ["price_cents"]), ["segment", "const_id"])


@query(f"select segment, const_id, min(price_cents) as lo, max(price_cents) as hi from ({_AFTER}) group by segment, const_id")
def upper_minmax(spark: SparkSession, sf_dir: str) -> DataFrame:
    p = Pair(spark, sf_dir)
    keys = ["segment", "const_id"]
    before = upper.extremes(strategies.full(p.r_old, p.s_old, EXAMPLE, KEY), keys, "price_cents")
    change = strategies.join_first(p.dr, p.s_old, EXAMPLE, KEY)
    return upper.refresh_extremes(before, change, strategies.full(p.r_new, p.s_old, EXAMPLE, KEY), keys, "price_cents").select(*keys, "lo", "hi")


@query(f"select const_id, order_id, price_cents, place from (select const_id, order_id, price_cents, cast(row_number() over (partition by const_id order by price_cents desc, order_id) as integer) as place from ({_AFTER})) where place <= 5")
def upper_topk(spark: SparkSession, sf_dir: str) -> DataFrame:
    p = Pair(spark, sf_dir)
    return upper.top_k(strategies.full(p.r_new, p.s_old, EXAMPLE, KEY), "price_cents", 5, tie="order_id").select("const_id", "order_id", "price_cents", "place")


@query("with t as (select event_id, user_id as cust_id, event_type, cast(floor(epoch(ts) / 3600) as bigint) as hour, cast(round(value * 100) as bigint) as value_cents from events) select event_id, cast(sum(value_cents) over w as bigint) as moving_sum, count(value_cents) over w as moving_count from t window w as (partition by event_type order by hour range between 24 preceding and current row)")
def upper_window(spark: SparkSession, sf_dir: str) -> DataFrame:
    t = tables.ticks(spark, sf_dir).withColumn("hour", F.floor(F.unix_timestamp("ts") / 3600))
    return upper.moving_average(t, ["event_type"], "hour", "value_cents", 24).select("event_id", "moving_sum", "moving_count")


@query("with t as (select event_id, user_id as cust_id, ts, cast(round(value * 100) as bigint) as value_cents, lag(cast(round(value * 100) as bigint)) over (partition by user_id order by event_id) as b from events) select event_id, cust_id, value_cents - b as step from t where b is not null and b <> value_cents")
def upper_steps(spark: SparkSession, sf_dir: str) -> DataFrame:
    return upper.steps(tables.ticks(spark, sf_dir).select("event_id", "cust_id", "value_cents"), ["cust_id"], "event_id", "value_cents").select("event_id", "cust_id", "step")


# Other pairs.

SIZES = Constants.of("n_chars", ">", [500, 1000, 2000, 5000, 10000])
LANGS = Constants.of("lang", "=", ["de", "fr", "xx"])


def _marks(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame]:
    return table(spark, sf_dir, "documents").select("doc_id", "lang", "source", "n_chars"), table(spark, sf_dir, "labels")


def _p2(name: str, c: Constants) -> None:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        docs, marks = _marks(spark, sf_dir)
        return strategies.guarded_join_first_r(W.make_delta(docs, "doc_id", X), marks, c, ["doc_id"])

    query(f"select c.const_id, d.doc_id, d.lang, d.source, d.n_chars, l.quality, l.toxic, case when {W.bucket_sql('d.doc_id')} < 100 then 1 else -1 end as _w from documents d join labels l using (doc_id) join {values_sql(c)} on d.{c.attr} {c.op} c.const_val where {W.bucket_sql('d.doc_id')} < 200", name)(run)


_p2("p2_documents_range", SIZES)
_p2("p2_documents_lang", LANGS)

VALUES = Constants.of("value_cents", ">", [1000, 5000, 10000, 20000])
KS = Constants.of("k", "=", list(range(0, 100, 10)))
_TICK_SQL = "select event_id, user_id as cust_id, event_type, cast(round(value * 100) as bigint) as value_cents, cast(json_extract_string(props, '$.k') as integer) as k from events"


def _p3(name: str, c: Constants) -> None:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        t = signed(tables.ticks(spark, sf_dir).drop("ts"))
        cust = table(spark, sf_dir, "customer").select(F.col("c_custkey").alias("cust_id"), F.col("c_mktsegment").alias("market"))
        return strategies.guarded_join_first_r(t, cust, c, ["cust_id"])

    query(f"select c.const_id, t.*, c_mktsegment as market, 1 as _w from ({_TICK_SQL}) t join customer on cust_id = c_custkey join {values_sql(c)} on t.{c.attr} {c.op} c.const_val", name)(run)


_p3("p3_events_range", VALUES)
_p3("p3_events_json_key", KS)


@query(f"with t as (select l_orderkey as order_id, cast(l_quantity as bigint) as qty, case when {W.bucket_sql('l_orderkey')} < 100 then 1 else -1 end as w from lineitem where {W.bucket_sql('l_orderkey')} < 200) select const_id, qty, o_orderstatus as status, cast(sum(w) as integer) as _w from t join orders on order_id = o_orderkey join (values (0, 10), (1, 25), (2, 40)) as c(const_id, const_val) on qty > const_val group by all having sum(w) <> 0")
def p4_lineitem_bag(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A bag of equal rows: weights sum up."""
    d = consolidate(W.make_delta(tables.lines(spark, sf_dir).select("order_id", "qty"), "order_id", X))
    o = table(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("order_id"), F.col("o_orderstatus").alias("status"))
    return consolidate(strategies.join_first(d, o, Constants.of("qty", ">", [10, 25, 40]), ["order_id"]).select("const_id", "qty", "status", WEIGHT))


BRANDS = Constants.of("brand", "=", ["Brand#11", "Brand#12", "Brand#23", "Brand#34", "Brand#45"])


@query(f"select c.const_id, p_partkey as part_id, p_brand as brand, l_orderkey as order_id, l_linenumber as line, count(*) as n from part join lineitem on p_partkey = l_partkey join {values_sql(BRANDS)} on p_brand = c.const_val group by all")
def p6_part_brand(spark: SparkSession, sf_dir: str) -> DataFrame:
    parts = table(spark, sf_dir, "part").select(F.col("p_partkey").alias("part_id"), F.col("p_brand").alias("brand"))
    li = table(spark, sf_dir, "lineitem").select(F.col("l_partkey").alias("part_id"), F.col("l_orderkey").alias("order_id"), F.col("l_linenumber").alias("line"))
    return strategies.select_first_r(signed(parts), li, BRANDS, ["part_id"]).groupBy("const_id", "part_id", "brand", "order_id", "line").agg(F.count("*").alias("n"))


@query("select c.const_id, s_suppkey, n_name, r_name from supplier join nation on s_nationkey = n_nationkey join region on n_regionkey = r_regionkey join (values (0, 0), (1, 5000)) as c(const_id, const_val) on s_acctbal > const_val")
def p7_supplier_region(spark: SparkSession, sf_dir: str) -> DataFrame:
    sup = signed(table(spark, sf_dir, "supplier").withColumnRenamed("s_nationkey", "n_nationkey"))
    nat, reg = table(spark, sf_dir, "nation").withColumnRenamed("n_regionkey", "r_regionkey"), table(spark, sf_dir, "region")
    return strategies.chain(sup, [(nat, ["n_nationkey"]), (reg, ["r_regionkey"])], Constants.of("s_acctbal", ">", [0, 5000]), select_position=2).select("const_id", "s_suppkey", "n_name", "r_name")


@query("with t as (select conv_id, count(*) as turns from conversations group by conv_id) select c.const_id, v.conv_id, v.turn, v.role, t.turns from conversations v join t using (conv_id) join (values (0, 'user'), (1, 'assistant')) as c(const_id, const_val) on v.role = c.const_val")
def p8_conversation_role(spark: SparkSession, sf_dir: str) -> DataFrame:
    v = table(spark, sf_dir, "conversations").select("conv_id", "turn", "role")
    turns = v.groupBy("conv_id").agg(F.count("*").alias("turns"))
    return strategies.select_first_r(signed(v), turns, Constants.of("role", "=", ["user", "assistant"]), ["conv_id"]).drop(WEIGHT)


# The worked example, through the engine.


def _example(spark: SparkSession, sf_dir: str, steps: str):
    from .engine import Engine

    p = Pair(spark, sf_dir)
    e = Engine(spark, scratch(spark, "example"))
    e.register_source("quotes", p.r_old)
    e.register_source("profiles", p.s_old)
    join = (JoinSpec("quotes", "profiles", ("order_id",)),)
    above = lambda q, v, up=(): e.install(StandingQuery(q, SelectPredicate("quotes", "price_cents", ">", v), join, up))
    above("q90", 9_000_000)
    above("q100", 10_000_000)
    if steps == "group":
        above("q90_by_segment", 9_000_000, (GroupBy(("segment",), ("price_cents",)),))
    if steps == "widen":
        above("q70", 7_000_000)
    e.on_change("quotes", p.dr, "e1")
    return e


@query(f"select q.query_id, e.* exclude (const_id) from ({r_event_sql(EXAMPLE)}) e join (values ('q90', 0), ('q100', 1)) as q(query_id, const_id) using (const_id)")
def example_two_queries(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = _example(spark, sf_dir, "two")
    rows = [e.results(q, "e1").select(F.lit(q).alias("query_id"), *OUT[1:]) for q in ("q90", "q100")]
    return rows[0].unionByName(rows[1])


@query(f"select segment, cast(sum(_w) as bigint) as cnt, cast(sum(_w * price_cents) as bigint) as sum_price_cents from ({r_event_sql(Constants.of('price_cents', '>', [9_000_000]))}) group by segment")
def example_group_by(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A third query with a group-by on top reuses the first one's constant."""
    return _example(spark, sf_dir, "group").results("q90_by_segment", "e1").select("segment", "cnt", "sum_price_cents")


@query(r_event_sql(WIDER))
def example_widen(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A fourth query with a weaker constant widens the guard before the event."""
    e = _example(spark, sf_dir, "widen")
    rows = None
    for q in ("q90", "q100", "q70"):
        one = e.results(q, "e1").select(*OUT)
        rows = one if rows is None else rows.unionByName(one)
    return rows


@query(f"{pair_sql()} select r.*, s.n_lines, s.qty from r_new r join s_old s using (order_id) where r.price_cents > 7000000")
def example_snapshot(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The widened query's whole answer after the event, from the stored intermediate."""
    return _example(spark, sf_dir, "widen").snapshot("q70").select(*R_COLS, *S_COLS)


# Cost models.


def _model_sql(name: str) -> str:
    """The formulas once more, over a table of parameters."""
    rows = []
    for x, p in cost.figures()[name]:
        rows.append(f"({float(x)!r}::double, {p.m}::double, {p.g!r}::double, {p.u!r}::double, {p.d_r!r}::double, {p.d_s!r}::double, {p.s_per_r!r}::double, {p.fired!r}::double, {p.op == 'equality'})")
    pages = "0.06"
    yao = lambda m, k: f"case when {m} <= 0 or {k} <= 0 then 0.0 when {m} <= 1 then {m} else {m} * (1 - pow(1 - 1 / {m}, {k})) end"
    match_ = lambda t: f"case when eq then ({t} + m) * 0.00037 else {t} * m * 0.00036 end"

    def jf(d: str, n: str, u: str, left: str, right: str) -> str:
        met = f"(0.0002 * {d} * {n})"
        stored_ = f"({u} * 0.0002 * 5000 * 5000)"
        io = f"({pages} * {d} + {pages} * {n} + 2 * {pages} * {u} * {met} + m / 200 + g * {pages} * {met})"
        keep = f"(0.5 * {pages} * {u} * {met} + 2 * ({yao(f'({pages} * {stored_})', f'(0.5 * {u} * {met})')}))"
        return f"({io} * 0.002 + {keep} * 0.002 + ({left} + {right}) * 0.00037 + ({match_(f'({u} * {met})')}))"

    sf_r = f"""(({pages} * dr + m / 200 + k * g * {pages} * dr + k * (g * {pages} * dr + {pages} * 5000 + {pages} * 0.0002 * g * dr * 5000)) * 0.002
      + k * (0.5 * g * {pages} * dr + 2 * m * ({yao(f'({pages} * (g / m) * 5000)', '(0.5 * (g / m) * dr)')})) * 0.002 + ({match_('dr')}) + k * (g * dr + m * 5000) * 0.00037)"""
    sf_s = f"(({pages} * ds + g * {pages} * 5000 + {pages} * 0.0002 * g * 5000 * ds) * 0.002 + (g * 5000 + m * ds) * 0.00037)"
    ind_r = f"(({pages} * dr + {pages} * 5000 + 1000 / m * {pages} * 0.0002 * g * dr * 5000) * 0.002 + 1000 * dr * 0.00036 + 1000 * (g / m * dr + 5000) * 0.00037)"
    ind_s = f"(({pages} * ds + {pages} * 5000 + 1000 / m * {pages} * 0.0002 * g * ds * 5000) * 0.002 + 1000 * 5000 * 0.00036 + 1000 * (g / m * 5000 + ds) * 0.00037)"
    both = {
        "select_first": (sf_r, sf_s), "join_first": (jf("dr", "5000", "1", "dr", "5000"), jf("ds", "5000", "1", "ds", "5000")),
        "guarded_join_first": (jf("dr", "5000", "u", "u * dr", "5000"), jf("ds", "5000", "u", "ds", "u * 5000")), "independent": (ind_r, ind_s),
    }
    parts = " union all ".join(f"select x, '{s}' as strategy, f, {r} as r, {t} as t from p" for s, (r, t) in both.items())
    return f"""with p(x, m, g, u, dr, ds, f, k, eq) as (values {', '.join(rows)}), q as ({parts})
select '{name}' as figure, x, strategy, 'R' as event, round(r, 6) as seconds from q union all select '{name}', x, strategy, 'S', round(t, 6) from q union all select '{name}', x, strategy, 'average', round((r + f * t) / (1 + f), 6) from q"""


def _model(figure: str) -> None:
    query(_model_sql(figure), f"model_{figure}")(lambda spark, d, figure=figure: spark.createDataFrame(cost.figure_rows(figure), "figure string, x double, strategy string, event string, seconds double"))


for _f in cost.figures():
    _model(_f)


@query(f"select strategy, round(seconds, 2) as seconds from ({_model_sql('fig_4_3')}) where x = 100 and event = 'average'")
def model_defaults(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.createDataFrame([(s, round(cost.average(s, cost.CostParams()), 2)) for s in cost.STRATEGIES], "strategy string, seconds double")


# Counters.

_N = f"""{pair_sql()}, d as (select * from r where {W.bucket_sql('order_id')} < 200), c as (select * from {values_sql(RANGE)}),
n as (select (select count(*) from d) as d, (select count(*) from s_old) as n_s, (select count(*) from d join c on d.price_cents > c.const_val) as tagged, (select count(distinct const_id) from d join c on d.price_cents > c.const_val) as fired,
 (select count(*) from d join s_old using (order_id)) as met, (select count(*) from d join s_old using (order_id) join c on d.price_cents > c.const_val) as out, (select count(*) from d where price_cents > (select min(const_val) from c)) as let, (select count(*) from d join s_old using (order_id) where price_cents > (select min(const_val) from c)) as let_met)"""
_PG = "* 0.06"
_ROWS = [
    ("select_first", "match", "tagged", "d * 20", "0", f"d {_PG} + 0.1", f"tagged {_PG}"), ("select_first", "join", "out", "0", "tagged + fired * n_s", f"tagged {_PG} + n_s {_PG}", f"out {_PG}"),
    ("join_first", "join", "met", "0", "d + n_s", f"d {_PG} + n_s {_PG}", f"met {_PG}"), ("join_first", "match", "out", "met * 20", "0", f"met {_PG} + 0.1", f"out {_PG}"),
    ("guarded_join_first", "join", "let_met", "0", "let + n_s", f"d {_PG} + n_s {_PG}", f"let_met {_PG}"), ("guarded_join_first", "match", "out", "let_met * 20", "0", f"let_met {_PG} + 0.1", f"out {_PG}"),
    ("independent", "queries", "out * 5", "d * 100", "tagged * 5 + n_s * 100", f"d {_PG} + n_s {_PG}", f"out * 5 {_PG}"),
]
_UNITS = " union all ".join(f"select '{a}' as strategy, 'R' as event, '{b}' as step, cast({r} as bigint) as rows, cast({e} as bigint) as predicate_evals, cast({h} as bigint) as hash_steps, round(cast({i} as double), 6) as pages_read, round(cast({o} as double), 6) as pages_written from n" for a, b, r, e, h, i, o in _ROWS)


def _counted(spark: SparkSession, sf_dir: str) -> DataFrame:
    p = Pair(spark, sf_dir)
    return counters.units(p.dr, p.s_old, RANGE, KEY, queries=100)


@query(f"{_N} {_UNITS}")
def counters_units(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _counted(spark, sf_dir)


@query(f"select strategy, step, cast(sum(predicate_evals) as bigint) as predicate_evals, cast(sum(hash_steps) as bigint) as hash_steps, cast(grouping(strategy) * 2 + grouping(step) as integer) as level from ({_N} {_UNITS}) group by cube (strategy, step)")
def counters_cube(spark: SparkSession, sf_dir: str) -> DataFrame:
    return counters.by_cube(_counted(spark, sf_dir))


@query(f"{_N} select 'select_first' as strategy, cast(fired + 1 as integer) as n_joins from n union all select 'join_first', 2 union all select 'guarded_join_first', 2 union all select 'independent', 40")
def counters_joins(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Joins with the other source, read off the plans of an R event, and the one with the constants that grouped forms have."""
    p = Pair(spark, sf_dir)
    plans = {
        "select_first": strategies.select_first_r(p.dr, p.s_old, RANGE, KEY, variant="per_group"), "join_first": strategies.join_first(p.dr, p.s_old, RANGE, KEY), "guarded_join_first": strategies.guarded_join_first_r(p.dr, p.s_old, RANGE, KEY),
        "independent": strategies.independent(p.dr, p.s_old, _QUERIES_40, RANGE.attr, RANGE.op, KEY),
    }
    return spark.createDataFrame([(name, counters.joins_in(df, KEY[0]) + (name != "independent")) for name, df in plans.items()], "strategy string, n_joins int")


# Surface: documents, JSON, joins, sets, functions.


@query(f"{pair_sql()} select * from r")
def xml_round_trip(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Quotes written as XML documents of repeated elements and read back with the declared schema."""
    path, q = scratch(spark, "xml"), quotes(spark, sf_dir)
    tables.write_xml(q, path, "Quotes", "Quote")
    return tables.xml(spark, path, "Quote", q.schema).select(*R_COLS)


def _files(fmt: str) -> None:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        path, n = scratch(spark, fmt), table(spark, sf_dir, "nation")
        n.write.format(fmt).save(path)
        return tables.files(spark, path, fmt, n.schema)

    query("select * from nation", f"{fmt}_round_trip")(run)


for _k in ("json", "csv", "orc"):
    _files(_k)


@query("select r_regionkey, r_name from region")
def text_round_trip(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Rows as lines of text, a JSON object each, and back."""
    path, n = scratch(spark, "text"), table(spark, sf_dir, "region").select("r_regionkey", "r_name")
    n.select(F.to_json(F.struct(*n.columns)).alias("value")).write.text(path)
    return tables.files(spark, path, "text", "value string").select(F.from_json("value", n.schema.simpleString()).alias("r")).select("r.*")


@query(f"select const_id, event_id, cust_id, k from ({_TICK_SQL}) t join {values_sql(KS)} on t.k = c.const_val")
def json_equality(spark: SparkSession, sf_dir: str) -> DataFrame:
    return match.match_constants(tables.ticks(spark, sf_dir), KS).select("const_id", "event_id", "cust_id", "k")


@query("with o as (select o_custkey as cust_id, o_orderkey % 31 * 24 as at, max(o_orderkey) as order_id from orders group by all), e as (select event_id, user_id as cust_id, cast(floor(epoch(ts) / 3600) as bigint) - 473352 as at from events) select e.event_id, e.cust_id, e.at as hour, o.order_id from e asof left join o on e.cust_id = o.cust_id and e.at >= o.at")
def asof_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Each event with its customer's latest order that isn't after it (orders are given hours of the month)."""
    o = table(spark, sf_dir, "orders").groupBy(F.col("o_custkey").alias("cust_id"), (F.col("o_orderkey") % 31 * 24).alias("at")).agg(F.max("o_orderkey").alias("order_id"))
    e = tables.ticks(spark, sf_dir).select("event_id", "cust_id", (F.floor(F.unix_timestamp("ts") / 3600) - F.lit(473_352)).cast("long").alias("at"))
    return joins.asof(e, o, ["cust_id"], "at", "at", ["order_id"]).withColumnRenamed("at", "hour")


@query("select a.o_orderkey as a_id, b.o_orderkey as b_id from orders a join orders b on abs(cast(round(a.o_totalprice * 100) as bigint) - cast(round(b.o_totalprice * 100) as bigint)) <= 200 and a.o_orderkey < b.o_orderkey")
def band_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    q = quotes(spark, sf_dir)
    a, b = q.select(F.col("order_id").alias("a_id"), F.col("price_cents").alias("a_price")), q.select(F.col("order_id").alias("b_id"), F.col("price_cents").alias("b_price"))
    return joins.band(a, b, "a_price", "b_price", 200).where("a_id < b_id").select("a_id", "b_id")


@query("select event_type, c_mktsegment as market, count(*) as n from events join customer on user_id = c_custkey group by all")
def salted_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = tables.ticks(spark, sf_dir).select("event_id", "cust_id", "event_type")
    c = table(spark, sf_dir, "customer").select(F.col("c_custkey").alias("cust_id"), F.col("c_mktsegment").alias("market"))
    return joins.salted(e, c, ["cust_id"], 8).groupBy("event_type", "market").agg(F.count("*").alias("n"))


@query(f"{pair_sql()} select * from r where segment in ({', '.join(str(v) for _, v in EQUAL.rows)})")
def semi_guard(spark: SparkSession, sf_dir: str) -> DataFrame:
    return match.guarded(quotes(spark, sf_dir), EQUAL, "semi").select(*R_COLS)


@query(f"{pair_sql()} select * from r where segment not in ({', '.join(str(v) for _, v in EQUAL.rows)})")
def anti_guard(spark: SparkSession, sf_dir: str) -> DataFrame:
    return match.outside_guard(quotes(spark, sf_dir), EQUAL).select(*R_COLS)


@query(f"{pair_sql()} select * from r where not price_cents > {min(v for _, v in RANGE.rows)}")
def outside_range_guard(spark: SparkSession, sf_dir: str) -> DataFrame:
    return match.outside_guard(quotes(spark, sf_dir), RANGE)


@query("select o_orderstatus as status, o_orderpriority as priority, count(*) as n, cast(grouping(o_orderstatus) * 2 + grouping(o_orderpriority) as integer) as level from orders group by grouping sets ((o_orderstatus, o_orderpriority), (o_orderstatus), ())")
def grouping_sets_report(spark: SparkSession, sf_dir: str) -> DataFrame:
    o = table(spark, sf_dir, "orders").select(F.col("o_orderstatus").alias("status"), F.col("o_orderpriority").alias("priority"))
    return o.groupingSets([["status", "priority"], ["status"], []], "status", "priority").agg(F.count("*").alias("n"), F.grouping_id().cast("int").alias("level")).select("status", "priority", "n", "level")


@query("select cast(floor(quantile_cont(cast(round(o_totalprice * 100) as bigint), 0.1)) as bigint) as p10, cast(floor(quantile_cont(cast(round(o_totalprice * 100) as bigint), 0.5)) as bigint) as p50, cast(floor(quantile_cont(cast(round(o_totalprice * 100) as bigint), 0.9)) as bigint) as p90 from orders")
def percentile_constants(spark: SparkSession, sf_dir: str) -> DataFrame:
    q = F.percentile("price_cents", F.array(F.lit(0.1), F.lit(0.5), F.lit(0.9)))
    return quotes(spark, sf_dir).agg(q.alias("q")).select(*[F.floor(F.col("q")[k]).cast("long").alias(n) for k, n in enumerate(("p10", "p50", "p90"))])


@query("with t as (select l_suppkey as supp_id, cast(l_quantity as bigint) as qty, l_orderkey % 2 as h from lineitem), a as (select supp_id, qty from t where h = 0), b as (select supp_id, qty from t where h = 1) select *, 'left' as side from (select * from a except all select * from b) union all select *, 'both' from (select * from a intersect all select * from b)")
def setops_bag(spark: SparkSession, sf_dir: str) -> DataFrame:
    t = tables.lines(spark, sf_dir)
    a, b = t.where("order_id % 2 = 0").select("supp_id", "qty"), t.where("order_id % 2 = 1").select("supp_id", "qty")
    return a.exceptAll(b).withColumn("side", F.lit("left")).unionByName(a.intersectAll(b).withColumn("side", F.lit("both")))


@query("with t as (select l_suppkey as supp_id, cast(l_quantity as bigint) as qty, l_orderkey % 2 as h from lineitem), a as (select supp_id, qty from t where h = 0), b as (select supp_id, qty from t where h = 1) select *, 'left' as side from (select * from a except select * from b) union all select *, 'both' from (select * from a intersect select * from b) union all select *, 'any' from (select * from a union select * from b)")
def setops_set(spark: SparkSession, sf_dir: str) -> DataFrame:
    t = tables.lines(spark, sf_dir)
    a, b = t.where("order_id % 2 = 0").select("supp_id", "qty"), t.where("order_id % 2 = 1").select("supp_id", "qty")
    parts = (("left", a.subtract(b)), ("both", a.intersect(b)), ("any", a.union(b).distinct()))
    rows = None
    for side, df in parts:
        df = df.withColumn("side", F.lit(side))
        rows = df if rows is None else rows.unionByName(df)
    return rows


@query(f"{pair_sql()} select c.const_id, r.order_id from r join {values_sql(EXAMPLE)} on r.price_cents > c.const_val")
def udtf_split(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Routing by a Python table function, the row-at-a-time counterpart of the shared selection."""
    spark.udtf.register("split_rows", udfs.split_rows(list(EXAMPLE.rows), ">"))
    quotes(spark, sf_dir).createOrReplaceTempView("quotes_for_split")
    return spark.sql("select s.const_id, q.order_id from quotes_for_split q, lateral split_rows(q.price_cents) s")


@query("select page, round(case when page <= 1 then page else page * (1 - pow(1 - 1 / page, 50)) end, 6) as touched from (select cast(o_orderkey % 100 as double) as page from orders where o_orderkey % 100 > 0 group by 1)")
def yao_function(spark: SparkSession, sf_dir: str) -> DataFrame:
    udfs.register_sql(spark)
    pages = table(spark, sf_dir, "orders").select((F.col("o_orderkey") % 100).cast("double").alias("page")).where("page > 0").distinct()
    return pages.select("page", F.round(F.expr("yao_pages(page, 50d)"), 6).alias("touched"))


@query("select bucket, count(*) as n from (select cast(least(floor((cast(round(o_totalprice * 100) as bigint) - 100000) / 4990000.0), 9) as bigint) + 1 as bucket from orders) group by bucket")
def histogram(spark: SparkSession, sf_dir: str) -> DataFrame:
    b = F.least(F.width_bucket("price_cents", F.lit(LOW), F.lit(HIGH), F.lit(10)), F.lit(10))
    return quotes(spark, sf_dir).groupBy(b.cast("long").alias("bucket")).agg(F.count("*").alias("n"))


@query("select u.user_id as cust_id, u.event_id as first_id, v.event_id as second_id from events u join events v on u.user_id = v.user_id and u.event_id < v.event_id where u.event_type = 'purchase' and v.event_type = 'purchase'")
def self_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    t = tables.ticks(spark, sf_dir).where("event_type = 'purchase'").select("cust_id", "event_id")
    return t.withColumnRenamed("event_id", "first_id").join(t.withColumnRenamed("event_id", "second_id"), "cust_id").where("first_id < second_id")


@query("select d.doc_id, d.lang, l.quality from documents d left join labels l using (doc_id)")
def left_join_recompute(spark: SparkSession, sf_dir: str) -> DataFrame:
    """An outer join stands outside the groups: it is computed in full."""
    docs, marks = _marks(spark, sf_dir)
    return docs.join(marks, "doc_id", "left").select("doc_id", "lang", "quality")


@query("select * from (select cast(s.p as double) as share, cast(j.m as integer) as constants, s.p * j.m as cells from (values (1), (2), (3)) as s(p), (values (10), (20)) as j(m))")
def constants_cross(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Pairs of constants of two selections on one path: a product of two driver-sized sets."""
    a, b = spark.createDataFrame([(k,) for k in (1, 2, 3)], "p int"), spark.createDataFrame([(k,) for k in (10, 20)], "m int")
    return a.crossJoin(b).select(F.col("p").cast("double").alias("share"), F.col("m").alias("constants"), (F.col("p") * F.col("m")).alias("cells"))


@query(f"{pair_sql()} select segment, cast(count(*) filter (where status = 1) as bigint) as above, cast(count(*) filter (where status = 0) as bigint) as below from (select segment, case when price_cents > 25000000 then 1 else 0 end as status from r) group by segment")
def pivot_report(spark: SparkSession, sf_dir: str) -> DataFrame:
    side = F.when(F.col("price_cents") > 25_000_000, "above").otherwise("below")
    return quotes(spark, sf_dir).withColumn("side", side).groupBy("segment").pivot("side", ["above", "below"]).count().na.fill(0)


@query("select count(*) as n, count(distinct user_id) as users, count(distinct event_type) as kinds, count(*) filter (where value > 50) as high from events")
def distinct_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "events").agg(F.count("*").alias("n"), F.countDistinct("user_id").alias("users"), F.countDistinct("event_type").alias("kinds"), F.count_if(F.col("value") > 50).alias("high"))


@query()
def shared_event_checksum(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Order-insensitive checksums of all strategies' results for one R event: equal rows, equal sums."""
    p = Pair(spark, sf_dir)
    forms = {
        "select_first": strategies.select_first_r(p.dr, p.s_old, RANGE, KEY), "select_first_rank": strategies.select_first_r(p.dr, p.s_old, RANGE, KEY, variant="rank"), "join_first": strategies.join_first(p.dr, p.s_old, RANGE, KEY),
        "guarded_join_first": strategies.guarded_join_first_r(p.dr, p.s_old, RANGE, KEY), "recompute": strategies.recompute_diff(p.r_old, p.r_new, p.s_old, p.s_old, RANGE, KEY),
    }
    rows = None
    for name, df in forms.items():
        one = D.checksum(out(df)).withColumn("strategy", F.lit(name))
        rows = one if rows is None else rows.unionByName(one)
    return rows


# Streams, run over all that is there; the SQL is the batch result.


def _event_stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = table(spark, sf_dir, "events")
    path, several = stream.arrivals(rows, "ts")
    raw = stream.source(spark, path, rows.schema, files_per_batch=several)
    return raw.select("event_id", F.col("ts").cast("timestamp").alias("ts"), F.col("user_id").alias("cust_id"), "event_type", F.round(F.col("value") * 100).cast("long").alias("value_cents"), F.get_json_object("props", "$.k").cast("int").alias("k"))


def _market(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "customer").select(F.col("c_custkey").alias("cust_id"), F.col("c_mktsegment").alias("market"))


_STREAM_SQL = f"select c.const_id, t.event_id, t.cust_id, t.value_cents, c_mktsegment as market, 1 as _w from ({_TICK_SQL}) t join customer on cust_id = c_custkey join {values_sql(VALUES)} on t.value_cents > c.const_val"
_STREAM_COLS = ["const_id", "event_id", "cust_id", "value_cents", "market", WEIGHT]


@query(_STREAM_SQL)
def stream_events_sf(spark: SparkSession, sf_dir: str) -> DataFrame:
    return stream.to_table(stream.select_first_stream(_event_stream(spark, sf_dir), _market(spark, sf_dir), VALUES, ["cust_id"]).select(*_STREAM_COLS), "stream-sf").select(*_STREAM_COLS)


@query(_STREAM_SQL)
def stream_events_jf(spark: SparkSession, sf_dir: str) -> DataFrame:
    return stream.to_table(stream.join_first_stream(_event_stream(spark, sf_dir), _market(spark, sf_dir), VALUES, ["cust_id"]).select(*_STREAM_COLS), "stream-jf").select(*_STREAM_COLS)


@query(_STREAM_SQL)
def stream_events_gjf(spark: SparkSession, sf_dir: str) -> DataFrame:
    return stream.to_table(stream.join_first_stream(_event_stream(spark, sf_dir), _market(spark, sf_dir), VALUES, ["cust_id"], guard=True).select(*_STREAM_COLS), "stream-gjf").select(*_STREAM_COLS)


@query("select date_trunc('day', ts) as start, event_type, count(*) as cnt, cast(sum(cast(round(value * 100) as bigint)) as bigint) as total from events group by all")
def stream_windowed_upper(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Daily counts and sums in complete mode, so that open windows show as well."""
    rows = stream.to_table(stream.windowed(_event_stream(spark, sf_dir), "ts", ["event_type"], "value_cents"), "stream-windows", mode="complete")
    return rows.select(F.col("start").cast("timestamp_ntz").alias("start"), "event_type", "cnt", "total")


@query("select event_id, event_type from events")
def stream_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every event twice in the stream, once in the result."""
    twice = _event_stream(spark, sf_dir).withColumn("copy", F.explode(F.array(F.lit(1), F.lit(2))))
    return stream.to_table(stream.without_replays(twice, "event_id", "ts").select("event_id", "event_type"), "stream-dedup").select("event_id", "event_type")


@query(f"select c.const_id, t.event_id, t.cust_id, t.value_cents, c_mktsegment as market, 1 as _w from ({_TICK_SQL}) t join customer on cust_id = c_custkey join {values_sql(Constants.of('value_cents', '>', [5000, 10000]))} on t.value_cents > c.const_val")
def stream_engine(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The engine fed by micro-batches, each an event of its own."""
    from .engine import Engine

    src = _event_stream(spark, sf_dir).select("event_id", "cust_id", "value_cents")
    e = Engine(spark, scratch(spark, "stream-engine"))
    e.register_source("ticks", tables.ticks(spark, sf_dir).select("event_id", "cust_id", "value_cents").limit(0))
    e.register_source("market", _market(spark, sf_dir))
    join = (JoinSpec("ticks", "market", ("cust_id",)),)
    for v in (5000, 10000):
        e.install(StandingQuery(f"above{v}", SelectPredicate("ticks", "value_cents", ">", v), join))
    stream.feed_engine(e, "ticks", src, scratch(spark, "stream-engine-state"))
    from .sources.sinks import read_results

    return read_results(spark, f"{e.root}/results/g0").select("const_id", "event_id", "cust_id", "value_cents", "market", WEIGHT)


@query(f"with t as ({_TICK_SQL}), v as (select cust_id, value_cents, row_number() over (partition by cust_id order by event_id) as n from t) select cust_id, cast(count(*) * 2 - 1 as bigint) as n_changes, 1 as net from v group by cust_id")
def stream_upserts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Events as new versions of their customer: each takes back the version before it."""
    rows = stream.to_table(stream.upserts_to_changes(_event_stream(spark, sf_dir), "cust_id", ["value_cents"]), "stream-upserts")
    return rows.groupBy("cust_id").agg(F.count("*").alias("n_changes"), F.sum(WEIGHT).cast("int").alias("net"))


@query("select a.event_id as left_id, b.event_id as right_id, 1 as _w from events a join events b on a.user_id = b.user_id and b.ts between a.ts - interval 1 hour and a.ts + interval 1 hour where a.event_type = 'click' and b.event_type = 'purchase'")
def stream_joined_logs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Two streams joined on key and time, as signed logs."""
    base = signed(_event_stream(spark, sf_dir))
    a = base.where("event_type = 'click'").select("cust_id", F.col("event_id").alias("left_id"), F.col("ts").alias("left_ts"), WEIGHT)
    b = base.where("event_type = 'purchase'").select("cust_id", F.col("event_id").alias("right_id"), F.col("ts").alias("right_ts"), WEIGHT)
    return stream.to_table(stream.joined_logs(a, b, ["cust_id"], "left_ts", "right_ts", "1 hour").select("left_id", "right_id", WEIGHT), "stream-logs").select("left_id", "right_id", WEIGHT)


# More of the surface.


@query("select user_id as cust_id, event_id, event_type from (select *, row_number() over (partition by user_id order by event_id desc) as n from events) where n = 1")
def latest_version(spark: SparkSession, sf_dir: str) -> DataFrame:
    return upper.latest(tables.ticks(spark, sf_dir), ["cust_id"], "event_id").select("cust_id", "event_id", "event_type")


@query(f"{pair_sql()} select order_id, cast(ntile(4) over (partition by segment order by price_cents, order_id) as integer) as quarter, round(percent_rank() over (partition by segment order by price_cents, order_id), 9) as place from r")
def upper_ntile(spark: SparkSession, sf_dir: str) -> DataFrame:
    w = Window.partitionBy("segment").orderBy("price_cents", "order_id")
    return quotes(spark, sf_dir).select("order_id", F.ntile(4).over(w).cast("int").alias("quarter"), F.round(F.percent_rank().over(w), 9).alias("place"))


@query(f"{pair_sql()} select * from r")
def xml_column_round_trip(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Rows as XML strings in a column and back: the construct list of a query and the scan of its documents."""
    q = quotes(spark, sf_dir)
    made = q.select(F.to_xml(F.struct(*R_COLS)).alias("doc"))
    return made.select(F.from_xml("doc", "order_id long, price_cents long, segment int").alias("r")).select("r.*")


@query("select c.const_id, vec_id, len(embedding) as width, case when (vec_id * 7919 + 104729) % 1000 < 100 then 1 else -1 end as _w from embeddings join (values (0, 1), (1, 3)) as c(const_id, const_val) on label = c.const_val where (vec_id * 7919 + 104729) % 1000 < 200")
def payload_embeddings(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Vectors carried through as payload."""
    d = W.make_delta(table(spark, sf_dir, "embeddings"), "vec_id", X)
    return match.match_constants(d, Constants.of("label", "=", [1, 3])).select("const_id", "vec_id", F.size("embedding").cast("long").alias("width"), WEIGHT)


@query("with p as (select item_id, md5(text) as h, (item_id * 7919 + 104729) % 1000 as b from benchmark) select item_id, h, cast(sum(w) as integer) as _w from (select item_id, h, 1 as w from p where b < 100 or b >= 200 union all select item_id, h, -1 from p where b >= 100) group by all having sum(w) <> 0")
def diff_benchmark(spark: SparkSession, sf_dir: str) -> DataFrame:
    b = table(spark, sf_dir, "benchmark").select("item_id", F.md5("text").alias("h"))
    return D.diff_keyed(W.old_snapshot(b, "item_id", X), W.new_snapshot(b, "item_id", X), ["item_id"])


@query("with e as (select event_id, user_id as cust_id, epoch_us(ts) as t from events), g as (select *, case when t - lag(t) over (partition by cust_id order by t) < 21600000000 then 0 else 1 end as fresh from e), n as (select *, sum(fresh) over (partition by cust_id order by t rows unbounded preceding) as k from g) select cust_id, min(t) as start_us, count(*) as cnt from n group by cust_id, k")
def stream_sessions(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Sessions of customers with gaps of six hours."""
    rows = stream.to_table(stream.sessions(_event_stream(spark, sf_dir), "ts", ["cust_id"], "6 hours"), "stream-sessions", mode="complete")
    return rows.select("cust_id", F.unix_micros("start").alias("start_us"), "cnt")


@query(f"{pair_sql()} select order_id, price_cents, segment from r_old r where exists (select 1 from s_old s where s.order_id = r.order_id and s.qty > 100)")
def exists_in_other(spark: SparkSession, sf_dir: str) -> DataFrame:
    p = Pair(spark, sf_dir)
    return p.r_old.join(p.s_old.where("qty > 100"), KEY, "left_semi")


@query(f"{pair_sql()} select c.const_id, r.segment, count(*) as n, cast(sum(s.qty) as bigint) as qty from r_new r join s_new s using (order_id) join {values_sql(EXAMPLE)} on r.price_cents > c.const_val group by all")
def sql_views(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The engine's stored relations as views, asked in SQL after an event of each source."""
    from .engine import Engine

    p = Pair(spark, sf_dir)
    e = Engine(spark, scratch(spark, "views"), strategy="join_first")
    e.register_source("quotes", p.r_old)
    e.register_source("profiles", p.s_old)
    for i, v in EXAMPLE.rows:
        e.install(StandingQuery(f"v{i}", SelectPredicate("quotes", "price_cents", ">", v), (JoinSpec("quotes", "profiles", ("order_id",)),)))
    e.on_change("quotes", p.dr, "r")
    e.on_change("profiles", p.ds, "s")
    e.register_views()
    EXAMPLE.frame(spark, "bigint").createOrReplaceTempView("example_constants")
    return spark.sql("select c.const_id, m.segment, count(*) as n, sum(m.qty) as qty from mid_g0 m join example_constants c on m.price_cents > c.const_val group by all")


def _engine(spark: SparkSession, sf_dir: str, **how):
    from .engine import Engine

    p = Pair(spark, sf_dir)
    e = Engine(spark, scratch(spark, "engine"), **how)
    e.register_source("quotes", p.r_old)
    e.register_source("profiles", p.s_old)
    return p, e


@query(f"{pair_sql()} select segment, count(*) as n, cast(sum(qty) as bigint) as qty from r_new join s_old using (order_id) where price_cents > 9000000 group by segment")
def engine_retry_event(spark: SparkSession, sf_dir: str) -> DataFrame:
    """An event that fails after its first group, tried again by a new engine on the same folder, and told again: it counts once."""
    from .engine import Engine

    p, e = _engine(spark, sf_dir, strategy="join_first")
    for name, op, v in (("above", ">", 9_000_000), ("below", "<", 5_000_000)):
        e.install(StandingQuery(name, SelectPredicate("quotes", "price_cents", op, v), (JoinSpec("quotes", "profiles", ("order_id",)),)))
    whole = e._event
    e._event = lambda g, *more: whole(g, *more) if g.group_id == "g0" else 1 / 0
    try:
        e.on_change("quotes", p.dr, "r")
    except ZeroDivisionError:
        e = Engine(spark, e.root)
    e.on_change("quotes", p.dr, "r")
    e.on_change("quotes", p.dr, "r")
    return e.snapshot("above").groupBy("segment").agg(F.count("*").alias("n"), F.sum("qty").alias("qty"))


_RESIDUAL = "price_cents > 9000000 and n_lines in (2, 3, 5) and cast(order_id as varchar) like '%7' and segment is not null"


@query(f"{pair_sql()} select order_id, qty, cast(sum(w) as integer) as _w from (select r.*, s.*, 1 as w from r_new r join s_old s using (order_id) where {_RESIDUAL} union all select r.*, s.*, -1 from r_old r join s_old s using (order_id) where {_RESIDUAL}) group by order_id, qty having sum(w) <> 0")
def engine_residual(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A shared selection with conditions of the query's own above it: IN, LIKE and a null test."""
    from .sql import parse

    p, e = _engine(spark, sf_dir)
    e.install(parse(f"select order_id, qty from quotes join profiles using (order_id) where {_RESIDUAL.replace('varchar', 'string')}", "q", spark))
    e.on_change("quotes", p.dr, "r")
    return e.results("q", "r")


@query(f"{pair_sql()} select segment, count(*) as cnt, cast(sum(qty) as bigint) as sum_qty from r_new join s_new using (order_id) where price_cents > 9000000 group by segment")
def engine_aggregate(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A GROUP BY above a group, kept as state through an event of each source."""
    p, e = _engine(spark, sf_dir)
    e.install(StandingQuery("q", SelectPredicate("quotes", "price_cents", ">", 9_000_000), (JoinSpec("quotes", "profiles", ("order_id",)),), (GroupBy(("segment",), ("qty",)),)))
    e.on_change("quotes", p.dr, "r")
    e.on_change("profiles", p.ds, "s")
    return e.aggregate("q")


@query(f"{pair_sql()} select const_id, order_id, price_cents, segment from r_old r join {values_sql(RANGE)} on r.price_cents > c.const_val")
def split_by_constant(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Matched rows laid out in a folder per constant and read back."""
    path, tagged = scratch(spark, "split"), match.match_constants(Pair(spark, sf_dir).r_old, RANGE).select("const_id", *R_COLS)
    match.split(tagged, path)
    return match.split_rows_of(spark, path, [i for i, _ in RANGE.rows], tagged.schema).select("const_id", *R_COLS)


# Sweeps of the study: counted units priced at the model's unit costs.

from . import experiments  # noqa: E402

QUERIES.update(experiments.SWEEPS)


def _quantiles_sql(targets: list[float]) -> str:
    points = ", ".join(repr(1 - t) for t in targets)
    return f"(select list_distinct(list_transform(quantile_cont(price_cents, [{points}]), lambda v: cast(floor(round(v, 3)) as bigint))) from r)"


def _point_sql(x: float, constants: str, attr: str = "price_cents", op: str = ">", share: float = experiments.SHARE, s_per_r: float = 1.0, queries: int = 1000, where: str = "true") -> str:
    """Counts of one setting, its steps' units, and their price: the definition of the sweeps in SQL."""
    n, p = W.share_to_x(share), cost.CostParams()
    rb, sb = W.bucket_sql("order_id"), W.bucket_sql("order_id", W.S_OFFSET)
    met = f"c on t.{attr} {op} c.v"
    let = f"{attr} {op} (select min(v) from c)" if op == ">" else f"{attr} in (select v from c)"
    t, entry = p.page_bytes / p.tuple_bytes, p.constant_bytes / p.page_bytes
    yao = lambda m, k: f"(case when {m} <= 0 or {k} <= 0 then 0.0 when {m} <= 1 then {m} else {m} * (1 - pow(1 - 1 / ({m}), {k})) end)"
    pages = lambda e: f"(({e}) / {t!r}::double)"
    matched = lambda rows: (f"({rows}) * m", "0") if op == ">" else ("0", f"({rows}) + m")
    each = f"({pages('all_tagged')} / m)"
    touched = f"(m * {yao(each, '(0.5 * tr / m)')})"
    rows = [
        ("select_first", "R", *matched("dr"), f"{pages('dr')} + m * {entry!r}", pages("tr")), ("select_first", "R", "0", "tr + tr_fired * ns", f"{pages('tr')} + case when tr_fired > 0 then {pages('ns')} else 0.0 end", pages("out_r")),
        ("select_first", "R", "0", "0", touched, f"0.5 * {pages('tr')} + {touched}"), ("select_first", "S", "0", "all_tagged + m * ds", f"{pages('all_tagged')} + {pages('ds')}", pages("out_s")),
    ]
    for name, change, mets, store in (("join_first", ("dr", "nr"), ("met_r", "met_s"), "stored"), ("guarded_join_first", ("let_dr", "let_r"), ("let_met_r", "let_met_s"), "let_stored")):
        for event, mt, hashed, raw, out_ in (("R", mets[0], f"{change[0]} + ns", "dr + ns", "out_r"), ("S", mets[1], f"{change[1]} + ds", "nr + ds", "out_s")):
            fold = yao(pages(store), f"(0.5 * {mt})")
            rows += [(name, event, "0", hashed, pages(raw), pages(mt)), (name, event, *matched(mt), f"{pages(mt)} + m * {entry!r}", pages(out_)), (name, event, "0", "0", fold, f"0.5 * {pages(mt)} + {fold}")]
    share_of = f"({queries}::double / m)"
    rows += [
        ("independent", "R", f"dr * {queries}", f"tr * {share_of} + ns * {queries}", pages("dr + ns"), pages(f"out_r * {share_of}")), ("independent", "S", f"nr * {queries}", f"all_tagged * {share_of} + ds * {queries}", pages("nr + ds"), pages(f"out_s * {share_of}")),
    ]
    price = lambda e, h, i, o: f"(trunc({e}) * {p.predicate_s!r} + trunc({h}) * {p.probe_s!r} + (round({i}, 6) + round({o}, 6)) * {p.io_s!r})"
    units = " union all ".join(f"select '{name}' as strategy, '{event}' as event, {price(e, h, i, o)} as s from n" for name, event, e, h, i, o in rows)
    both = "join so using (order_id)"
    counts = {
        "nr": "ro", "dr": "d", "ns": "so", "ds": "e", "tr": f"d t join {met}", "all_tagged": f"ro t join {met}", "let_dr": f"d where {let}", "let_r": f"ro where {let}", "met_r": f"d {both}", "met_s": "ro join e using (order_id)", "let_met_r": f"d {both} where {let}",
        "let_met_s": f"ro join e using (order_id) where {let}", "out_r": f"(select d.* from d {both}) t join {met}", "out_s": f"(select ro.* from ro join e using (order_id)) t join {met}", "stored": f"ro {both}", "let_stored": f"ro {both} where {let}", "m": "c",
    }
    n_sql = ", ".join(f"(select count(*) from {f}) as {k}" for k, f in counts.items())
    return f"""(with l as (select {constants} as l), c as (select unnest(l) as v from l), ro as (select * from r where {rb} >= {n}), so as (select * from s where {sb} >= {n}), d as (select * from r where {rb} < {2 * n} and ({where})), e as (select * from s where {sb} < {2 * n}),
n as (select {n_sql}, (select count(distinct c.v) from d t join {met}) as tr_fired), u as ({units}), w as (select strategy, sum(case when event = 'R' then s else 0 end) as a, sum(case when event = 'S' then s else 0 end) as b from u group by strategy)
select {float(x)!r}::double as x, strategy, round(a, 4) as r_seconds, round(b, 4) as s_seconds, round((a + {s_per_r!r} * b) / (1 + {s_per_r!r}), 4) as seconds from w)"""


def _sweep_sql(points: list[str]) -> str:
    return f"{pair_sql()} " + " union all ".join(f"select * from {p}" for p in points)


_MEAN = W.selectivity_targets(100, 0.2)
_DEFAULT = _quantiles_sql(_MEAN)
_SEGMENTS = lambda m: "[" + ", ".join(str(v) for _, v in W.equality_constants("segment", m).rows) + "]"
_BELOW = lambda k: "true" if k == 1 else f"price_cents <= (select list_sort(l)[1 + least(len(l) - 1, cast(round({k} * len(l)) as bigint))] from l)"
_AMONG = lambda k: "true" if k == 1 else f"list_contains({_SEGMENTS(50)}[1:{round(k * 50)}], segment) or segment % 10 <> 0"
ORACLE_SQL |= {
    "sweep_guard": _sweep_sql([_point_sql(u, _quantiles_sql(W.union_targets(100, 0.2, u))) for u in (0.21, 0.4, 0.6, 0.8, 1.0)]),
    "sweep_constants": _sweep_sql([_point_sql(m, _quantiles_sql(W.selectivity_targets(m, 20 / m))) for m in (25, 50, 100, 200, 300)]),
    "sweep_overlap": _sweep_sql([_point_sql(g, _quantiles_sql(W.selectivity_targets(100, g / 100))) for g in (5, 10, 20, 40, 70, 90)]),
    "sweep_batch": _sweep_sql([_point_sql(x, _DEFAULT, share=x) for x in (0.02, 0.2, 0.4, 0.8)]),
    "sweep_frequency": _sweep_sql([_point_sql(f, _DEFAULT, s_per_r=f) for f in (0.1, 0.5, 1.0, 2.0, 10.0)]),
    "sweep_fired": _sweep_sql([_point_sql(k, _DEFAULT, where=_BELOW(k)) for k in (0.0, 0.02, 0.1, 0.5, 1.0)]),
    "sweep_equality_constants": _sweep_sql([_point_sql(m, _SEGMENTS(m), "segment", "=") for m in (1, 2, 5, 10, 25, 50)]),
    "sweep_equality_fired": _sweep_sql([_point_sql(k, _SEGMENTS(50), "segment", "=", where=_AMONG(k)) for k in (0.0, 0.02, 0.1, 0.5, 1.0)]),
    "sweep_queries": _sweep_sql([_point_sql(n, _DEFAULT, queries=n) for n in (100, 1000, 10000)]),
}
