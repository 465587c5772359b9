"""All strategies against brute force on hand rows: duplicates, nulls, ties, missing keys, empty and cancelling batches."""

import collections

import pytest
from hypothesis import HealthCheck, given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from standing import workload as W
from standing.operators import delta as D
from standing.operators import match, strategies
from standing.operators.match import Constants

R, S = "order_id long, price_cents long, segment int", "order_id long, n_lines long"
KEY = ["order_id"]
QUOTES = [(1, 100, 1), (1, 100, 1), (2, 200, 2), (3, 300, 1), (4, None, 2), (None, 400, 3), (5, 500, None), (6, 200, 1), (7, 700, 2), (8, 50, 9)]
PROFILES = [(1, 10), (2, 20), (2, 21), (3, 30), (4, 40), (None, 50), (6, 60), (9, 90)]
GT, LT, EQ = Constants.of("price_cents", ">", [100, 200, 199, 10_000]), Constants.of("price_cents", "<", [200, 201, 1]), Constants.of("segment", "=", [1, 2, 77])


def frame(spark, rows, schema):
    return spark.createDataFrame(rows, schema)


def holds(a, op, b):
    return a is not None and {">": a > b, "<": a < b, "=": a == b}[op]


def brute(r, s, c):
    """Weighted rows of R and S in, weighted results out."""
    found = collections.Counter()
    for (k, p, g), w in r:
        for (k2, n), w2 in s:
            if k is not None and k == k2:
                for i, v in c.rows:
                    if holds(p if c.attr == "price_cents" else g, c.op, v):
                        found[i, k, p, g, n] += w * w2
    return {k: v for k, v in found.items() if v}


def bag(df):
    rows = D.consolidate(df.select("const_id", "order_id", "price_cents", "segment", "n_lines", "_w")).collect()
    return {tuple(x[:-1]): x[-1] for x in rows}


DELTA_R = [((2, 200, 2), -1), ((3, 350, 1), 1), ((3, 300, 1), -1), ((10, 900, 1), 1), ((10, 900, 1), -1), ((1, 100, 1), -1), ((9, 201, 2), 1), ((None, 900, 1), 1), ((6, None, 1), 1)]
DELTA_S = [((2, 21), -1), ((7, 70), 1), ((7, 70), 1), ((8, 80), 1), ((None, 1), 1)]


def weighted(spark, rows, schema):
    return frame(spark, [(*x, w) for x, w in rows], schema + ", _w int")


@pytest.mark.parametrize("c", [GT, LT, EQ], ids=["gt", "lt", "eq"])
@pytest.mark.parametrize("rows", [DELTA_R, [], [((x), -1) for x in QUOTES]], ids=["mixed", "empty", "delete all"])
def test_r_events(spark, c, rows):
    s, d = frame(spark, PROFILES, S), weighted(spark, rows, R)
    want = brute(rows, [(x, 1) for x in PROFILES], c)
    forms = [strategies.select_first_r(d, s, c, KEY), strategies.select_first_r(d, s, c, KEY, variant="per_group"), strategies.join_first(d, s, c, KEY), strategies.guarded_join_first_r(d, s, c, KEY)]
    if c.op == "=":
        forms += [strategies.guarded_join_first_r(d, s, c, KEY, guard=g) for g in ("isin", "semi", "bloom")]
    else:
        forms += [strategies.select_first_r(d, s, c, KEY, variant="rank"), strategies.select_first_r(d, s, c, KEY, method=match.NESTED)]
    for f in forms:
        assert bag(f) == want
    queries = W.query_constants(c, 2 * len(c))
    alone = strategies.independent(d, s, queries, c.attr, c.op, KEY)
    assert bag(alone.where(F.col("query_id").isin([f"q{i}" for i in range(len(c))])).drop("query_id")) == want


@pytest.mark.parametrize("c", [GT, LT, EQ], ids=["gt", "lt", "eq"])
def test_s_events(spark, c):
    r, d = frame(spark, QUOTES, R), weighted(spark, DELTA_S, S)
    want = brute([(x, 1) for x in QUOTES], DELTA_S, c)
    for f in (strategies.select_first_s(strategies.selected(r, c), d, KEY), strategies.select_first_s(strategies.selected(r, c), d, KEY, variant="per_group", c=c), strategies.join_first(r, d, c, KEY), strategies.guarded_join_first_s(r, d, c, KEY)):
        assert bag(f) == want
    if c.op != "=":
        assert bag(strategies.select_first_s(strategies.selected_ranked(r, c), d, KEY, variant="rank", c=c)) == want


def test_both_sources_at_once(spark):
    r_old, s_old = frame(spark, QUOTES, R), frame(spark, PROFILES, S)
    dr, ds = weighted(spark, DELTA_R, R), weighted(spark, DELTA_S, S)
    after_r, after_s = collections.Counter(QUOTES), collections.Counter(PROFILES)
    for x, w in DELTA_R:
        after_r[x] += w
    for x, w in DELTA_S:
        after_s[x] += w
    want = collections.Counter(brute(list(after_r.items()), list(after_s.items()), GT))
    want.subtract(brute([(x, 1) for x in QUOTES], [(x, 1) for x in PROFILES], GT))
    r_new = frame(spark, [x for x, w in after_r.items() for _ in range(max(w, 0))], R)
    missing = {x for x, w in after_r.items() if w < 0}
    assert not missing
    assert bag(strategies.both_sources(dr, s_old, r_new, ds, GT, KEY)) == {k: v for k, v in want.items() if v}
    del r_old


def test_guard_that_lets_all_through_changes_nothing(spark):
    c = Constants.of("price_cents", ">", [-1, 250])
    d, s = weighted(spark, DELTA_R, R), frame(spark, PROFILES, S)
    assert bag(strategies.guarded_join_first_r(d, s, c, KEY)) == bag(strategies.join_first(d, s, c, KEY))


def test_disjoint_constants_have_no_overlap(spark):
    tagged = match.match_constants(frame(spark, QUOTES, R), EQ)
    assert tagged.count() == match.guarded(frame(spark, QUOTES, R), EQ).count()


def test_widening(spark):
    r, s = frame(spark, QUOTES, R), frame(spark, PROFILES, S)
    old, new = Constants.of("price_cents", ">", [250]), Constants.of("price_cents", ">", [250, 100])
    both = strategies.joined(r, s, KEY, old).unionByName(strategies.widen_backfill(r, s, old, new, KEY))
    assert D.checksum(both).collect() == D.checksum(strategies.joined(r, s, KEY, new)).collect()


def test_inside_and_outside_the_guard_make_the_whole(spark):
    r = frame(spark, QUOTES, R)
    for c in (GT, LT, EQ):
        both = match.guarded(r, c).select(*r.columns).unionByName(match.outside_guard(r, c).select(*r.columns))
        assert D.checksum(both).collect() == D.checksum(r).collect()


def test_no_constants_match_nothing(spark):
    none = Constants.of("price_cents", ">", [])
    r = frame(spark, QUOTES, R)
    assert match.match_constants(r, none).count() == 0 and match.guarded(r, none).count() == 0


@pytest.mark.parametrize("op", [">", "<", ">=", "<="])
def test_ranks_equal_nested_loops_by_both_ways(spark, op):
    r = frame(spark, QUOTES, R)
    c = Constants.of("price_cents", op, [100, 200, 50, 199, 700])
    nested = match.match_constants(r, c, match.NESTED)
    ranked = match.match_constants(r, c, match.RANK)
    arrow = match.expand_ranks(match.rank_constants(r, c, literal_limit=0), c)
    sums = [D.checksum(x.select("const_id", *r.columns)).collect() for x in (nested, ranked, arrow)]
    assert sums[0] == sums[1] == sums[2]


@settings(max_examples=200, deadline=None, suppress_health_check=[HealthCheck.function_scoped_fixture])
@given(st.lists(st.integers(-5, 5)), st.integers(-6, 6), st.sampled_from([">", "<", ">=", "<="]))
def test_prefix_length(values, v, op):
    assert match.prefix_length(sorted(values), v, op) == sum({">": v > x, "<": v < x, ">=": v >= x, "<=": v <= x}[op] for x in values)


def test_diffs_turn_the_old_into_the_new(spark):
    old, new = frame(spark, QUOTES, R), frame(spark, QUOTES[3:] + [(1, 100, 1), (11, None, None)], R)
    d = D.diff(old, new)
    assert D.checksum(D.apply_changes(old, d)).collect() == D.checksum(new).collect()
    assert D.diff(old, old).count() == 0
    keyed_old, keyed_new = frame(spark, QUOTES[2:5], R), frame(spark, [(2, 201, 2), (4, None, 2), (12, 1, 1)], R)
    assert D.checksum(D.diff_keyed(keyed_old, keyed_new, KEY)).collect() == D.checksum(D.diff(keyed_old, keyed_new)).collect()


def test_checksums_see_weights_not_order(spark):
    from standing.functions.udfs import signed_checksum

    a = weighted(spark, [((1, 1, 1), 1), ((1, 1, 1), 1), ((2, 2, 2), -1)], R)
    b = weighted(spark, [((2, 2, 2), -1), ((1, 1, 1), 2)], R)
    c = weighted(spark, [((2, 2, 2), 1), ((1, 1, 1), 2)], R)
    assert D.checksum(a).collect() == D.checksum(b).collect() != D.checksum(c).collect()
    assert signed_checksum(a).collect() == signed_checksum(b).collect() != signed_checksum(c).collect()


def test_plan_shapes(spark, sf_dir):
    from standing.operators.delta import apply_join
    from standing.queries import RANGE, Pair

    p = Pair(spark, sf_dir)
    plan = lambda df: df._jdf.queryExecution().executedPlan().toString()
    nested = plan(match.match_constants(p.r_old, RANGE, match.NESTED))
    assert "BroadcastNestedLoopJoin BuildRight" in nested  # constants, not data, are broadcast
    late = plan(strategies.join_first(p.dr, p.s_old, RANGE, KEY))
    early = plan(strategies.guarded_join_first_r(p.dr, p.s_old, RANGE, KEY))
    assert "Generate explode" in late and "o_totalprice" in early
    assert "Python" not in late and "BatchEvalPython" not in early
    assert "PushedFilters: [IsNotNull(price_cents), GreaterThan(price_cents" in plan(apply_join(match.guarded(_stored(spark, p.r_old), RANGE), p.s_old, KEY))


def _stored(spark, df):
    from standing.sources.scratch import stored

    return stored(df, "plan")


def test_generators(spark):
    df = spark.range(100_000).select(F.col("id").alias("v"))
    for mean in (0.2, 0.8):
        c = W.range_constants(df, "v", ">", 50, mean)
        got = [r["matched"] / r["total"] for r in __import__("standing.plans.stats", fromlist=["x"]).selectivities(df, c).collect()]
        assert sum(got) / len(got) == pytest.approx(mean, abs=0.01)
        assert max(got) <= min(1.0, 2 * mean) + 0.01 and min(got) >= max(0.0, 2 * mean - 1) - 0.01
    t = W.union_targets(100, 0.2, 0.8)
    assert max(t) == 0.8 and sum(t) / 100 == pytest.approx(0.2)
    assert [W.share_to_x(s) for s in (0.02, 0.2, 0.4, 0.8)] == [10, 91, 167, 286]
    assert W.event_sequence(2, 6).count("S") == 4 and W.event_sequence(0.5, 6).count("R") == 4


@pytest.mark.parametrize("op", [">", ">=", "<", "<="])
@pytest.mark.parametrize("kind", ["bigint", "double", "float", "string", "date", "timestamp", "decimal(20,0)"])
def test_ranks_do_not_depend_on_the_number_of_constants(spark, kind, op):
    big = 1 << 53
    values = {
        "bigint": [big + k for k in range(-3, 4)], "double": [-1.5, -0.0, 0.0, 2.5, float("inf"), float("nan")], "float": [0.1, 0.25, 3.5, float("nan")], "string": ["2024-01-04", "2024-01-05", "", "Z", "a", "é", "\U0001f600", "\uffff"],
        "date": ["2024-01-04", "2024-01-05", "1969-12-31"], "timestamp": ["2024-01-05 00:00:00.000001", "2024-01-05 00:00:00", "1969-12-31 23:59:59.999999"], "decimal(20,0)": [big + k for k in range(-3, 4)],
    }[kind]
    rows = spark.createDataFrame([(i, v) for i, v in enumerate([*values, None])], ["i", "v"]).withColumn("v", F.col("v").cast(kind))
    c = match.Constants.of("v", op, values)
    want = sorted((r["i"], r["_rank"]) for r in match.rank_constants(rows, c).select("i", "_rank").collect())
    got = sorted((r["i"], r["_rank"]) for r in match.rank_constants(rows, c, literal_limit=0).select("i", "_rank").collect())
    assert want and got == want
    pairs = [sorted(tuple(r) for r in match.expand_ranks(match.rank_constants(rows, c, literal_limit=k), c).select("i", "const_id").collect()) for k in (1000, 0)]
    nested = rows.crossJoin(spark.createDataFrame(list(c.rows), ["const_id", "c"]).withColumn("c", F.col("c").cast("double" if kind == "float" else kind))).where(match.holds(F.col("v"), op, F.col("c"))).select("i", "const_id").collect()
    assert pairs[0] == pairs[1] == sorted(tuple(r) for r in nested)


@pytest.mark.parametrize("op", [">", ">=", "<", "<=", "="])
@pytest.mark.parametrize("kind", ["int", "bigint", "smallint"])
def test_fractional_constants_of_whole_numbers(spark, kind, op):
    values = list(range(95, 106))
    rows = spark.createDataFrame([(v,) for v in [*values, None]], "v long").withColumn("v", F.col("v").cast(kind))
    c = match.Constants.of("v", op, [100.5, 99.0, -1.5, 104.999, 100, 1e9])
    want = sorted((v, i) for v in values for i, x in c.rows if {">": v > x, ">=": v >= x, "<": v < x, "<=": v <= x, "=": v == x}[op])
    for method in (match.HASH,) if op == "=" else (match.NESTED, match.RANK):
        assert sorted((r["v"], r["const_id"]) for r in match.match_constants(rows, c, method).collect()) == want
    if op != "=":
        assert sorted((r["v"], r["const_id"]) for r in match.expand_ranks(match.rank_constants(rows, c, literal_limit=0), c, literal_limit=0).collect()) == want
    for how in ("isin", "semi", "bloom") if op == "=" else ("minmax",):
        passed = {r["v"] for r in match.guarded(rows, c, how).collect()}
        assert passed >= {v for v, _ in want} and (how == "bloom" or passed == {v for v, _ in want})
    assert {r["v"] for r in match.outside_guard(rows, c).collect()} == {*values, None} - {v for v, _ in want}


def test_decimals_compare_with_all_their_places(spark):
    from decimal import Decimal

    rows = spark.createDataFrame([(Decimal("100.50"),), (Decimal("100.51"),), (None,)], "v decimal(10,2)")
    c = match.Constants.of("v", ">", [Decimal("100.505"), 100.5, 100])
    for method in (match.NESTED, match.RANK):
        assert sorted((str(r["v"]), r["const_id"]) for r in match.match_constants(rows, c, method).collect()) == [("100.50", 2), ("100.51", 0), ("100.51", 1), ("100.51", 2)]


def test_constants_that_whole_numbers_cannot_meet(spark):
    rows = spark.createDataFrame([(1,)], "v long")
    for v in (float("nan"), float("inf"), 1 << 70):
        with pytest.raises(ValueError):
            match.match_constants(rows, match.Constants.of("v", ">", [v]))


@pytest.mark.parametrize("ids", ["rising", "falling", "odd"])
def test_many_constants_expand_by_a_table(spark, ids):
    n = 3000
    order = {"rising": range(n), "falling": range(n - 1, -1, -1), "odd": range(1, 2 * n, 2)}[ids]
    c = match.Constants("v", ">", tuple((i, 10 * k) for k, i in enumerate(order)))
    rows = spark.createDataFrame([(25,), (0,), (None,), (29_995,)], "v long")
    got = match.match_constants(rows, c)
    want = sorted((v, i) for v in (25, 0, 29_995) for i, x in c.rows if v > x)
    assert sorted((r["v"], r["const_id"]) for r in got.collect()) == want


def test_columns_named_like_results_are_refused_and_others_kept(spark):
    rows = spark.createDataFrame([(5, "r", "b")], "v long, rank string, _bin string")
    c = match.Constants.of("v", ">", [1, 3])
    assert match.match_constants(rows, c).columns == ["v", "rank", "_bin", "const_id"]
    assert sorted(tuple(r) for r in match.match_between(rows, "v", [(0, 4, 6)], width=2).collect()) == [(5, "r", "b", 0)]
    for name in ("const_id", "_rank"):
        with pytest.raises(ValueError):
            match.match_constants(rows.withColumnRenamed("rank", name), c)


def test_null_keys_are_keys(spark):
    old, new = frame(spark, [(None, 1, 1), (2, 2, 2)], R), frame(spark, [(None, 1, 1), (2, 3, 2)], R)
    assert sorted(tuple(r) for r in D.diff_keyed(old, new, KEY).collect()) == [(2, 2, 2, -1), (2, 3, 2, 1)]
    got = D.diff_keyed(old, frame(spark, [(None, 7, 1)], R), KEY).collect()
    assert sorted((tuple(r) for r in got), key=str) == sorted([(None, 1, 1, -1), (None, 7, 1, 1), (2, 2, 2, -1)], key=str)


def test_split_lays_rows_out_by_destination(spark, tmp_path):
    tagged = match.match_constants(frame(spark, QUOTES, R), GT)
    for buckets in (None, 2):
        path = str(tmp_path / f"s{buckets}")
        match.split(tagged, path, buckets=buckets)
        for some in ([0], [1, 2]):
            got = match.split_rows_of(spark, path, some, tagged.schema) if buckets is None else spark.read.parquet(path).where(F.col("const_id").isin(some)).select(*tagged.columns)
            assert D.checksum(got).collect() == D.checksum(tagged.where(F.col("const_id").isin(some))).collect()


def test_too_many_separate_joins_are_refused(spark):
    c = Constants.of("price_cents", ">", list(range(-strategies.MOST_PLANS - 1, 0)))
    with pytest.raises(ValueError, match="separate joins"):
        strategies.select_first_s(frame(spark, QUOTES, R), frame(spark, PROFILES, S), KEY, variant="per_group", c=c)


def test_hints_and_salts_change_no_row(spark):
    d, s = weighted(spark, DELTA_R, R), frame(spark, PROFILES, S)
    want = D.checksum(D.apply_join(d, s, KEY)).collect()
    for how in ({"hint": "broadcast_left"}, {"hint": "shuffle_hash"}, {"hint": "merge"}, {"salts": 4}):
        assert D.checksum(D.apply_join(d, s, KEY, **how).select(*D.apply_join(d, s, KEY).columns)).collect() == want
    plan = D.apply_join(d, s, KEY, hint="merge")._jdf.queryExecution().executedPlan().toString()
    assert "SortMergeJoin" in plan
