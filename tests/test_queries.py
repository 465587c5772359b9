"""Every query with SQL against DuckDB, and the sweeps' orderings."""

import itertools
import pathlib

import pytest
from pyspark.sql import functions as F
from sqlcheck import connection, same

from standing import experiments
from standing import workload as W
from standing.operators import match
from standing.plans import counters
from standing.queries import ORACLE_SQL, QUERIES
from standing.sources.scratch import scratch
from standing.streaming import stream


@pytest.fixture(scope="module")
def con(sf_dir):
    return connection(sf_dir)


@pytest.mark.parametrize("name", sorted(ORACLE_SQL))
def test_rows_equal_the_sql(spark, sf_dir, con, name):
    same(QUERIES[name](spark, sf_dir), con, ORACLE_SQL[name])


def test_checksums_of_all_strategies_agree(spark, sf_dir):
    rows = QUERIES["shared_event_checksum"](spark, sf_dir).collect()
    assert len({(r["rows"], r["sum"]) for r in rows}) == 1 and len(rows) == 5


def by_strategy(df):
    found = {}
    for r in df.collect():
        found.setdefault(r["strategy"], []).append((r["x"], r["seconds"]))
    return {k: [s for _, s in sorted(v)] for k, v in found.items()}


def test_guard_sweep(spark, sf_dir):
    found = by_strategy(experiments.guard(spark, sf_dir))
    guarded, late = found["guarded_join_first"], found["join_first"]
    assert guarded == sorted(guarded) and all(a <= b * 1.0001 for a, b in zip(guarded, late, strict=True))
    assert guarded[-1] == pytest.approx(late[-1], rel=0.01) and guarded[0] < 0.5 * late[0]
    assert experiments.spread(late) < 1.05 and experiments.spread(found["select_first"]) < 1.05


@pytest.mark.parametrize("name", ["sweep_constants", "sweep_guard", "sweep_overlap"])
def test_sweeps_join_once_for_all_points(spark, sf_dir, name):
    assert counters.joins_in(QUERIES[name](spark, sf_dir), experiments.KEY[0]) == 1


@pytest.mark.parametrize("name", ["sweep_constants", "sweep_guard", "sweep_overlap"])
def test_constants_of_all_points_come_from_one_set_of_quantiles(spark, sf_dir, monkeypatch, name):
    calls, own = [], W.quantiles
    monkeypatch.setattr(W, "quantiles", lambda *a: calls.append(a) or own(*a))
    QUERIES[name](spark, sf_dir)
    assert len(calls) == 1


@pytest.mark.parametrize("op", [">", "<=", "="])
def test_settings_are_counted_as_their_plans_count(spark, op):
    """Repeated keys on both sides, nulls, and settings that differ in everything."""
    r = spark.createDataFrame([(None if i % 41 == 0 else i % 60, None if i % 13 == 0 else i * 37 % 50, i % 3) for i in range(240)], "k long, v long, g int")
    s = spark.createDataFrame([(None if i % 29 == 0 else i % 75,) for i in range(150)], "k long")
    given = [([5, 20, 44], 91, None), ([20, 7, 90], 200, F.col("v") <= 30), ([48], 91, F.col("g") == 1), ([99], 333, F.lit(False))]
    points = [(match.Constants.of("v", op, values), x, where) for values, x, where in given]
    settings = [counters.Setting(c, W.in_old("k", x), W.in_delta("k", x) if where is None else W.in_delta("k", x) & where, W.in_old("k", x, W.S_OFFSET), W.in_delta("k", x, W.S_OFFSET)) for c, x, where in points]
    n = counters.setting_counts(r, s, settings, ["k"]).withColumn("queries", F.lit(100))
    got = counters.units_of(n, op, keep=("setting",)).collect()
    for i, (c, x, where) in enumerate(points):
        want = counters.sweep_units(W.old_snapshot(r, "k", x), W.make_delta(r, "k", x, where=where), W.old_snapshot(s, "k", x, W.S_OFFSET), W.make_delta(s, "k", x, W.S_OFFSET), c, ["k"], queries=100).collect()
        assert sorted(tuple(row)[1:] for row in got if row["setting"] == i) == sorted(map(tuple, want))
    none = counters.setting_counts(r.limit(0), s.limit(0), settings, ["k"]).collect()
    assert len(none) == len(points) and all(row["nr"] == row["stored"] == row["tr_fired"] == 0 for row in none)


def test_quantiles_are_exact(spark):
    points = [0.0, 0.001, 0.25, 0.5, 0.77, 0.999, 1.0]
    for values in ([None, 7], [3, 3, None, 9, -4, 9, 12, 3], [i * 7919 % 10007 - 5000 for i in range(3000)]):
        df = spark.createDataFrame([(v,) for v in values], "v long").repartition(3)
        assert W.quantiles(df, "v", points) == df.agg(F.percentile("v", F.array(*map(F.lit, points)))).first()[0]
    assert W.quantiles(spark.createDataFrame([(None,)], "v long"), "v", points) == []


@pytest.mark.parametrize("op", [">", ">=", "<", "<="])
def test_places_keep_all_rows(spark, op):
    c, rows = match.Constants.of("v", op, [10, 30, 20]), [(None,), (5,), (10,), (20,), (25,), (40,)]
    df = spark.createDataFrame(rows, "v long")
    for limit in (1000, 0):
        got = [tuple(x) for x in match.place_constants(df, c, literal_limit=limit).collect()]
        assert sorted(got, key=str) == sorted([(v, 0 if v is None else match.prefix_length([10, 20, 30], v, op)) for (v,) in rows], key=str)


def test_equality_sweep(spark, sf_dir):
    found = by_strategy(experiments.equality_constants(spark, sf_dir))
    early, late = found["select_first"], found["join_first"]
    assert early == sorted(early) and early[0] < late[0] and early[-1] > 3 * late[-1]
    assert experiments.spread(late) < 1.2


def test_calibration_and_agreement():
    unit = (0.1, 2e-6, 1e-6, 1e-3)
    evals, hashes, pages = [1e5, 2e5, 3e5, 1e6, 5e5], [1e4, 9e5, 3e5, 2e5, 8e5], [10, 500, 30, 90, 200]
    times = [unit[0] + unit[1] * e + unit[2] * h + unit[3] * p for e, h, p in zip(evals, hashes, pages, strict=True)]
    assert experiments.calibrated(times, evals, hashes, pages) == pytest.approx(unit, rel=1e-3)
    assert experiments.agreement({"a": 1, "b": 2, "c": 3}, {"a": 10, "b": 20, "c": 30}) == {"pairs": 1.0, "error": pytest.approx(0)}
    assert experiments.agreement({"a": 1, "b": 2}, {"a": 2, "b": 1})["pairs"] == 0


@pytest.fixture(scope="module")
def parted_dir(spark, sf_dir, tmp_path_factory):
    """The same tables, events as a folder of part files in no order."""
    made = tmp_path_factory.mktemp("parted")
    for p in pathlib.Path(sf_dir).glob("*.parquet"):
        if p.name != "events.parquet":
            (made / p.name).symlink_to(p)
    spark.read.parquet(f"{sf_dir}/events.parquet").repartition(5).write.parquet(str(made / "events.parquet"))
    return str(made)


@pytest.mark.parametrize("name", sorted(q for q in ORACLE_SQL if q.startswith("stream_")))
def test_streams_read_tables_of_several_files(spark, parted_dir, name):
    same(QUERIES[name](spark, parted_dir), connection(parted_dir), ORACLE_SQL[name])


def test_arrivals_come_in_order_and_in_several_batches(spark, parted_dir):
    rows = spark.read.parquet(f"{parted_dir}/events.parquet")
    seen = {}
    stream.run_to_end(stream.source(spark, stream.arrivals(rows, "ts")[0], rows.schema), lambda batch, k: seen.update({k: batch.agg(F.min("ts"), F.max("ts"), F.count("*")).first()}), scratch(spark, "arrivals-state"))
    got = [seen[k] for k in sorted(seen)]
    assert len(got) > 1 and sum(r[2] for r in got) == rows.count()
    assert all(a[1] <= b[0] for a, b in itertools.pairwise(got))
