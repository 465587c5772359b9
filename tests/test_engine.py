"""The engine over several events: telescoping results, consistent intermediates, widening, removal, restarts and streams."""

import pytest
from pyspark.sql import functions as F

from standing import workload as W
from standing.engine import Engine
from standing.model import Filter, GroupBy, JoinSpec, Project, SelectPredicate, StandingQuery
from standing.operators import delta as D
from standing.operators import strategies
from standing.operators.match import Constants
from standing.sources.store import Store
from standing.sql import parse
from standing.streaming import stream

JOIN = (JoinSpec("quotes", "profiles", ("order_id",)),)
KEY = ["order_id"]
OUT = ["order_id", "price_cents", "segment", "n_lines"]


def sources(spark, n=400):
    r = spark.range(n).select(F.col("id").alias("order_id"), ((F.col("id") * 377) % 1000).alias("price_cents"), (F.col("id") % 5).cast("int").alias("segment"))
    s = spark.range(0, n, 1).where("id % 9 <> 0").select(F.col("id").alias("order_id"), (F.col("id") % 4).alias("n_lines"))
    return r, s


def above(name, v, upper=()):
    return StandingQuery(name, SelectPredicate("quotes", "price_cents", ">", v), JOIN, upper)


def equal(a, b):
    return D.checksum(a).collect() == D.checksum(b).collect()


@pytest.mark.parametrize("strategy", ["select_first", "join_first", "guarded_join_first"])
def test_events_add_up_and_intermediates_stay_right(spark, tmp_path, strategy):
    r, s = sources(spark)
    e = Engine(spark, str(tmp_path / "e"), strategy=strategy)
    e.register_source("quotes", W.present(r, "order_id", 0))
    e.register_source("profiles", W.present(s, "order_id", 0, W.S_OFFSET))
    e.install(above("a", 500)), e.install(above("b", 800))
    total = D.signed(e.snapshot("a").select(*OUT))
    for k, (source, df, off, step) in enumerate([("quotes", r, 0, 0), ("profiles", s, W.S_OFFSET, 0), ("quotes", r, 0, 1)]):
        before = e.store.version("mid_g0")
        e.on_change(source, W.sequence_delta(df, "order_id", step, off), f"e{k}")
        total = total.unionByName(e.results("a", f"e{k}").select(*OUT, "_w"))
        if strategy == "select_first":
            assert (e.store.version("mid_g0") == before) == (source == "profiles")
        if k == 1:
            e.install(above("weaker", 300))
    r_now, s_now = W.present(r, "order_id", 2), W.present(s, "order_id", 1, W.S_OFFSET)
    assert equal(e.source("quotes"), r_now) and equal(e.source("profiles"), s_now)
    c = e.constants(e.registry.groups["g0"])
    want = {
        "select_first": lambda: strategies.selected(r_now, c), "join_first": lambda: strategies.joined(r_now, s_now, KEY).drop("_w"), "guarded_join_first": lambda: strategies.joined(r_now, s_now, KEY, c).drop("_w"),
    }[strategy]()
    assert equal(e.store.read("mid_g0").select(*want.columns), want)
    for name, v in (("a", 500), ("weaker", 300)):
        full = r_now.join(s_now, "order_id").where(F.col("price_cents") > v).select(*OUT)
        assert equal(e.snapshot(name).select(*OUT), full)
    assert equal(D.live(total), r_now.join(s_now, "order_id").where("price_cents > 500").select(*OUT))


def test_removal_leaves_others_and_hides_dropped_constants(spark, tmp_path):
    r, s = sources(spark, 100)
    e = Engine(spark, str(tmp_path / "e"))
    e.register_source("quotes", W.present(r, "order_id", 0)), e.register_source("profiles", s)
    for n, v in (("a", 500), ("a2", 500), ("b", 100)):
        e.install(above(n, v))
    assert e.uninstall("a2") is False and e.uninstall("b") is True
    e.on_change("quotes", W.sequence_delta(r, "order_id", 0), "e0")
    want = W.sequence_delta(r, "order_id", 0).where("price_cents > 500").join(s, "order_id")
    assert equal(e.results("a", "e0").select(*OUT, "_w"), want.select(*OUT, "_w"))
    assert {x["const_id"] for x in e.spark.read.parquet(f"{e.root}/results/g0/event=e0").select("const_id").distinct().collect()} <= {0}
    e.install(above("b", 100))
    assert equal(e.snapshot("b").select(*OUT), W.present(r, "order_id", 1).where("price_cents > 100").join(s, "order_id").select(*OUT))


def test_an_event_counts_once_and_a_restart_goes_on(spark, tmp_path):
    r, s = sources(spark, 100)
    e = Engine(spark, str(tmp_path / "e"))
    e.register_source("quotes", W.present(r, "order_id", 0)), e.register_source("profiles", s)
    e.install(above("a", 500, (GroupBy(("segment",), ("price_cents",)),)))
    d = W.sequence_delta(r, "order_id", 0)
    e.on_change("quotes", d, "e0")
    once = e.results("a", "e0").collect()
    again = Engine(spark, str(tmp_path / "e"))
    again.register_source("quotes", W.present(r, "order_id", 0))  # as a program does at each start: what is stored stays
    again.on_change("quotes", d, "e0")
    assert equal(again.source("quotes"), W.present(r, "order_id", 1))
    assert sorted(again.results("a", "e0").collect()) == sorted(once)
    again.on_change("quotes", W.sequence_delta(r, "order_id", 1), "e1")
    now = W.present(r, "order_id", 2)
    assert equal(again.source("quotes"), now)
    want = now.where("price_cents > 500").join(s, "order_id").groupBy("segment").agg(F.count("*").alias("cnt"), F.sum("price_cents").alias("sum_price_cents"))
    assert sorted(again.snapshot("a").collect()) == sorted(want.collect())
    with pytest.raises(ValueError):
        again.register_source("quotes", s)
    again.register_source("quotes", r, replace=True)
    assert equal(again.source("quotes"), r)


def test_migration_and_explain(spark, tmp_path):
    r, s = sources(spark, 100)
    e = Engine(spark, str(tmp_path / "e"), strategy="select_first")
    e.register_source("quotes", r), e.register_source("profiles", s)
    e.install(above("a", 500))
    before = e.snapshot("a").select(*OUT).collect()
    e.migrate("g0", "guarded_join_first")
    assert sorted(e.snapshot("a").select(*OUT).collect()) == sorted(before)
    assert "guarded_join_first" in e.explain("a") and "s per event" in e.explain("a")
    assert "src_quotes" in e.register_views()


def test_batches_of_another_shape_are_refused(spark, tmp_path):
    r, s = sources(spark, 10)
    e = Engine(spark, str(tmp_path / "e"))
    e.register_source("quotes", r), e.register_source("profiles", s)
    e.install(above("a", 5))
    with pytest.raises(ValueError, match="change batch"):
        e.on_change("quotes", D.signed(s), "e0")


def test_store_compacts_and_expires(spark, tmp_path):
    st = Store(spark, str(tmp_path / "s"))
    st.put("t", spark.createDataFrame([(1,), (1,), (2,)], "v long"))
    st.commit()
    for k in range(3):
        st.merge("t", spark.createDataFrame([(1, -1), (5, 1)] if k == 0 else [(5, 1)], "v long, _w int"))
    st.commit("x")
    assert sorted(r[0] for r in st.read("t").collect()) == [1, 2, 5, 5, 5]
    assert st.expire() >= 1
    again = Store(spark, str(tmp_path / "s"))
    assert again.applied("x") and sorted(r[0] for r in again.read("t").collect()) == [1, 2, 5, 5, 5]


def test_streamed_events_equal_the_batch(spark, tmp_path):
    r, s = sources(spark, 120)
    for k in range(3):
        r.where(F.col("order_id") % 3 == k).coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
    e = Engine(spark, str(tmp_path / "e"))
    e.register_source("quotes", r.limit(0)), e.register_source("profiles", s)
    e.install(above("a", 400))
    src = stream.source(spark, str(tmp_path / "in"), r.schema)
    stream.feed_engine(e, "quotes", src, str(tmp_path / "cp"))
    assert e.store.manifest["marks"] == {"quotes": 2} and not e.store.manifest["events"]
    assert equal(e.snapshot("a").select(*OUT), r.join(s, "order_id").where("price_cents > 400").select(*OUT))
    stream.feed_engine(e, "quotes", src, str(tmp_path / "cp"))  # nothing new
    assert e.store.manifest["marks"] == {"quotes": 2}
    e.on_change("quotes", D.signed(r), "quotes-1", mark=("quotes", 1))  # a batch that is repeated
    assert equal(e.source("quotes"), r)


def test_deltas_through_chains_agree(spark):
    r, s = sources(spark, 60)
    t = spark.range(4).select(F.col("id").alias("n_lines"), (F.col("id") * 10).alias("fee"))
    c = Constants.of("price_cents", ">", [200, 600])
    forms = [strategies.chain(W.make_delta(r, "order_id", 300), [(s, ["order_id"]), (t, ["n_lines"])], c, select_position=k) for k in (0, 1, 2)]
    cols = sorted(forms[0].columns)
    assert equal(forms[0].select(*cols), forms[1].select(*cols)) and equal(forms[1].select(*cols), forms[2].select(*cols))
    with pytest.raises(ValueError):
        strategies.chain(r, [], c, select_position=1)


class Broken(Exception):
    pass


@pytest.mark.parametrize("strategy", ["select_first", "join_first", "guarded_join_first"])
def test_a_failed_event_leaves_no_trace_and_its_retry_counts_once(spark, tmp_path, strategy):
    r, s = sources(spark, 100)
    e = Engine(spark, str(tmp_path / "e"), strategy=strategy)
    e.register_source("quotes", W.present(r, "order_id", 0)), e.register_source("profiles", s)
    e.install(above("a", 500, (GroupBy(("segment",)),))), e.install(StandingQuery("b", SelectPredicate("quotes", "price_cents", "<", 300), JOIN))
    d, whole, failed = W.sequence_delta(r, "order_id", 0), e._event, []

    def event(g, *more):
        if g.group_id == "g1" and not failed:
            failed.append(g)
            raise Broken
        return whole(g, *more)

    e._event = event
    with pytest.raises(Broken):
        e.on_change("quotes", d, "e0")
    assert equal(e.source("quotes"), W.present(r, "order_id", 0))
    e.on_change("quotes", d, "e0")
    now = W.present(r, "order_id", 1).join(s, "order_id")
    assert equal(e.snapshot("b").select(*OUT), now.where("price_cents < 300").select(*OUT))
    assert {x["segment"]: x["cnt"] for x in e.snapshot("a").collect()} == {x["segment"]: x["count"] for x in now.where("price_cents > 500").groupBy("segment").count().collect()}
    with pytest.raises(Broken):
        failed.clear()
        e.on_change("quotes", W.sequence_delta(r, "order_id", 1), "e1")
    again = Engine(spark, str(tmp_path / "e"))
    again.on_change("quotes", W.sequence_delta(r, "order_id", 1), "e1")
    assert equal(again.source("quotes"), W.present(r, "order_id", 2))


def test_a_failed_installation_leaves_no_trace(spark, tmp_path):
    r, s = sources(spark, 30)
    e = Engine(spark, str(tmp_path / "e"))
    e.register_source("quotes", r), e.register_source("profiles", s)
    with pytest.raises(ValueError):
        e.install(above("a", float("nan")))
    assert not e.registry.subscriptions and not e.registry.groups
    e.install(above("a", 500.5))
    assert equal(e.snapshot("a").select(*OUT), r.where("price_cents > 500").join(s, "order_id").select(*OUT))


def test_events_shuffle_no_base(spark, tmp_path):
    """After changes of both sources, an event's plan sums up what its join gives and nothing below."""
    r, s = sources(spark, 100)
    e = Engine(spark, str(tmp_path / "e"), strategy="join_first")
    e.register_source("quotes", W.present(r, "order_id", 0)), e.register_source("profiles", W.present(s, "order_id", 0, W.S_OFFSET))
    e.install(above("a", 500))
    e.on_change("quotes", W.sequence_delta(r, "order_id", 0), "e0"), e.on_change("profiles", W.sequence_delta(s, "order_id", 0, W.S_OFFSET), "e1")
    for source, d in (("quotes", W.sequence_delta(r, "order_id", 1)), ("profiles", W.sequence_delta(s, "order_id", 1, W.S_OFFSET))):
        results, middle = e._event(e.registry.groups["g0"], source, d)
        plan = middle._jdf.queryExecution().optimizedPlan().toString()
        assert plan.index("Aggregate") < plan.index("Join") and plan.count("Aggregate") == 1


def test_residual_conditions_stand_on_shared_results(spark, tmp_path):
    r, s = sources(spark, 200)
    e = Engine(spark, str(tmp_path / "e"))
    e.register_source("quotes", W.present(r, "order_id", 0)), e.register_source("profiles", s)
    base = "select order_id, price_cents from quotes join profiles using (order_id) where "
    conditions = {
        "plain": "price_cents > 500", "with": "price_cents > 500 and n_lines in (1, 2)", "more": "segment <> 3 and price_cents > 700 and (n_lines = 1 or segment is null)", "like": "price_cents > 500 and cast(order_id as string) like '%7'",
        "other": "n_lines = 2", "between": "price_cents between 100 and 300 and segment <=> 2",
    }
    for name, c in conditions.items():
        e.install(parse(base + c, name, spark))
    assert e.registry.subscriptions["plain"].group_id == e.registry.subscriptions["with"].group_id == e.registry.subscriptions["more"].group_id
    e.on_change("quotes", W.sequence_delta(r, "order_id", 0), "e0")
    now, then = (W.present(r, "order_id", k).join(s, "order_id") for k in (1, 0))
    for name, c in conditions.items():
        assert equal(e.snapshot(name).select("order_id", "price_cents"), now.where(c).select("order_id", "price_cents"))
        assert equal(e.results(name, "e0"), D.diff(then.where(c).select("order_id", "price_cents"), now.where(c).select("order_id", "price_cents")))


def test_intermediates_keep_the_columns_that_queries_ask_for(spark, tmp_path):
    r, s = sources(spark, 100)
    e = Engine(spark, str(tmp_path / "e"), strategy="join_first")
    e.register_source("quotes", W.present(r, "order_id", 0)), e.register_source("profiles", s)
    e.install(above("a", 500, (GroupBy(("segment",)),)))
    assert set(e.store.schema("mid_g0").names) == {"price_cents", "segment", "_w"}
    e.on_change("quotes", W.sequence_delta(r, "order_id", 0), "e0")
    e.install(above("b", 500, (Project(("order_id", "n_lines")),)))
    assert set(e.store.schema("mid_g0").names) == {"price_cents", "segment", "order_id", "n_lines", "_w"}
    e.on_change("quotes", W.sequence_delta(r, "order_id", 1), "e1")
    now = W.present(r, "order_id", 2).join(s, "order_id").where("price_cents > 500")
    assert equal(e.snapshot("b").select("order_id", "n_lines"), now.select("order_id", "n_lines"))
    assert {x["segment"]: x["cnt"] for x in e.snapshot("a").collect()} == {x["segment"]: x["count"] for x in now.groupBy("segment").count().collect()}
    e.install(above("all", 800))
    assert set(e.store.schema("mid_g0").names) == {*OUT, "_w"}


def test_aggregates_are_kept_as_state(spark, tmp_path):
    r, s = sources(spark, 300)
    e = Engine(spark, str(tmp_path / "e"))
    e.register_source("quotes", W.present(r, "order_id", 0)), e.register_source("profiles", s)
    by = GroupBy(("segment",), ("price_cents",))
    e.install(above("a", 500, (by,))), e.install(above("b", 800, (by,))), e.install(above("c", 500, (Filter("n_lines = 1"), by)))
    states = [n for n in e.store.manifest["relations"] if n.startswith("agg_")]
    assert len(states) == 2  # a and b share one
    for k in range(3):
        e.on_change("quotes", W.sequence_delta(r, "order_id", k), f"e{k}")
        if k == 1:
            e.install(above("late", 200, (by,)))
            e.uninstall("c")
    assert len([n for n in e.store.manifest["relations"] if n.startswith("agg_")]) == 1
    now = W.present(r, "order_id", 3).join(s, "order_id")
    for name, v in (("a", 500), ("b", 800), ("late", 200)):
        want = now.where(F.col("price_cents") > v).groupBy("segment").agg(F.count("*").alias("cnt"), F.sum("price_cents").alias("sum_price_cents"))
        assert sorted(e.aggregate(name).collect()) == sorted(want.collect())
        assert "src_" not in str(e.aggregate(name).inputFiles()) and "mid_" not in str(e.aggregate(name).inputFiles())
    e.install(above("plain", 1))
    with pytest.raises(ValueError):
        e.aggregate("plain")


def test_sources_named_by_their_folder_are_not_copied(spark, tmp_path):
    r, s = sources(spark, 60)
    W.present(r, "order_id", 0).write.parquet(str(tmp_path / "r")), s.write.parquet(str(tmp_path / "s"))
    e = Engine(spark, str(tmp_path / "e"))
    e.register_source("quotes", str(tmp_path / "r")), e.register_source("profiles", str(tmp_path / "s"))
    e.install(above("a", 400))
    e.on_change("quotes", W.sequence_delta(r, "order_id", 0), "e0")
    assert e.store.manifest["relations"]["src_profiles"]["parts"] == [{"path": str(tmp_path / "s"), "rows": s.count(), "outside": True}]
    assert equal(e.snapshot("a").select(*OUT), W.present(r, "order_id", 1).where("price_cents > 400").join(s, "order_id").select(*OUT))


def test_consumed_results_and_old_manifests_go(spark, tmp_path):
    r, s = sources(spark, 60)
    e = Engine(spark, str(tmp_path / "e"))
    e.register_source("quotes", W.present(r, "order_id", 0)), e.register_source("profiles", s)
    e.install(above("a", 400))
    for k in range(3):
        e.on_change("quotes", W.sequence_delta(r, "order_id", k), f"e{k}")
    assert e.results("a", since_event="e0").count() == sum(e.results("a", f"e{k}").count() for k in (1, 2))
    assert e.expire(keep_events=1) >= 2
    assert e.results("a").count() == e.results("a", "e2").count()
    assert equal(e.snapshot("a").select(*OUT), W.present(r, "order_id", 3).where("price_cents > 400").join(s, "order_id").select(*OUT))
    for _ in range(12):
        e.store.commit()
    assert len(e.store._numbers()) == 10


def test_the_cheapest_candidate_is_taken_at_arrival(spark, tmp_path):
    r, s = sources(spark, 60)
    e = Engine(spark, str(tmp_path / "e"), policy="cost")
    e.register_source("quotes", r), e.register_source("profiles", s)
    for k in range(8):
        q = above(f"q{k}", 90 * k)
        first = e.grouper.candidates(q)[0]
        p = e.install(q)
        assert e.registry.groups[p.group_id].strategy == first[1] and p.new_group == (first[0] == "new")
    for k in range(8):
        assert equal(e.snapshot(f"q{k}").select(*OUT), r.where(F.col("price_cents") > 90 * k).join(s, "order_id").select(*OUT))


def test_sources_with_names_of_results_are_refused(spark, tmp_path):
    e = Engine(spark, str(tmp_path / "e"))
    for name in ("const_id", "_w", "_rank"):
        with pytest.raises(ValueError):
            e.register_source("quotes", spark.range(1).withColumnRenamed("id", name))


def test_streams_join_on_keys_only_and_late_rows_are_counted(spark, tmp_path):
    rows = spark.createDataFrame([(k, f"2024-01-0{d} 00:00:00") for k, d in enumerate([1, 2, 9, 9, 1])], "k long, at string").withColumn("at", F.col("at").cast("timestamp"))
    for k in range(5):
        rows.where(F.col("k") == k).coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
    src = stream.source(spark, str(tmp_path / "in"), rows.schema)
    with pytest.raises(ValueError, match="key"):
        stream.joined_logs(D.signed(src), D.signed(src), [], "at", "at", "1 hour")
    q = stream.windowed(src, "at", ["k"], "k").writeStream.outputMode("append").foreachBatch(lambda df, n: df.count()).option("checkpointLocation", str(tmp_path / "cp")).trigger(availableNow=True).start()
    q.awaitTermination()
    assert stream.late_rows(q) == 1
