"""What each step of a strategy handles, counted on the actual rows: predicate evaluations, hash steps and pages."""

from __future__ import annotations

from dataclasses import dataclass
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..operators import match
from ..operators.delta import apply_join
from ..operators.match import Constants
from .cost import CostParams

SCHEMA = "strategy string, event string, step string, rows long, predicate_evals long, hash_steps long, pages_read double, pages_written double"


def joins_of(strategy: str, m: int, queries: int) -> int:
    """Joins that an event runs by the models: with the constants, and with the other source."""
    return {"select_first": m + 1, "join_first": 2, "guarded_join_first": 2, "independent": queries}[strategy]


def joins_in(df: DataFrame, key: str) -> int:
    """Equi joins on a key in a DataFrame's plan."""
    plan = df._jdf.queryExecution().optimizedPlan().toString()
    return sum("Join Inner" in line and f"{key}#" in line for line in plan.splitlines())


def units(delta_r: DataFrame, s: DataFrame, c: Constants, keys: list[str], *, queries: int, page: CostParams = CostParams()) -> DataFrame:
    """Counters of an R event for all strategies, of the faithful plan forms, in one plan."""
    tuples_a_page = page.page_bytes / page.tuple_bytes
    table_pages = len(c) * page.constant_bytes / page.page_bytes
    guarded = match.guarded(delta_r, c)
    counted = [
        delta_r.agg(F.count("*").alias("d")), s.agg(F.count("*").alias("n_s")), match.match_constants(delta_r, c).agg(F.count("*").alias("tagged"), F.countDistinct("const_id").alias("fired")),
        apply_join(delta_r, s, keys).agg(F.count("*").alias("met")), match.match_constants(apply_join(delta_r, s, keys), c).agg(F.count("*").alias("out")), guarded.agg(F.count("*").alias("let")), apply_join(guarded, s, keys).agg(F.count("*").alias("let_met")),
    ]
    # One row each; joining them pairs one row with one.
    n = reduce(lambda a, b: a.crossJoin(b), counted)
    col, m = F.col, len(c)

    def row(strategy: str, step: str, rows: Column, evals, hashes, read, written) -> Column:
        value = lambda x: (x if isinstance(x, Column) else F.lit(x))
        return F.struct(F.lit(strategy).alias("strategy"), F.lit("R").alias("event"), F.lit(step).alias("step"), rows.cast("long").alias("rows"), value(evals).cast("long").alias("predicate_evals"), value(hashes).cast("long").alias("hash_steps"), F.round(value(read).cast("double"), 6).alias("pages_read"), F.round(value(written).cast("double"), 6).alias("pages_written"))

    pages = lambda x: x / tuples_a_page
    each = F.floor(F.lit(queries) / m)
    rows = F.array(
        row("select_first", "match", col("tagged"), col("d") * m, 0, pages(col("d")) + table_pages, pages(col("tagged"))),
        row("select_first", "join", col("out"), 0, col("tagged") + col("fired") * col("n_s"), pages(col("tagged")) + pages(col("n_s")), pages(col("out"))),
        row("join_first", "join", col("met"), 0, col("d") + col("n_s"), pages(col("d")) + pages(col("n_s")), pages(col("met"))),
        row("join_first", "match", col("out"), col("met") * m, 0, pages(col("met")) + table_pages, pages(col("out"))),
        row("guarded_join_first", "join", col("let_met"), 0, col("let") + col("n_s"), pages(col("d")) + pages(col("n_s")), pages(col("let_met"))),
        row("guarded_join_first", "match", col("out"), col("let_met") * m, 0, pages(col("let_met")) + table_pages, pages(col("out"))),
        row("independent", "queries", col("out") * each, col("d") * queries, col("tagged") * each + col("n_s") * queries, pages(col("d")) + pages(col("n_s")), pages(col("out") * each)),
    )
    return n.select(F.explode(rows).alias("r")).select("r.*")


def seconds(counters: DataFrame, p: CostParams = CostParams()) -> DataFrame:
    """Counted units priced by the model's unit costs, per strategy and event."""
    return counters.groupBy("strategy", "event").agg((F.sum("predicate_evals") * p.predicate_s + F.sum("hash_steps") * p.probe_s).alias("cpu_s"), ((F.sum("pages_read") + F.sum("pages_written")) * p.io_s).alias("io_s"))


def by_cube(counters: DataFrame) -> DataFrame:
    """Totals by strategy, step, and both."""
    return counters.cube("strategy", "step").agg(F.sum("predicate_evals").alias("predicate_evals"), F.sum("hash_steps").alias("hash_steps"), F.grouping_id().cast("int").alias("level"))


def _one_row(*counted: DataFrame) -> DataFrame:
    """One row of all counts; each part has one row."""
    return reduce(lambda a, b: a.crossJoin(b), counted)


def sweep_units(r: DataFrame, delta_r: DataFrame, s: DataFrame, delta_s: DataFrame, c: Constants, keys: list[str], *, queries: int, page: CostParams = CostParams()) -> DataFrame:
    """Counters of both kinds of events with maintenance, on the rows that the steps really handle."""
    count = lambda df, name: df.agg(F.count("*").alias(name))
    tagged = lambda df, name: match.match_constants(df, c).agg(F.count("*").alias(name), F.countDistinct("const_id").alias(f"{name}_fired"))
    let_r, let_d = match.guarded(r, c), match.guarded(delta_r, c)
    n = _one_row(
        count(r, "nr"), count(delta_r, "dr"), count(s, "ns"), count(delta_s, "ds"), tagged(delta_r, "tr"), tagged(r, "all_tagged"), count(let_d, "let_dr"), count(let_r, "let_r"),
        count(apply_join(delta_r, s, keys), "met_r"), count(apply_join(r, delta_s, keys), "met_s"), count(apply_join(let_d, s, keys), "let_met_r"), count(apply_join(let_r, delta_s, keys), "let_met_s"),
        tagged(apply_join(delta_r, s, keys), "out_r"), tagged(apply_join(r, delta_s, keys), "out_s"), count(apply_join(r, s, keys), "stored"), count(apply_join(let_r, s, keys), "let_stored"),
    )
    return units_of(n.withColumns({"m": F.lit(len(c)), "queries": F.lit(queries)}), c.op, page=page)


def units_of(n: DataFrame, op: str, *, keep: tuple[str, ...] = (), page: CostParams = CostParams()) -> DataFrame:
    """Each row of counts as its steps' counters; the columns to keep go along. Written as SQL text, as Column objects by the hundred take seconds."""
    number = lambda v: f"{v!r}D" if isinstance(v, float) else str(v)
    pages = lambda x: f"(({x}) / {number(float(page.page_bytes / page.tuple_bytes))})"
    table_pages = f"m * {number(page.constant_bytes)} / {number(page.page_bytes)}"
    yao = lambda all_, k: f"(case when {all_} <= 0 or {k} <= 0 then 0.0D when {all_} <= 1 then {all_} else {all_} * (1 - power(1 - 1 / {all_}, {k})) end)"
    # Predicate evaluations and hash steps of meeting the constants.
    matched = lambda rows: ("0", f"{rows} + m") if op == "=" else (f"{rows} * m", "0")
    rows: list[str] = []

    def row(strategy: str, event: str, step: str, rows_: str, evals: str, hashes: str, read: str, written: str) -> None:
        counted = ", ".join(f"'{k}', cast({v} as bigint)" for k, v in (("rows", rows_), ("predicate_evals", evals), ("hash_steps", hashes)))
        rows.append(f"named_struct('strategy', '{strategy}', 'event', '{event}', 'step', '{step}', {counted}, 'pages_read', round(cast({read} as double), 6), 'pages_written', round(cast({written} as double), 6))")

    row("select_first", "R", "match", "tr", *matched("dr"), f"{pages('dr')} + {table_pages}", pages("tr"))
    row("select_first", "R", "join", "out_r", "0", "tr + tr_fired * ns", f"{pages('tr')} + case when tr_fired > 0 then {pages('ns')} else 0.0D end", pages("out_r"))
    rewritten = f"m * {yao('(' + pages('all_tagged') + ' / m)', '(0.5D * tr / m)')}"
    row("select_first", "R", "maintain", "tr", "0", "0", rewritten, f"0.5D * {pages('tr')} + {rewritten}")
    row("select_first", "S", "join", "out_s", "0", "all_tagged + m * ds", f"{pages('all_tagged')} + {pages('ds')}", pages("out_s"))
    for name, change, met, store in (("join_first", ("dr", "nr"), ("met_r", "met_s"), "stored"), ("guarded_join_first", ("let_dr", "let_r"), ("let_met_r", "let_met_s"), "let_stored")):
        for event, mt, hashed, raw, out in (("R", met[0], f"{change[0]} + ns", "dr + ns", "out_r"), ("S", met[1], f"{change[1]} + ds", "nr + ds", "out_s")):
            touched = yao(pages(store), f"(0.5D * {mt})")
            row(name, event, "join", mt, "0", hashed, pages(raw), pages(mt))
            row(name, event, "match", out, *matched(mt), f"{pages(mt)} + {table_pages}", pages(out))
            row(name, event, "maintain", mt, "0", "0", touched, f"0.5D * {pages(mt)} + {touched}")
    share = "(cast(queries as double) / m)"
    row("independent", "R", "queries", f"out_r * {share}", "dr * queries", f"tr * {share} + ns * queries", pages("dr + ns"), pages(f"out_r * {share}"))
    row("independent", "S", "queries", f"out_s * {share}", "nr * queries", f"all_tagged * {share} + ds * queries", pages("nr + ds"), pages(f"out_s * {share}"))
    return n.select(*keep, F.expr(f"explode(array({', '.join(rows)})) as r")).select(*keep, "r.*")


@dataclass(frozen=True, eq=False)
class Setting:
    """One point of a sweep: its constants, and which rows of R and S are the old state and which the change batch, as conditions. Settings may share these."""

    c: Constants
    r: Column
    delta_r: Column
    s: Column
    delta_s: Column


def setting_counts(r: DataFrame, s: DataFrame, settings: list[Setting], keys: list[str]) -> DataFrame:
    """The row counts of sweep_units for many settings of one attribute and comparison, a row each, numbered as `setting`.

    R and S are joined once for all settings. A row of R is known by its place among all settings' constants and by the
    old states and batches it is in, a row of S by the latter alone; rows alike are counted together, and as a place
    says how many constants of each setting are met, the counts of all settings follow from these few numbers.
    """
    spark, (attr, op) = r.sparkSession, (settings[0].c.attr, settings[0].c.op)
    every = Constants.of(attr, op, dict.fromkeys(v for x in settings for _, v in x.c.rows))
    of_r, of_s = [{id(y): y for x in settings for y in two(x)} for two in (lambda x: (x.r, x.delta_r), lambda x: (x.s, x.delta_s))]
    if max(len(of_r), len(of_s)) > 63:
        raise ValueError("more than 63 different conditions on a source don't fit a long")
    states = lambda conditions: reduce(Column.bitwiseOR, [F.when(y, F.lit(1 << i).cast("long")).otherwise(F.lit(0).cast("long")) for i, y in enumerate(conditions.values())])
    placed = match.place_constants(r.select(*dict.fromkeys([*keys, attr]), states(of_r).alias("in_r")).where("in_r <> 0"), every).select(*keys, F.col(match.RANKED).alias("place"), "in_r")
    other = s.select(*keys, states(of_s).alias("in_s")).where("in_s <> 0")
    part = lambda df, *by: df.groupBy(*by).agg(F.count("*").alias("rows"))
    parts = [
        part(placed, "place", "in_r").selectExpr("'r' as part", "place", "in_r", "0L as in_s", "rows"), part(other, "in_s").selectExpr("'s' as part", "0 as place", "0L as in_r", "in_s", "rows"),
        part(apply_join(placed, other, keys), "place", "in_r", "in_s").selectExpr("'j' as part", "place", "in_r", "in_s", "rows"),
        spark.range(1).selectExpr("'' as part", "0 as place", "0L as in_r", "0L as in_s", "0L as rows"),  # so that empty sources have counts
    ]
    bits = [[list(of).index(id(y)) for of, y in ((of_r, x.r), (of_r, x.delta_r), (of_s, x.s), (of_s, x.delta_s))] for x in settings]
    met, order = [], [v for _, v in every.weakest_first()]
    for i, x in enumerate(settings):
        own, n = {v for _, v in x.c.rows}, 0
        for place, v in enumerate(order, 1):
            n = (v in own) + (n if op != "=" else 0)
            met.append((i, place, n))
    numbered = spark.createDataFrame([(i, len(x.c), *b) for i, (x, b) in enumerate(zip(settings, bits, strict=True))], "setting int, m int, r int, dr int, s int, ds int")
    few = reduce(DataFrame.unionByName, parts).crossJoin(F.broadcast(numbered)).join(F.broadcast(spark.createDataFrame(met, "setting int, place int, met int")), ["setting", "place"], "left")
    r_, dr, s_, ds = (f"(shiftright(in_{side}, {k}) & 1) = 1" for side, k in (("r", "r"), ("r", "dr"), ("s", "s"), ("s", "ds")))
    fired, joined = f"case when part = 'r' and {dr} and met > 0 then", {"met_r": f"{dr} and {s_}", "met_s": f"{r_} and {ds}"}
    sums = {
        "nr": ("r", r_, "1"), "dr": ("r", dr, "1"), "ns": ("s", s_, "1"), "ds": ("s", ds, "1"), "tr": ("r", dr, "met"), "all_tagged": ("r", r_, "met"), "let_dr": ("r", dr, "int(met > 0)"), "let_r": ("r", r_, "int(met > 0)"),
        "met_r": ("j", joined["met_r"], "1"), "met_s": ("j", joined["met_s"], "1"), "let_met_r": ("j", joined["met_r"], "int(met > 0)"), "let_met_s": ("j", joined["met_s"], "int(met > 0)"),
        "out_r": ("j", joined["met_r"], "met"), "out_s": ("j", joined["met_s"], "met"), "stored": ("j", f"{r_} and {s_}", "1"), "let_stored": ("j", f"{r_} and {s_}", "int(met > 0)"),
    }
    totals = [F.expr(f"coalesce(sum(case when part = '{p}' and {which} then rows * {times} end), 0L) as {name}") for name, (p, which, times) in sums.items()]
    # A row that meets a constant of a range meets all weaker ones too.
    return few.groupBy("setting", "m").agg(*totals, F.expr(f"cast(coalesce({f'count(distinct {fired} place end)' if op == '=' else f'max({fired} met end)'}, 0) as bigint) as tr_fired"))


def priced(units: DataFrame, s_per_r: float | Column, p: CostParams = CostParams(), *, by: tuple[str, ...] = ()) -> DataFrame:
    """Seconds per event and strategy at the model's unit costs: of R, of S, and averaged by frequency; by the columns named as well."""
    one = (F.col("predicate_evals") * p.predicate_s + F.col("hash_steps") * p.probe_s + (F.col("pages_read") + F.col("pages_written")) * p.io_s)
    at = lambda event: F.sum(F.when(F.col("event") == event, one).otherwise(0.0))
    both = units.groupBy(*by, "strategy").agg(at("R").alias("r_seconds"), at("S").alias("s_seconds"))
    return both.withColumn("seconds", (F.col("r_seconds") + s_per_r * F.col("s_seconds")) / (1 + s_per_r))
