"""Signatures, incremental grouping, removal and the registry."""

import datetime
from decimal import Decimal

import pytest

from standing.model import Filter, GroupBy, JoinSpec, Ranked, SelectPredicate, StandingQuery
from standing.plans import advisor, regroup
from standing.plans.cost import CostParams
from standing.plans.optimizer import IncrementalGrouper, regroup_all, regroup_on_every_arrival
from standing.registry import Registry
from standing.sql import parse

JOIN = (JoinSpec("quotes", "profiles", ("symbol",)),)


def above(name, value, op=">", attr="price", upper=()):
    return StandingQuery(name, SelectPredicate("quotes", attr, op, value), JOIN, upper)


def test_equal_structure_shares_a_group_and_equal_constants_share_a_destination():
    g = IncrementalGrouper()
    a, b, c = g.add(above("a", 90)), g.add(above("b", 100)), g.add(above("c", 90, upper=(GroupBy(("industry",)),)))
    assert a.group_id == b.group_id == c.group_id
    assert (a.new_group, b.new_group, b.new_constant, c.new_constant) == (True, False, True, False)
    assert a.const_id == c.const_id != b.const_id
    assert c.remainder == (GroupBy(("industry",)),)


def test_operators_and_attributes_split_groups():
    g = IncrementalGrouper()
    ids = {g.add(q).group_id for q in (above("a", 1), above("b", 1, "<"), above("c", 1, "="), above("d", 1, attr="volume"))}
    assert len(ids) == 4


def test_many_queries_over_few_constants():
    g = IncrementalGrouper()
    for i in range(100):
        g.add(above(f"q{i}", i % 10))
    (group,) = g.registry.groups.values()
    assert len(group.constants) == 10 and all(c.refcount == 10 for c in group.constants.values())


def test_adding_a_query_moves_no_other():
    g = IncrementalGrouper()
    before = {f"q{i}": g.add(above(f"q{i}", i)) for i in range(5)}
    g.add(above("new", 99, "<"))
    for name, p in before.items():
        s = g.registry.subscriptions[name]
        assert (s.group_id, s.const_id) == (p.group_id, p.const_id)


def test_a_constant_goes_with_its_last_query():
    g = IncrementalGrouper()
    g.add(above("a", 90)), g.add(above("b", 90))
    assert g.remove("a")[2] is False
    assert g.remove("b")[2] is True
    assert not g.registry.groups["g0"].constants
    with pytest.raises(KeyError):
        g.remove("b")


def test_regrouping_at_each_arrival_is_quadratic_and_gives_the_same_groups():
    qs = [above(f"q{i}", i % 7) for i in range(20)]
    last, steps = regroup_on_every_arrival(qs)
    assert steps == 210
    assert last.dump() == regroup_all(qs).dump()


def test_registry_round_trip():
    g = IncrementalGrouper()
    g.add(above("a", 90)), g.add(above("b", 95, upper=(GroupBy(("industry",), ("price",)),)))
    assert Registry.load(g.registry.dump()).dump() == g.registry.dump()


def test_policies_and_candidates():
    g = IncrementalGrouper(policy="cost")
    g.add(above("a", 90))
    kinds = {(k, s) for k, s, _ in g.candidates(above("b", 100))}
    assert ("existing", g.registry.groups["g0"].strategy) in kinds and len(kinds) == 4
    assert g.candidates(above("b", 90))[0] == ("existing", g.registry.groups["g0"].strategy, 0.0)


def test_where_to_start():
    assert advisor.initial_strategy(above("a", 1)) == "guarded_join_first"
    assert advisor.initial_strategy(above("a", 1), expected_constants=2) == "select_first"
    assert advisor.initial_strategy(StandingQuery("a", None, JOIN)) == "join_first"


def test_regrouping_is_proposed_where_it_pays():
    g = IncrementalGrouper()
    g.add(above("a", 1))
    g.registry.groups["g0"].strategy = "select_first"
    (found,) = regroup.propose(g.registry, {"g0": CostParams()})
    assert found[:3] == ("g0", "select_first", "guarded_join_first") and found[3] > 1.5


def test_outer_joins_are_refused():
    with pytest.raises(ValueError, match="inner"):
        JoinSpec("a", "b", ("k",), "left")


def test_sql_form(spark):
    q = parse("SELECT segment, sum(price) FROM quotes JOIN profiles USING (symbol) WHERE price > 90 GROUP BY segment", "q", spark)
    assert q == StandingQuery("q", SelectPredicate("quotes", "price", ">", 90), JOIN, (GroupBy(("segment",), ("price",)),))
    assert parse("select * from quotes join profiles using (symbol) where industry = 'tech'", "q").select.const == "tech"
    q = parse("select * from quotes join profiles using (symbol) where price between 1 and 2 and industry = 'a and ''b''' and (x > 1 or y = 2)", "q", spark)
    assert q.select == SelectPredicate("quotes", "industry", "=", "a and 'b'") and q.upper == (Filter("(price between 1 and 2) and ((x > 1 or y = 2))"),)
    assert parse("select * from quotes where price > 1 or price < 0", "q") == StandingQuery("q", None, (), (Filter("(price > 1 or price < 0)"),))
    with pytest.raises(ValueError):
        parse("select * from quotes, profiles", "q")
    with pytest.raises(ValueError, match="left"):
        parse("select * from quotes left join profiles using (symbol)", "q")


def test_constants_of_all_kinds_outlive_a_restart():
    g = IncrementalGrouper()
    values = [1, 2.5, "x", datetime.date(2024, 1, 5), datetime.datetime(2024, 1, 5, 1, 2, 3), Decimal("1.10")]
    for k, v in enumerate(values):
        g.add(StandingQuery(f"q{k}", SelectPredicate("quotes", f"a{k}", ">", v), JOIN, (Filter("n > 1"), Ranked(("n",), "p", "id"))))
    again = Registry.load(g.registry.dump())
    assert again.dump() == g.registry.dump()
    assert [x.rows()[0][1] for x in again.groups.values()] == values
