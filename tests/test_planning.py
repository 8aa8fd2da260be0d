import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from subgraph_engine.lang import QueryError, parse_query, parse_trigger
from subgraph_engine.operators.kernels import gallop_intersect
from subgraph_engine.pattern import Pattern, Pred, Prop, clique, cycle, diamond, path, shape, triangle
from subgraph_engine.plans.bounds import agm_bound
from subgraph_engine.plans.logical import build_plan, choose_order, delta_queries, enumerate_orders, explain


def test_default_orders():
    assert choose_order(triangle()) == ["a", "b", "c"]
    assert choose_order(diamond()) == ["a", "b", "c", "d"]
    assert choose_order(path(2))[0] == "b"
    assert choose_order(cycle(4)) == ["a", "b", "c", "d"]
    assert len(enumerate_orders(diamond(), True)) == 16 and len(enumerate_orders(path(2), True)) == 4
    assert choose_order(triangle(), ("b", "c")) == ["b", "c", "a"]


def test_lists_of_the_plans():
    last = build_plan(triangle()).steps[2]
    assert [(r.side, r.of) for r in last.lists] == [("out", "b"), ("in", "a")]
    assert [(r.side, r.of) for r in build_plan(diamond()).steps[3].lists] == [("out", "b"), ("out", "c")]
    assert [(r.side, r.of) for r in build_plan(cycle(4)).steps[3].lists] == [("out", "c"), ("in", "a")]
    assert len(build_plan(clique(4)).steps[3].lists) == 3


def test_delta_plans_start_at_their_edge_and_read_the_right_versions():
    seen = {q.at: (q.plan.order, [(r.side, r.of, r.version) for r in q.plan.steps[2].lists]) for q in delta_queries(triangle())}
    assert seen == {
        "e1": (("a", "b", "c"), [("out", "b", "c"), ("in", "a", "c")]),
        "e2": (("b", "c", "a"), [("in", "b", "n"), ("out", "c", "c")]),
        "e3": (("c", "a", "b"), [("out", "a", "n"), ("in", "c", "n")]),
    }
    mirrored = delta_queries(triangle(), "rtl")
    assert [dict(q.plan.versions) for q in mirrored] == [{"e1": "d", "e2": "n", "e3": "n"}, {"e1": "c", "e2": "d", "e3": "n"}, {"e1": "c", "e2": "c", "e3": "d"}]


def test_filters_stand_at_the_first_step_that_binds_them():
    p = parse_query("MATCH a-[x:type='t']->b-[y]->c, c-[z]->a WHERE x.v > y.v AND b.k = 3").pattern
    plan = build_plan(p, ["a", "b", "c"])
    assert [len(s.filters) for s in plan.steps] == [0, 0, 1] and plan.steps[1].vertex_preds and p.edge("x").preds
    text = explain(plan, {2: 5})
    assert "Filter x.v > y.v" in text and "IntersectAndFilter b" in text and "[5 prefixes]" in text


def test_bounds():
    sizes = {f"e{i}": 100 for i in range(1, 7)}
    assert agm_bound(triangle(), sizes) == pytest.approx(1000)
    assert agm_bound(diamond(), sizes) == pytest.approx(10_000)
    assert agm_bound(clique(4), sizes) == pytest.approx(10_000)
    assert agm_bound(path(1), sizes) == pytest.approx(100)


@settings(max_examples=60, deadline=None)
@given(st.lists(st.lists(st.integers(0, 60)), min_size=1, max_size=4))
def test_galloping_equals_sets(lists):
    sets = [set(x) for x in lists]
    assert gallop_intersect([np.array(sorted(s), np.int64) for s in sets]).tolist() == sorted(set.intersection(*sets))


def test_galloping_over_long_lists():
    big = np.arange(1, 100_001)
    assert gallop_intersect([big, np.array([7, 99_999])]).tolist() == [7, 99_999]
    assert gallop_intersect([big, np.array([0, 200_000])]).tolist() == [] and len(gallop_intersect([big, big])) == 100_000


@pytest.mark.parametrize("text", [
    "MATCH a-[type='t']->b-[:type='t']->c, c-[type='t']->a", "MATCH (a:host)<-[e:runs_on]-(b)", "MATCH a-[x]->b-[y]->a WHERE NOT (x.v > y.v OR a = 3) RETURN a, count(*) AS n",
    "match a-[k>=3, v<>1.5]->b where a.n IN ('p', 'q') and b.m is not null and b.m like 'x%' and a.z between 1 and 2", "MATCH a->b, b->c",
])
def test_accepted(text):
    assert parse_query(text).pattern.edges


@pytest.mark.parametrize("text", ["MATCH a-[x]-b", "MATCH a", "MATCH a-[x]->b WHERE q.v = 1", "MATCH a-[x]->b extra", "MATCH a-[x->b", "MATCH a-[x]->b WHERE a.v = 1 AND a.v = 'one'", "MATCH a-[x]->b WHERE a = 'x'", "MATCH a-[x]->b-[x]->c"])
def test_rejected_with_a_place(text):
    with pytest.raises(QueryError) as e:
        parse_query(text)
    assert 0 <= e.value.at <= len(text)


def test_triggers():
    t = parse_trigger("CONTINUOUS MATCH a-[]->b ON EMERGENCE ACTION UDF tell IN 'acts.py'")
    assert (t.on, t.action, t.target, t.module) == ("EMERGENCE", "UDF", "tell", "acts.py")
    for on in ("EMERGENCE", "DELETION", "ALL"):
        for action in ("UDF f", "FILE '/tmp/x'", "TABLE t"):
            assert parse_trigger(f"CONTINUOUS MATCH a-[]->b ON {on} ACTION {action}").on == on
    for bad in ("CONTINUOUS MATCH a-[]->b ON SOMETIMES ACTION UDF f", "CONTINUOUS MATCH a-[]->b ON ALL", "MATCH a-[]->b ON ALL ACTION UDF f", "CONTINUOUS MATCH a-[]->b ON ALL ACTION"):
        with pytest.raises(QueryError):
            parse_trigger(bad)


def test_symmetries():
    assert len(triangle(grp=1).automorphisms()) == 3 and len(diamond().automorphisms()) == 2 and len(clique(4).automorphisms()) == 1
    assert shape("ab", "ba").variables == ("a", "b")
    with pytest.raises(ValueError):
        Pattern().edge("a", "b", "a").build()
    assert Pattern().edge("a", "b").where(Pred("<", (Prop("a", "id"), Prop("b", "id")))).build().residual
