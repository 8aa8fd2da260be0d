import random
import re

import pytest

from subgraph_engine import workloads as W
from subgraph_engine.operators import paths
from subgraph_engine.operators.extend import match
from subgraph_engine.pattern import diamond, path, triangle
from subgraph_engine.sources.graphs import transfer_graph


def plain_changes(edges):
    """Diamonds alive after each batch, and what differs between batches."""
    alive = lambda t: {(s, d) for s, d, born, gone in edges if born <= t and (gone is None or gone > t)}

    def diamonds(t):
        live = alive(t)
        return {(a, b, c, d) for a, b in live for x, c in live if x == a for y, d in live if y == b and (c, d) in live}

    last = max(max(born, gone or 0) for _, _, born, gone in edges)
    now, out = diamonds(0), {}
    for t in range(1, last + 1):
        old, now = now, diamonds(t)
        out[t] = len(now - old), len(old - now)
    return {t: n for t, n in out.items() if n != (0, 0)}


@pytest.mark.parametrize("few", [5, 200_000])
def test_diamonds_are_counted_without_a_row_for_each(spark, monkeypatch, few):
    monkeypatch.setattr(paths, "RANGE_EDGES", few)
    monkeypatch.setattr(paths, "PATHS", few)
    rng = random.Random(3)
    pairs = sorted({(rng.randrange(9), rng.randrange(9)) for _ in range(50)} | {(20, m) for m in range(30, 36)} | {(m, 21) for m in range(30, 36)})
    rows = [(s, d, 0, rng.choice((None, 1, 2, 3))) if rng.random() < 0.5 else (s, d, rng.randrange(1, 4), None) for s, d in pairs]
    edges = spark.createDataFrame(rows, "src long, dst long, born int, gone int")
    got = W.experiment(edges, diamond())
    assert {r.t: (r.emerged, r.deleted) for r in got.collect() if r.emerged or r.deleted} == plain_changes(rows)
    assert not re.search(r"Aggregate \[t#\d+, a#\d+", got._jdf.queryExecution().optimizedPlan().toString())


def test_averages_follow_from_the_counts(spark):
    """Two middles between 1 and 4 in batch 1, the first goes in batch 2: 1 + 3 diamonds, then 3 fewer."""
    rows = [(1, 2, 0, 2), (2, 4, 1, None), (1, 3, 1, None), (3, 4, 1, None)]
    edges = spark.createDataFrame(rows, "src long, dst long, born int, gone int")
    assert plain_changes(rows) == {1: (4, 0), 2: (0, 3)}
    got = W.experiment_averages(edges, diamond(), "diamond")
    assert [(r.pattern, r.batches, r.emerged, r.deleted) for r in got.collect()] == [("diamond", 2, 2.0, 1.5)]
    assert not re.search(r"Aggregate \[t#\d+, a#\d+", got._jdf.queryExecution().optimizedPlan().toString())


def test_parts_of_one_supplier_are_counted_and_not_paired(spark, data):
    from subgraph_engine.catalog import ORACLES, QUERIES

    from .llm.helpers import oracle

    got = QUERIES["w2_diamond_trade"](spark, f"{data}/sf0.001")
    names = ("customer", "part", "supplier", "orders", "lineitem")
    assert sorted(str(sorted(r.asDict().items())) for r in got.collect()) == oracle(ORACLES["w2_diamond_trade"], f"{data}/sf0.001", names)
    assert " q#" not in got._jdf.queryExecution().optimizedPlan().toString()


@pytest.mark.parametrize("few", [300, 3_000_000])
def test_parts_of_one_supplier_travel_packed(spark, data, monkeypatch, few):
    """Equal to the SQL in one cell and in many, from one pass over the sold lines, with no edges written in between."""
    from subgraph_engine.catalog import ORACLES, QUERIES

    from .llm.helpers import oracle

    monkeypatch.setattr(paths, "PACKED_EDGES", few)
    monkeypatch.setattr(paths, "PACK_ROWS", few)
    monkeypatch.setattr(paths, "PATHS", few)
    got = QUERIES["w2_diamond_trade"](spark, f"{data}/sf0.001")
    names = ("customer", "part", "supplier", "orders", "lineitem")
    assert sorted(str(sorted(r.asDict().items())) for r in got.collect()) == oracle(ORACLES["w2_diamond_trade"], f"{data}/sf0.001", names)
    plan = got._jdf.queryExecution().optimizedPlan().toString()
    assert "LogicalRDD" not in plan and plan.count("l_suppkey#") and len(re.findall(r"Relation \[.*l_suppkey", plan)) == 1


def test_sweep_makes_no_row_for_a_diamond(spark, data):
    got = W.group_sweep(spark, f"{data}/sf0.001", (1, 4))
    assert {(r.groups, r.pattern): r.cnt for r in got.collect()} == {(n, name): match_count(spark, f"{data}/sf0.001", n, p) for n in (1, 4) for name, p in (("triangle", triangle(grp=1)), ("path", path(2, grp=1)), ("diamond", diamond(grp=1)))}
    assert " d#" not in got._jdf.queryExecution().optimizedPlan().toString()


def match_count(spark, folder, groups, pattern):
    return match(transfer_graph(spark, folder, groups), pattern, strategy="static").count()
