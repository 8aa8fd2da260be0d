import random
from itertools import product

import pytest

from subgraph_engine.model import GraphVersions, PropertyGraph
from subgraph_engine.operators.delta import MaterializedPattern, delta_edge_at_a_time, delta_match, raw_delta, recompute_diff
from subgraph_engine.operators.edge_at_a_time import edge_at_a_time
from subgraph_engine.operators.extend import match
from subgraph_engine.pattern import Pattern, Pred, Prop, clique, diamond, path, shape, triangle
from subgraph_engine.sources import graphs as G


def brute(edges, pattern):
    """All homomorphisms, by trying every tuple of vertices."""
    pairs = set(edges)
    ids = sorted({v for e in pairs for v in e})
    names = pattern.variables
    out = set()
    for t in product(ids, repeat=len(names)):
        m = dict(zip(names, t, strict=True))
        if all((m[e.src], m[e.dst]) in pairs for e in pattern.edges) and all(m[a] != m[b] for a, b in pattern.distinct):
            out.add(t)
    return out


def graph(spark, edges):
    return PropertyGraph.from_frames(None, spark.createDataFrame([(i, a, b) for i, (a, b) in enumerate(edges)], "eid long, src long, dst long"))


def rows(df):
    out = [tuple(r) for r in df.collect()]
    assert len(out) == len(set(out))
    return set(out)


@pytest.fixture(scope="module")
def mixed():
    rng = random.Random(4)
    return sorted({(rng.randrange(8), rng.randrange(8)) for _ in range(30)}) + [(3, 3), (1, 2), (1, 2)]


@pytest.mark.parametrize("strategy", ["propose_verify", "static", "array", "gallop", "hypercube"])
def test_strategies_equal_brute_force(spark, mixed, strategy):
    assert rows(match(graph(spark, mixed), diamond(), strategy=strategy)) == brute(mixed, diamond())


@pytest.mark.parametrize("pattern", [triangle(), clique(4), path(3), shape("ab", "ba"), shape("aa", "ab"), shape("ab", "ac", "ad"), triangle().all_distinct()], ids=str)
def test_patterns_equal_brute_force(spark, mixed, pattern):
    g = graph(spark, mixed)
    want = brute(mixed, pattern)
    assert rows(match(g, pattern)) == want and rows(edge_at_a_time(g, pattern)) == want


def test_any_order_gives_the_same(spark, mixed):
    g = graph(spark, mixed)
    assert rows(match(g, diamond(), order=["d", "c", "b", "a"], strategy="propose_verify")) == brute(mixed, diamond())
    with pytest.raises(ValueError):
        match(g, diamond(), order=["a", "d", "b", "c"])
    assert rows(match(g, diamond(), order=["a", "d", "b", "c"], allow_cross=True, strategy="propose_verify")) == brute(mixed, diamond())
    assert rows(match(graph(spark, [(1, 2), (2, 3), (5, 6)]), shape("ab", "cd"), allow_cross=True)) == brute([(1, 2), (2, 3), (5, 6)], shape("ab", "cd"))


CURRENT = [(1, 2), (1, 6), (2, 6), (2, 8), (3, 6), (4, 6), (5, 6), (6, 7), (6, 8), (6, 9), (6, 10), (6, 11), (7, 1)]
turned = lambda t, sgn: {(*(t[i:] + t[:i]), sgn) for i in range(3)}


def versions(spark, current, updates):
    u = spark.createDataFrame([(i, op, a, b) for i, (op, a, b) in enumerate(updates)], "op_seq long, op string, src long, dst long")
    return GraphVersions.of(graph(spark, current), u)


@pytest.mark.parametrize("strategy", ["auto", "propose_verify"])
def test_false_emergences_cancel(spark, strategy):
    v = versions(spark, CURRENT, [("-", 6, 11), ("-", 7, 1), ("+", 10, 4), ("+", 11, 5)])
    assert rows(delta_match(v, triangle(), strategy=strategy)) == turned((4, 6, 10), 1) | turned((1, 6, 7), -1)
    raw = [tuple(r) for q, ps in raw_delta(v, triangle(), strategy) for r in ps[-1].select("a", "b", "c", "sgn").collect()]
    assert (11, 5, 6, 1) in raw and (11, 5, 6, -1) in raw
    kept = versions(spark, CURRENT, [("-", 7, 1), ("+", 10, 4), ("+", 11, 5)])
    assert turned((5, 6, 11), 1) <= rows(delta_match(kept, triangle()))


def test_batches_equal_recomputation(spark):
    rng = random.Random(9)
    current = sorted({(rng.randrange(7), rng.randrange(7)) for _ in range(22)})
    updates = [(rng.choice("+-"), rng.randrange(7), rng.randrange(7)) for _ in range(14)]
    v = versions(spark, current, updates)
    after = set(current)
    for op, a, b in updates:
        (after.add if op == "+" else after.discard)((a, b))
    for p in (diamond(), shape("ab", "bb", "ba")):
        old, new = brute(current, p), brute(after, p)
        want = {(*t, 1) for t in new - old} | {(*t, -1) for t in old - new}
        assert rows(delta_match(v, p)) == want and rows(delta_edge_at_a_time(v, p)) == want and rows(recompute_diff(v, p)) == want
        assert rows(delta_match(v, p, direction="rtl")) == want
    view = MaterializedPattern.of(v.current, diamond()).apply(delta_match(v, diamond()))
    assert {r[:-1] for r in rows(view.rows)} == brute(after, diamond())


def test_no_ops_and_parallel_edges(spark):
    assert rows(delta_match(versions(spark, [(1, 2)], [("+", 1, 2), ("-", 5, 6), ("+", 8, 9), ("-", 8, 9)]), path(1))) == set()
    assert rows(delta_match(versions(spark, [(1, 2)], [("+", 1, 2), ("-", 1, 2)]), path(1))) == {(1, 2, -1)}
    two = spark.createDataFrame([(1, 1, 2, "x"), (2, 1, 2, "y")], "eid long, src long, dst long, type string")
    gone = spark.createDataFrame([(0, "-", 1, 2, 1, "x")], "op_seq long, op string, src long, dst long, eid long, type string")
    v = GraphVersions.of(PropertyGraph.from_frames(None, two), gone)
    assert rows(delta_match(v, path(1))) == set()
    assert rows(delta_match(v, path(1), bag=True)) == {(1, 2, 1, -1)}
    assert rows(delta_match(v, path(1, type="x"))) == {(1, 2, -1)}


def test_a_vertex_flip_alone_brings_a_match(spark):
    hosts = spark.createDataFrame([(1, "job", None), (9, "host", "running")], "vid long, vtype string, status string")
    down = spark.createDataFrame([(1, "job", None), (9, "host", "down")], "vid long, vtype string, status string")
    edges = spark.createDataFrame([(1, 1, 9, "runs_on")], "eid long, src long, dst long, type string")
    p = Pattern().edge("j", "h", type="runs_on").where(Pred("=", (Prop("h", "status"), "down"))).build()
    v = GraphVersions(PropertyGraph(hosts, edges), edges.limit(0).selectExpr("*", "1 AS sgn"), down)
    assert rows(delta_match(v, p)) == {(1, 9, 1)} and rows(delta_edge_at_a_time(v, p)) == {(1, 9, 1)}


@pytest.mark.parametrize("groups, sizes", [(4, (651, 6244)), (20, (33, 293))])
def test_known_counts(spark, data, groups, sizes):
    g = G.transfer_graph(spark, f"{data}/sf0.001", groups)
    assert (match(g, triangle(grp=1)).count(), match(g, diamond(grp=1)).count()) == sizes
