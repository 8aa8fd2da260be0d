import random

from subgraph_engine import workloads as W
from subgraph_engine.model import GraphVersions, PropertyGraph
from subgraph_engine.operators.delta import delta_match, recompute_diff
from subgraph_engine.operators.extend import match
from subgraph_engine.pattern import clique, diamond, triangle
from subgraph_engine.sources.store import CommitLog

EDGE = "src long, dst long, eid long, grp int"


def rows(df):
    return sorted(map(tuple, df.collect()))


def graph_of(spark, pairs):
    return PropertyGraph.from_frames(None, spark.createDataFrame([(a, b, 100 * a + b, 1) for a, b in pairs], EDGE))


def random_pairs(seed, n=12, m=50):
    rng = random.Random(seed)
    return sorted({(a, b) for a, b in ((rng.randrange(n), rng.randrange(n)) for _ in range(m)) if a != b})


def test_held_versions_equal_plain_ones(spark):
    pairs = random_pairs(1)
    g = graph_of(spark, pairs)
    current = PropertyGraph(g.vertices, g.edges, simple=True)
    ops = [(i, "-" if i % 3 == 0 else "+", *p, 100 * p[0] + p[1], 2) for i, p in enumerate(pairs[:9] + [(90, 1), (1, 91), (91, 90), (90, 1)])]
    updates = spark.createDataFrame(ops, "op_seq long, op string, src long, dst long, eid long, grp int")
    plain, held = GraphVersions.of(current, updates), GraphVersions.held(current, updates)
    columns = ["src", "dst", "eid", "grp"]
    assert rows(held.current.edges.select(columns)) == rows(plain.current.edges.select(columns))
    assert rows(held.new.edges.select(columns)) == rows(plain.new.edges.select(columns))
    assert rows(held.delta.select(*columns, "sgn")) == rows(plain.delta.select(*columns, "sgn"))
    for strategy in ("auto", "propose_verify", "array"):
        assert rows(delta_match(held, triangle(), strategy=strategy)) == rows(recompute_diff(plain, triangle()))
    held.release()


def test_steps_of_many_lists_and_indexed_graphs(spark):
    g = graph_of(spark, random_pairs(2, 9, 60))
    indexed = g.indexed()
    for p in (triangle(), diamond(), clique(4)):
        want = rows(match(g, p, strategy="static"))
        assert rows(match(g, p, strategy="propose_verify")) == rows(match(indexed, p)) == rows(match(g, p, order="cost")) == want
    fused = triangle(grp=1)
    assert rows(match(g, fused.unfused()).select("a", "b", "c").distinct()) == rows(match(g, fused))
    indexed.release()


def test_plans_grow_with_the_lists_and_not_faster(spark):
    g = graph_of(spark, random_pairs(3))
    joins = [str(match(g, clique(k))._jdf.queryExecution().optimizedPlan().toString()).count("Join") for k in (3, 4, 5)]
    assert joins[1] <= 3 * joins[0] and joins[2] <= 2 * joins[1]


def test_all_batches_in_one_plan(spark):
    rng = random.Random(4)
    lives = [(a, b, 1, born, rng.choice([None, 2, 3, 4]) if born == 0 else None) for a, b in random_pairs(5) for born in [rng.choice([0, 0, 1, 2, 3, 4])]]
    edges = spark.createDataFrame(lives, "src long, dst long, grp int, born int, gone int")
    for pattern in (triangle(), diamond()):
        got = {r.t: (r.emerged, r.deleted) for r in W.experiment(edges, pattern).collect()}
        at = [{tuple(r) for r in match(graph_of(spark, [(a, b) for a, b, _, born, gone in lives if born <= t and (gone is None or gone > t)]), pattern).collect()} for t in range(5)]
        for t in range(1, 5):
            assert got.get(t, (0, 0)) == (len(at[t] - at[t - 1]), len(at[t - 1] - at[t])), t


def test_closure_has_no_hop_limit(spark):
    edges = [(i + 1, i, i, "depends_on") for i in range(30)] + [(0, 1000, 99, "runs_on"), (500, 1001, 98, "runs_on")]
    vertices = spark.createDataFrame([(1000, "down"), (1001, "running")] + [(i, None) for i in range(31)], "vid long, status string")
    g = PropertyGraph(vertices, spark.createDataFrame(edges, "src long, dst long, eid long, type string"))
    assert rows(W.down_closure(g, stride=4)) == [(j, 1000) for j in range(31)]


def test_a_crash_while_the_pointer_moves_loses_nothing(spark, tmp_path):
    log = CommitLog(spark, str(tmp_path / "log"))
    edges = graph_of(spark, [(1, 2), (2, 3)]).edges
    log.start(edges)
    delta = spark.createDataFrame([(3, 1, 301, 1, 1), (1, 2, 102, 1, -1)], EDGE + ", sgn int")
    assert log.commit(0, delta) and not log.commit(0, delta)
    (tmp_path / "log" / "writing-half").write_text('{"snap')
    again = CommitLog(spark, str(tmp_path / "log"))
    assert again.pointer()["last"] == 0 and rows(again.edges().select("src", "dst")) == [(2, 3), (3, 1)]
    assert again.commit(1, delta.limit(0)) and CommitLog(spark, str(tmp_path / "log")).pointer()["last"] == 1
