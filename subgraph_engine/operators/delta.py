"""Continuous evaluation: what a batch of updates changes in a pattern's result, and the baselines for it."""

from __future__ import annotations

from dataclasses import dataclass
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..lang import Query
from ..model import GraphVersions, PropertyGraph
from ..pattern import PatternGraph
from ..plans.logical import DeltaQuery, delta_queries
from .edge_at_a_time import complete, edge_prefixes
from .extend import BROADCAST_EDGES, Relations, as_pattern, match, prefixes, versioned


def seed_of(query: DeltaQuery, rels: Relations) -> DataFrame:
    """The delta atom's tuples, with their sign."""
    if query.kind == "vertex":
        return rels.vertices(query.at, "d")
    e = rels.pattern.edge(query.at)
    rel = rels.edges(query.at, "d")
    rest = [c for c in rel.columns if c not in ("src", "dst")]
    if e.src == e.dst:
        return rel.select(F.col("src").alias(e.src), *rest)
    return rel.select(F.col("src").alias(e.src), F.col("dst").alias(e.dst), *rest)


def _seeded(query: DeltaQuery, rels: Relations) -> DataFrame:
    """The seed with everything applied that its own variables decide."""
    from .extend import finish

    seed = seed_of(query, rels)
    vv = dict(query.vertex_versions)
    bound = [v for v in query.plan.order if v in seed.columns]
    for step in query.plan.steps[: len(bound)]:
        for r in step.lists + step.loops:
            if r.edge != query.at:
                other = rels.oriented(r, step.var) if r in step.lists else None
                if other is not None:
                    seed = seed.join(other, [r.of, step.var], "left_semi" if len(other.columns) == 2 else "inner")
        loops = tuple(r for r in step.loops if r.edge != query.at)
        version = None if query.kind == "vertex" and step.var == query.at else vv.get(step.var, "c")
        seed = finish(seed, type(step)(step.var, (), loops, step.vertex_preds, step.filters, step.distinct), rels, version)
    return seed


def consolidate(raw: DataFrame, keys: list[str]) -> DataFrame:
    """Net change of each tuple: signs added up, zeros dropped."""
    return raw.groupBy(*keys).agg(F.sum("sgn").cast("int").alias("sgn")).where("sgn <> 0")


def is_small(versions: GraphVersions) -> bool:
    """Whether the batch may be broadcast."""
    return versions.delta.count() <= BROADCAST_EDGES


def raw_delta(versions: GraphVersions, pattern: PatternGraph, strategy: str = "auto", direction: str = "ltr", bag: bool = False, small: bool | None = None) -> list[tuple[DeltaQuery, list[DataFrame]]]:
    """Each delta query with its prefixes, before consolidation."""
    small = is_small(versions) if small is None else small
    if strategy == "auto":  # the prefixes of a small batch are few: looking up the lengths of lists would cost more than it saves
        strategy = "static" if small else "propose_verify"
    rels = versioned(versions, pattern, bag, small)
    out = []
    for q in delta_queries(pattern, direction, versions.new_vertices is not None):
        out.append((q, prefixes(q.plan, rels, strategy, seed=_seeded(q, rels), vertex_versions=dict(q.vertex_versions))))
    return out


def delta_match(versions: GraphVersions, query: str | Query | PatternGraph, on: str = "ALL", strategy: str = "auto", direction: str = "ltr", bag: bool = False) -> DataFrame:
    """(variables, sgn): +1 for each emerged and -1 for each deleted instance, by one delta query for each edge, each from the changed edges on."""
    pattern = as_pattern(query)
    parts = [ps[-1] for _, ps in raw_delta(versions, pattern, strategy, direction, bag)]
    keys = [*pattern.variables, *sorted(c for c in parts[0].columns if c.endswith("__eid"))]
    net = consolidate(reduce(DataFrame.unionByName, [p.select(*keys, "sgn") for p in parts]), keys)
    return only(net, on)


def only(net: DataFrame, on: str) -> DataFrame:
    return {"ALL": net, "EMERGENCE": net.where("sgn > 0"), "DELETION": net.where("sgn < 0")}[on]


def delta_edge_at_a_time(versions: GraphVersions, query: str | Query | PatternGraph, on: str = "ALL") -> DataFrame:
    """The same delta queries by binary joins over the current, delta and new edge tables."""
    pattern = as_pattern(query)
    net = consolidate(reduce(DataFrame.unionByName, [x[-1].select(*pattern.variables, "sgn") for x in delta_edge_prefixes(versions, pattern)]), list(pattern.variables))
    return only(net, on)


def delta_edge_prefixes(versions: GraphVersions, pattern: PatternGraph) -> list[list[DataFrame]]:
    rels = versioned(versions, pattern, small=is_small(versions))
    out = []
    for q in delta_queries(pattern, vertex_atoms=versions.new_vertices is not None):
        seed = seed_of(q, rels)
        if q.kind == "edge":
            steps = edge_prefixes(pattern, rels, seed=(q.at, seed), versions=dict(q.plan.versions))
        else:
            first = next(e for e in pattern.edges if q.at in (e.src, e.dst))
            rel = rels.edges(first.name, "n").select(F.col("src").alias(first.src), F.col("dst").alias(first.dst))
            steps = edge_prefixes(pattern, rels, seed=(first.name, seed.join(rel, q.at)), versions=dict(q.plan.versions))
        vv = {v: x for v, x in q.vertex_versions if x != "d"}
        skip = PatternGraph(pattern.edges, tuple((v, p) for v, p in pattern.vertex_preds if q.kind == "edge" or v != q.at), pattern.residual, pattern.distinct)
        rels_here = Relations(skip, rels.versions, False, rels.small, rels.delta)
        steps[-1] = complete(skip, rels_here, steps[-1], vv)
        out.append(steps)
    return out


def recompute_diff(versions: GraphVersions, query: str | Query | PatternGraph, on: str = "ALL", strategy: str = "auto") -> DataFrame:
    """The one-time query on both graphs, and the difference both ways."""
    old, new = match(versions.current, query, strategy=strategy), match(versions.new, query, strategy=strategy)
    plus = new.join(old, new.columns, "left_anti").withColumn("sgn", F.lit(1))
    return only(plus.unionByName(old.join(new, old.columns, "left_anti").withColumn("sgn", F.lit(-1))), on)


@dataclass(frozen=True)
class MaterializedPattern:
    """A pattern's result kept as a table with counts, into which net changes are merged."""

    rows: DataFrame

    @classmethod
    def of(cls, graph: PropertyGraph, query: str | Query | PatternGraph) -> MaterializedPattern:
        return cls(match(graph, query).withColumn("n", F.lit(1)))

    def apply(self, net: DataFrame) -> MaterializedPattern:
        keys = [c for c in self.rows.columns if c != "n"]
        merged = self.rows.join(net, keys, "full").select(*keys, (F.coalesce("n", F.lit(0)) + F.coalesce("sgn", F.lit(0))).alias("n"))
        return MaterializedPattern(merged.where("n > 0"))


def diamond_only_delta(versions: GraphVersions) -> DataFrame:
    """A detector written for emerging diamonds alone: new edges into or out of the middle, two wedges through different middles or the same."""
    new = versions.new.pairs()
    first, second = new.select(F.col("src").alias("a"), F.col("dst").alias("m")), new.select(F.col("src").alias("m"), F.col("dst").alias("d"))
    plus = versions.delta.where("sgn > 0").select("src", "dst").distinct()
    fresh = plus.join(versions.current.pairs(), ["src", "dst"], "left_anti")
    made = fresh.select(F.col("src").alias("a"), F.col("dst").alias("m")).join(second, "m").unionByName(first.join(fresh.select(F.col("src").alias("m"), F.col("dst").alias("d")), "m")).distinct()
    hot = made.select("a", "d").distinct()
    near = hot.join(first, "a").join(second, ["m", "d"]).join(made.withColumn("fresh", F.lit(True)), ["a", "m", "d"], "left").withColumn("fresh", F.coalesce("fresh", F.lit(False)))
    left, right = near.withColumnsRenamed({"m": "b", "fresh": "f1"}), near.withColumnsRenamed({"m": "c", "fresh": "f2"})
    return left.join(right, ["a", "d"]).where("f1 OR f2").select("a", "b", "c", "d", F.lit(1).alias("sgn"))
