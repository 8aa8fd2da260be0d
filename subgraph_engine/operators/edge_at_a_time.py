"""The baseline: one pattern edge at a time by binary joins."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..lang import Query
from ..model import PropertyGraph
from ..pattern import PatternGraph
from .extend import Relations, as_pattern


def edge_prefixes(pattern: PatternGraph, rels: Relations, edge_order: list[str] | None = None, seed: tuple[str, DataFrame] | None = None, versions: dict[str, str] | None = None) -> list[DataFrame]:
    """The result after each edge; edges follow in the given order, connected ones first by default."""
    left = list(edge_order or [e.name for e in pattern.edges])
    versions = versions or {}

    def frame(name: str) -> DataFrame:
        e = pattern.edge(name)
        rel = rels.edges(name, versions.get(name, "c"))
        rest = [c for c in rel.columns if c not in ("src", "dst")]
        if e.src == e.dst:
            return rel.select(F.col("src").alias(e.src), *rest)
        return rel.select(F.col("src").alias(e.src), F.col("dst").alias(e.dst), *rest)

    if seed:
        left.remove(seed[0])
        out = [seed[1]]
    else:
        out = [frame(left.pop(0))]
    while left:
        bound = set(out[-1].columns)
        name = left[0] if edge_order else next((n for n in left if {pattern.edge(n).src, pattern.edge(n).dst} & bound), left[0])
        left.remove(name)
        e = pattern.edge(name)
        keys = list(dict.fromkeys(v for v in (e.src, e.dst) if v in bound))
        out.append(out[-1].join(frame(name), keys) if keys else out[-1].crossJoin(frame(name)))
    return out


def complete(pattern: PatternGraph, rels: Relations, df: DataFrame, vertex_version: dict[str, str] | None = None) -> DataFrame:
    for v in dict.fromkeys(v for v, _ in pattern.vertex_preds):
        df = df.join(rels.vertices(v, (vertex_version or {}).get(v, "c")), v, "left_semi")
    for p in pattern.residual:
        df = df.where(p.column(lambda q: F.col(q.owner) if q.key == "id" else F.col(f"{q.owner}__{q.key}")))
    return reduce(lambda d, p: d.where(F.col(p[0]) != F.col(p[1])), pattern.distinct, df)


def edge_at_a_time(graph: PropertyGraph, query: str | Query | PatternGraph, edge_order: list[str] | None = None, bag: bool = False) -> DataFrame:
    pattern = as_pattern(query)
    rels = Relations(pattern, {"c": graph}, bag)
    out = complete(pattern, rels, edge_prefixes(pattern, rels, edge_order)[-1])
    return out.select(*pattern.variables, *[c for c in out.columns if c.endswith("__eid")])


def to_sql(query: str | Query | PatternGraph, edges: str = "edges", vertices: str = "vertices", select: str | None = None) -> str:
    """The pattern as a self-join: one derived table for each edge, in set mode."""
    pattern = as_pattern(query)
    carried = pattern.carried()
    place: dict[str, str] = {}
    tables, tests = [], []
    for e in pattern.edges:
        where = " AND ".join(f"({p.sql(lambda q: q.key)})" for p in e.preds)
        columns = ", ".join(["src", "dst", *(["eid", *carried[e.name]] if e.name in carried else [])])
        tables.append(f"(SELECT DISTINCT {columns} FROM {edges}" + (f" WHERE {where}" if where else "") + f") AS {e.name}")
        for v, c in ((e.src, "src"), (e.dst, "dst")):
            if v in place:
                tests.append(f"{place[v]} = {e.name}.{c}")
            else:
                place[v] = f"{e.name}.{c}"
    for v, p in pattern.vertex_preds:
        if {q.key for q in p.props()} == {"id"}:
            tests.append(f"({p.sql(lambda q: place[q.owner])})")
        else:
            tests.append(f"{place[v]} IN (SELECT vid FROM {vertices} WHERE {p.sql(lambda q: q.key)})")
    tests += [f"({p.sql(lambda q: place[q.owner] if q.key == 'id' else f'{q.owner}.{q.key}')})" for p in pattern.residual]
    tests += [f"{place[a]} <> {place[b]}" for a, b in pattern.distinct]
    chosen = select or ", ".join(f"{place[v]} AS {v}" for v in pattern.variables)
    return f"SELECT {chosen} FROM {', '.join(tables)}" + (f" WHERE {' AND '.join(tests)}" if tests else "")
