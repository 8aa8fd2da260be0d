"""The whole join after one shuffle: cells of a grid with one axis for each variable."""

from __future__ import annotations

from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import PropertyGraph
from ..pattern import PatternGraph
from ..plans.logical import build_plan
from .kernels import gallop_intersect


def hypercube(graph: PropertyGraph, pattern: PatternGraph, shares: dict[str, int] | None = None) -> DataFrame:
    """Each edge goes to the cells that agree with the hashes of its two ends; a cell joins its edges vertex at a time.

    shares: cells along each variable's axis; by default about as many cells as the session has partitions for shuffles, dealt evenly.
    """
    from .extend import Relations

    if pattern.residual or any(e.src == e.dst for e in pattern.edges):
        raise ValueError("the one-round join takes patterns without self-loops and residual filters")
    names = list(pattern.variables)
    plan = build_plan(pattern)
    if plan.cross:
        raise ValueError("the pattern is not connected")
    if shares is None:
        cells = int(graph.edges.sparkSession.conf.get("spark.sql.shuffle.partitions"))
        shares = {v: max(2, round(cells ** (1 / len(names)))) for v in names}
    rels = Relations(pattern, {"c": graph})
    stride, total = {}, 1
    for v in names:
        stride[v] = total
        total *= shares[v]
    parts = []
    for k, e in enumerate(pattern.edges):
        rel = rels.edges(e.name, "c")
        home = F.pmod(F.xxhash64("src", F.lit(names.index(e.src))), F.lit(shares[e.src])) * stride[e.src] + F.pmod(F.xxhash64("dst", F.lit(names.index(e.dst))), F.lit(shares[e.dst])) * stride[e.dst]
        offsets = reduce(lambda acc, v: [a + i * stride[v] for a in acc for i in range(shares[v])], [v for v in names if v not in (e.src, e.dst)], [0])
        parts.append(rel.select(F.explode(F.array(*[(home + o).cast("int") for o in offsets])).alias("cell"), F.lit(k).alias("edge"), "src", "dst"))
    index = {e.name: k for k, e in enumerate(pattern.edges)}

    def join(table: pa.Table) -> pa.Table:
        edge, src, dst = (table.column(c).to_numpy() for c in ("edge", "src", "dst"))
        lists: dict[tuple[int, str], dict[int, np.ndarray]] = {}
        for k in range(len(index)):
            for side, a, b in (("out", src, dst), ("in", dst, src)):
                x, y = a[edge == k], b[edge == k]
                order = np.lexsort((y, x))
                x, y = x[order], y[order]
                heads = np.flatnonzero(np.append(True, x[1:] != x[:-1])) if len(x) else np.zeros(0, np.int64)
                lists[k, side] = dict(zip(x[heads].tolist(), np.split(y, heads[1:]), strict=False)) if len(x) else {}
        empty = np.zeros(0, np.int64)
        second = plan.steps[1]
        k = index[second.lists[0].edge]
        column = {plan.order[0]: 0}
        seed = lists[k, second.lists[0].side]
        rows = np.array([(u,) for u in seed], np.int64).reshape(-1, 1)
        for step in plan.steps[1:]:
            refs = [(index[r.edge], r.side, column[r.of]) for r in step.lists]
            grown = []
            for row in rows:
                found = gallop_intersect([lists[e, side].get(int(row[c]), empty) for e, side, c in refs])
                if len(found):
                    grown.append(np.column_stack([np.repeat(row[None, :], len(found), 0), found]))
            rows = np.concatenate(grown) if grown else np.zeros((0, rows.shape[1] + 1), np.int64)
            column[step.var] = len(column)
            for a, b in step.distinct:
                rows = rows[rows[:, column[a]] != rows[:, column[b]]]
        return pa.table({v: pa.array(rows[:, column[v]], pa.int64()) for v in names})

    out = reduce(DataFrame.unionByName, parts).groupBy("cell").applyInArrow(join, ", ".join(f"{v} bigint" for v in names))
    for v in dict.fromkeys(v for v, _ in pattern.vertex_preds):
        out = out.join(rels.vertices(v, "c"), v, "left_semi")
    return out
