"""Runtime, intermediate subgraphs, throughput, and their comparisons."""

from __future__ import annotations

import time
from collections.abc import Callable
from dataclasses import dataclass, field
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import GraphVersions, PropertyGraph
from ..operators.delta import delta_edge_prefixes, raw_delta
from ..operators.edge_at_a_time import edge_prefixes
from ..operators.extend import Relations, as_pattern, match, pick_strategy, prefixes, proposals
from ..pattern import PatternGraph
from ..plans.logical import build_plan, choose_order, enumerate_orders, is_connected


@dataclass
class RunStats:
    seconds: float = 0.0
    build_seconds: float = 0.0
    detected: int = 0
    prefix_counts: dict[int, int] = field(default_factory=dict)

    @property
    def intermediate(self) -> int:
        return sum(self.prefix_counts.values())

    @property
    def throughput(self) -> float:
        return self.detected / self.seconds if self.seconds else 0.0


def timed(make: Callable[[], DataFrame]) -> tuple[float, DataFrame]:
    """Seconds for running a frame to a sink that keeps nothing."""
    began = time.perf_counter()
    df = make()
    df.write.format("noop").mode("overwrite").save()
    return time.perf_counter() - began, df


def run_stats(make: Callable[[], DataFrame], counts: dict[int, int] | None = None, build_seconds: float = 0.0) -> RunStats:
    seconds, df = timed(make)
    return RunStats(seconds, build_seconds, df.count(), counts or {})


def _counted(frames: list[tuple[int, DataFrame]], **more) -> DataFrame:
    rows = [f.agg(F.count("*").alias("cnt")).select(*[F.lit(v).alias(k) for k, v in more.items()], F.lit(i).alias("step"), "cnt") for i, f in frames]
    return reduce(DataFrame.unionByName, rows)


def vertex_intermediates(graph: PropertyGraph, query, order: list[str] | None = None, allow_cross: bool = False, **more) -> DataFrame:
    """Sizes of Q_2 ... Q_(m-1), the partial matches; the result itself is left out."""
    pattern = as_pattern(query)
    plan = build_plan(pattern, order or choose_order(pattern))
    strategy, small = pick_strategy(graph, "auto")
    ps = prefixes(plan, Relations(pattern, {"c": graph}, False, small), strategy, allow_cross)
    first = len(plan.order) - len(ps) + 1
    return _counted([(first + i, p) for i, p in enumerate(ps[:-1]) if first + i >= 2], **more)


def edge_intermediates(graph: PropertyGraph, query, edge_order: list[str] | None = None, **more) -> DataFrame:
    """Sizes of the edge-at-a-time results before the last edge."""
    pattern = as_pattern(query)
    ps = edge_prefixes(pattern, Relations(pattern, {"c": graph}), edge_order)
    return _counted([(i + 1, p) for i, p in enumerate(ps[:-1])], **more)


def proposal_counts(graph: PropertyGraph, query, order: list[str] | None = None, **more) -> DataFrame:
    """Neighbours proposed at each step, before verification."""
    pattern = as_pattern(query)
    plan = build_plan(pattern, order or choose_order(pattern))
    rels = Relations(pattern, {"c": graph})
    ps = prefixes(plan, rels, "propose_verify")
    rows = [proposals(p, s, rels).select(*[F.lit(v).alias(k) for k, v in more.items()], F.lit(i + 3).alias("step"), F.col("proposals").alias("cnt")) for i, (p, s) in enumerate(zip(ps, plan.steps[2:], strict=False))]
    return reduce(DataFrame.unionByName, rows)


def delta_intermediates(versions: GraphVersions, query, by: str = "vertex", **more) -> DataFrame:
    """(…, cnt): partial matches of all delta queries of a batch, added up; delta tuples included, results left out."""
    pattern = as_pattern(query)
    lists = [ps for _, ps in raw_delta(versions, pattern)] if by == "vertex" else delta_edge_prefixes(versions, pattern)
    each = reduce(DataFrame.unionByName, [p.agg(F.count("*").alias("cnt")) for ps in lists for p in ps[:-1]])
    return each.agg(F.sum("cnt").alias("cnt")).select(*[F.lit(v).alias(k) for k, v in more.items()], "cnt")


def order_report(graph: PropertyGraph, query, connected_only: bool = True, **more) -> DataFrame:
    """(…, ordering, connected, cnt): the sum of intermediates of each order of the variables."""
    pattern = as_pattern(query)
    rows = []
    for order in enumerate_orders(pattern, connected_only):
        counts = vertex_intermediates(graph, pattern, order, allow_cross=not connected_only)
        rows.append(counts.agg(F.sum("cnt").alias("cnt")).select(*[F.lit(v).alias(k) for k, v in more.items()], F.lit(",".join(order)).alias("ordering"), F.lit(is_connected(pattern, order)).alias("connected"), "cnt"))
    return reduce(DataFrame.unionByName, rows)


def degree_costs(graph: PropertyGraph, pattern: PatternGraph) -> dict[str, float]:
    """For each variable, the average length of the lists that bind it, from the relations' own degrees: small is selective."""
    rels, cost = Relations(pattern, {"c": graph}), {}
    for e in pattern.edges:
        row = rels.edges(e.name, "c").agg(F.count("*").alias("n"), F.approx_count_distinct("src").alias("s"), F.approx_count_distinct("dst").alias("d")).first()
        for v, k in ((e.dst, row.s), (e.src, row.d)):
            cost[v] = min(cost.get(v, float("inf")), row.n / max(1, k))
    return cost


def compare(method: RunStats, baseline: RunStats) -> dict[str, float]:
    """How many times more time and partial matches the baseline takes."""
    return {"speed_up": baseline.seconds / max(method.seconds, 1e-9), "reduction": baseline.intermediate / max(method.intermediate, 1)}


def summarize(spark, batches: list[RunStats]) -> DataFrame:
    """Averages over batches."""
    rows = [(b.seconds, b.detected, b.throughput, b.intermediate) for b in batches]
    return spark.createDataFrame(rows, "seconds double, detected long, throughput double, intermediate long").agg(*[F.avg(c).alias(c) for c in ("seconds", "detected", "throughput", "intermediate")])


def scale_report(spark, query, folders: list[str], source: Callable) -> DataFrame:
    """(folder, seconds, matches) of a fixed query over growing inputs."""
    rows = []
    for f in folders:
        seconds, df = timed(lambda f=f: match(source(spark, f), query))
        rows.append((f, seconds, df.count()))
    return spark.createDataFrame(rows, "folder string, seconds double, matches long")


def assert_same(a: DataFrame, b: DataFrame) -> None:
    """Equal as multisets."""
    b = b.select(*a.columns)
    if not a.exceptAll(b).isEmpty() or not b.exceptAll(a).isEmpty():
        raise AssertionError("the results differ")
