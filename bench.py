"""Headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line."""

from __future__ import annotations

import json
import os
import sys
import time
from pathlib import Path

sys.path.insert(0, str(Path(__file__).resolve().parent))
os.environ["PYTHONPATH"] = os.pathsep.join([str(Path(__file__).resolve().parent), os.environ.get("PYTHONPATH", "")])

from pyspark.sql import SparkSession  # noqa: E402

HEADLINES = (
    "w1_triangle_vj", "w1_triangle_vj_propose", "w1_triangle_ej", "w2_diamond_vj", "w2_diamond_ej", "w3_path_vj", "w3_path_ej", "w8_clique4", "w9_cycle3", "w10_down_one_hop",
    "w6_delta_triangle_b1", "w6_delta_triangle_ej", "w6_delta_triangle_recompute", "w6_delta_diamond_b1", "w6_delta_diamond_ej",
)


def main() -> None:
    folder, cpus = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1"), os.environ.get("BENCH_CPUS", "8")
    spark = SparkSession.builder.master(f"local[{cpus}]").config("spark.sql.shuffle.partitions", cpus).config("spark.driver.memory", "8g").config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    from subgraph_engine.catalog import QUERIES

    from subgraph_engine import workloads as W
    from subgraph_engine.operators import delta as D
    from subgraph_engine.operators.edge_at_a_time import edge_at_a_time
    from subgraph_engine.operators.extend import match
    from subgraph_engine.pattern import clique, diamond, path, triangle
    from subgraph_engine.sources import graphs as G

    seconds = {}

    def timed(name, make, share: float = 1.0) -> None:
        make().write.format("noop").mode("overwrite").save()  # compiles the plan's code
        began = time.perf_counter()
        make().write.format("noop").mode("overwrite").save()
        seconds[name] = round((time.perf_counter() - began) / share, 3)

    # One-time queries over graphs in memory, their indices built before, as the published runs exclude index time.
    graph = G.transfer_graph(spark, folder).indexed("grp = 1")
    counts = lambda df: W.counted(df, df.columns[0])
    for name, pattern in (("triangle", triangle()), ("diamond", diamond()), ("path", path(2)), ("clique4", clique(4))):
        timed(f"indexed_{name}_vj", lambda p=pattern: counts(match(graph, p)))
        timed(f"indexed_{name}_ej", lambda p=pattern: counts(edge_at_a_time(graph, p)))
    graph.release()
    # One batch over versions in memory, by each method.
    versions = W.continuous(spark, folder, 1)
    versions.tagged.count()
    for name, pattern in (("triangle", triangle()), ("diamond", diamond())):
        timed(f"batch_{name}_vj", lambda p=pattern: counts(D.delta_match(versions, p)))
        timed(f"batch_{name}_ej", lambda p=pattern: counts(D.delta_edge_at_a_time(versions, p)))
        timed(f"batch_{name}_recompute", lambda p=pattern: counts(D.recompute_diff(versions, p)))
    versions.release()
    # The continuous workload to its end in one plan: seconds for each batch.
    lives = W.lifetimes(spark, folder).persist()
    batches = lives.where("born > 0").agg({"born": "max"}).first()[0]
    for name, pattern in (("triangle", triangle()), ("diamond", diamond())):
        timed(f"all_batches_{name}_each", lambda p=pattern: W.experiment(lives, p), batches)
    lives.unpersist()
    for name in HEADLINES:  # from files to result
        began = time.perf_counter()
        QUERIES[name](spark, folder).write.format("noop").mode("overwrite").save()
        seconds[name] = round(time.perf_counter() - began, 3)
        spark.catalog.clearCache()
    print(json.dumps({"metric": "headline queries", "value": round(sum(seconds.values()), 3), "unit": "sec", "queries": seconds, "sf": folder.rpartition("sf")[2]}))
    spark.stop()


if __name__ == "__main__":
    main()
