import random

import pytest
from pyspark.sql import functions as F

from subgraph_engine.functions import nearest
from subgraph_engine.sources.graphs import similarity_graph


def plain_nearest(v, k=5):
    """The same by SQL functions, all pairs of a label."""
    norm = F.sqrt(F.aggregate("embedding", F.lit(0.0), lambda s, x: s + x.cast("double") * x.cast("double")))
    unit = v.select("vec_id", "label", F.transform("embedding", lambda x: x.cast("double") / norm).alias("u"))
    other = unit.select(F.col("vec_id").alias("dst"), "label", F.col("u").alias("w"))
    sim = F.round(F.aggregate(F.zip_with("u", "w", lambda x, y: x * y), F.lit(0.0), lambda s, x: s + x), 9)
    pairs = unit.join(other, "label").where("vec_id <> dst").select(F.col("vec_id").alias("src"), "dst", sim.alias("sim"))
    best = pairs.groupBy("src").agg(F.slice(F.array_sort(F.collect_list(F.struct((-F.col("sim")).alias("far"), "dst"))), 1, k).alias("best"))
    return sorted((r.src, r.dst, r.rank, -r.far) for r in best.select("src", F.posexplode("best").alias("rank", "b")).select("src", "b.dst", "rank", "b.far").collect())


def found(spark, folder):
    return sorted((r.src, r.dst, r.rank, r.sim) for r in similarity_graph(spark, folder).edges.collect())


@pytest.mark.parametrize("block", [8192, 30])
def test_nearest_equal_all_pairs(spark, data, monkeypatch, block):
    monkeypatch.setattr(nearest, "BLOCK", block)
    assert found(spark, f"{data}/sf0.01") == plain_nearest(spark.read.parquet(f"{data}/sf0.01/embeddings.parquet"))


def test_ties_copies_and_small_labels(spark, tmp_path, monkeypatch):
    monkeypatch.setattr(nearest, "BLOCK", 16)
    rng = random.Random(5)
    rows = [(i, [float(rng.randrange(-2, 3)) or 1.0 for _ in range(4)], i % 2) for i in range(60)] + [(100 + i, [1.0, 1.0, 1.0, 1.0], 0) for i in range(40)] + [(200, [1.0, 0.0, 0.0, 0.0], 7), (201, [1.0, 0.0, 0.0, 0.0], 8), (202, [1.0, 2.0, 0.0, 0.0], 8)]
    schema = "vec_id long, embedding array<float>, label int"
    spark.createDataFrame(rows, schema).write.parquet(f"{tmp_path}/embeddings.parquet")
    assert found(spark, tmp_path) == plain_nearest(spark.createDataFrame(rows, schema))
    assert "zip_with" not in similarity_graph(spark, tmp_path).edges._jdf.queryExecution().optimizedPlan().toString()
    spark.createDataFrame([(1, [0.0, 0.0], 1), (2, [1.0, 0.0], 1), (3, None, 1)], schema).write.parquet(f"{tmp_path}/odd/embeddings.parquet")
    assert found(spark, f"{tmp_path}/odd") == []
