"""Graphs on disk: adjacency bucketed by either end, and a log of committed batches with a snapshot pointer."""

from __future__ import annotations

import json
import uuid

from pyspark.sql import DataFrame, SparkSession

from ..model import PropertyGraph


def cut(df: DataFrame) -> DataFrame:
    """Compute df once into the folder that all executors share, and go on from there."""
    sc = df.sparkSession.sparkContext
    if sc._jsc.sc().getCheckpointDir().isEmpty():
        sc.setCheckpointDir(df.sparkSession.conf.get("spark.checkpoint.dir", None) or sc.getConf().get("spark.checkpoint.dir") or "/tmp/checkpoints")
    return df.checkpoint()


def save_store(graph: PropertyGraph, name: str, buckets: int = 8) -> None:
    """Tables name_out (by src), name_in (by dst) and name_vertices: joins on either end then need no shuffle. buckets: a power of two."""
    for side, key, other in (("out", "src", "dst"), ("in", "dst", "src")):
        graph.edges.write.mode("overwrite").bucketBy(buckets, key).sortBy(key, other).saveAsTable(f"{name}_{side}")
    graph.vertices.write.mode("overwrite").bucketBy(buckets, "vid").sortBy("vid").saveAsTable(f"{name}_vertices")


def open_store(spark: SparkSession, name: str, side: str = "out") -> PropertyGraph:
    return PropertyGraph(spark.table(f"{name}_vertices"), spark.table(f"{name}_{side}"))


class CommitLog:
    """Edges as a snapshot plus signed batches. A batch is visible once the pointer names it; every `compact_every` batches a new snapshot is
    written. All files are under one folder that the executors share."""

    def __init__(self, spark: SparkSession, path: str, compact_every: int = 8):
        self.spark, self.path, self.compact_every = spark, path.rstrip("/"), compact_every
        self.jvm = spark.sparkContext._jvm
        self.fs = self.jvm.org.apache.hadoop.fs.Path(self.path).getFileSystem(spark.sparkContext._jsc.hadoopConfiguration())

    def _path(self, name: str):
        return self.jvm.org.apache.hadoop.fs.Path(f"{self.path}/{name}")

    def pointer(self) -> dict:
        """What the pointer of the largest number says. One that is being written has another name, so a crash at any time leaves the one before."""
        found = self._numbers()
        if not found:
            return {"snapshot": None, "batches": [], "last": -1}
        stream = self.fs.open(self._path(f"pointer-{max(found)}.json"))
        try:
            return json.loads(self.jvm.org.apache.commons.io.IOUtils.toString(stream, "UTF-8"))
        finally:
            stream.close()

    def _numbers(self) -> list[int]:
        if not self.fs.exists(self._path(".")):
            return []
        names = [str(x.getPath().getName()) for x in self.fs.listStatus(self._path("."))]
        return [int(n[8:-5]) for n in names if n.startswith("pointer-") and n.endswith(".json") and n[8:-5].isdigit()]

    def _point(self, to: dict) -> None:
        temporary = self._path(f"writing-{uuid.uuid4().hex}")
        out = self.fs.create(temporary, True)
        out.write(bytearray(json.dumps(to).encode()))
        out.close()
        found = self._numbers()
        if not self.fs.rename(temporary, self._path(f"pointer-{max(found, default=0) + 1}.json")):
            raise RuntimeError("another writer moved the pointer")
        for old in sorted(found)[:-1]:
            self.fs.delete(self._path(f"pointer-{old}.json"), False)

    def start(self, edges: DataFrame) -> None:
        edges.write.mode("overwrite").parquet(f"{self.path}/snapshot-start")
        self._point({"snapshot": "snapshot-start", "batches": [], "last": -1})

    def edges(self) -> DataFrame:
        p = self.pointer()
        out = self.spark.read.parquet(f"{self.path}/{p['snapshot']}")
        for b in p["batches"]:
            delta = self.spark.read.parquet(f"{self.path}/{b}")
            key = ["src", "dst", "eid"] if "eid" in out.columns else ["src", "dst"]
            out = out.join(delta.where("sgn < 0").select(*key), key, "left_anti").select(*out.columns).unionByName(delta.where("sgn > 0").select(*out.columns))
        return out

    def commit(self, batch_id: int, delta: DataFrame) -> bool:
        """Append a batch; False if it is there already, so that a replay changes nothing."""
        p = self.pointer()
        if batch_id <= p["last"]:
            return False
        name = f"batch-{batch_id}"
        delta.write.mode("overwrite").parquet(f"{self.path}/{name}")
        p = {"snapshot": p["snapshot"], "batches": [*p["batches"], name], "last": batch_id}
        self._point(p)
        if len(p["batches"]) >= self.compact_every:
            snapshot = f"snapshot-{batch_id}"
            self.edges().write.mode("overwrite").parquet(f"{self.path}/{snapshot}")
            self._point({"snapshot": snapshot, "batches": [], "last": batch_id})
        return True
