"""Triggers over a stream of update batches: detect, act, then commit."""

from __future__ import annotations

import importlib.util
import json
from collections.abc import Callable, Iterable
from dataclasses import dataclass, field
from pathlib import Path

from pyspark.sql import DataFrame, Row, SparkSession
from pyspark.sql import functions as F

from ..lang import TriggerSpec, parse_trigger
from ..model import GraphVersions, PropertyGraph, normalize_batch
from ..operators.delta import delta_match
from ..sources.store import CommitLog


@dataclass
class ActionContext:
    """What a user function may do beside looking at rows: ask for further updates, which the next batch applies."""

    batch_id: int
    trigger_id: str
    updates: list[tuple[str, int, int]] = field(default_factory=list)

    def enqueue(self, op: str, src: int, dst: int) -> None:
        self.updates.append((op, src, dst))


@dataclass
class TriggerRegistry:
    """Named triggers and user functions. Functions come from `register_action` or from a module file in an allowed folder."""

    allowed: tuple[str, ...] = ()
    triggers: dict[str, TriggerSpec] = field(default_factory=dict)
    functions: dict[str, Callable] = field(default_factory=dict)

    def register_action(self, name: str, fn: Callable) -> None:
        self.functions[name] = fn

    def register(self, trigger_id: str, text: str) -> TriggerSpec:
        spec = parse_trigger(text)
        if spec.action == "UDF" and spec.target not in self.functions:
            if not spec.module:
                raise ValueError(f"no function {spec.target!r}")
            self.functions[spec.target] = self._load(spec.module, spec.target)
        self.triggers[trigger_id] = spec
        return spec

    def _load(self, module: str, name: str) -> Callable:
        file = Path(module).resolve()
        if not any(file.is_relative_to(Path(a).resolve()) for a in self.allowed):
            raise PermissionError(f"{module} is in no allowed folder")
        spec = importlib.util.spec_from_file_location(file.stem, file)
        loaded = importlib.util.module_from_spec(spec)
        spec.loader.exec_module(loaded)
        return getattr(loaded, name)

    def drop(self, trigger_id: str) -> None:
        del self.triggers[trigger_id]

    def list(self) -> list[tuple[str, str]]:
        return [(i, s.text) for i, s in self.triggers.items()]

    def save(self, path: str) -> None:
        Path(path).write_text(json.dumps(self.list()))

    def load(self, path: str) -> None:
        for i, text in json.loads(Path(path).read_text()):
            self.register(i, text)


def detected(versions: GraphVersions, spec: TriggerSpec) -> DataFrame:
    """(variables, change): net instances that the trigger asks for."""
    net = delta_match(versions, spec.query, spec.on)
    return net.withColumn("change", F.when(F.col("sgn") > 0, "EMERGED").otherwise("DELETED")).drop("sgn")


class ContinuousEngine:
    """Applies update batches: normalise, detect for each trigger, act, commit.

    Files and tables are written in the partition (trigger_id, batch_id), overwritten by a replay, so each batch is there once. User functions
    see each row at least once, with batch and trigger as a key. A batch that was committed is skipped; one that failed before the commit runs
    again on the unchanged graph. `distributed` functions run in executors' Python workers; others on the driver, row by row, with a context.
    """

    def __init__(self, spark: SparkSession, log: CommitLog, registry: TriggerRegistry, output: str, distributed: bool = False, most_cascades: int = 8):
        self.spark, self.log, self.registry, self.output = spark, log, registry, output.rstrip("/")
        self.distributed, self.most_cascades = distributed, most_cascades
        self.pending: list[tuple[str, int, int]] = []
        self.last_detected: dict[str, int] = {}

    def process(self, updates: DataFrame, batch_id: int) -> bool:
        if batch_id <= self.log.pointer()["last"]:
            return False
        if self.pending:
            queued, self.pending = self.pending, []
            more = self.spark.createDataFrame([(i - len(queued), op, s, d) for i, (op, s, d) in enumerate(queued)], "op_seq long, op string, src long, dst long")
            updates = more.unionByName(updates, allowMissingColumns=True)
        graph = PropertyGraph.from_frames(None, self.log.edges())
        delta = normalize_batch(graph.edges, updates).persist()
        try:
            versions = GraphVersions(graph, delta, key=("src", "dst", "eid") if "eid" in updates.columns and "eid" in graph.edges.columns else ("src", "dst"))
            for trigger_id, spec in self.registry.triggers.items():
                self._act(trigger_id, spec, detected(versions, spec), batch_id)
            self.log.commit(batch_id, delta)
        finally:
            delta.unpersist()
        return True

    def _act(self, trigger_id: str, spec: TriggerSpec, rows: DataFrame, batch_id: int) -> None:
        marked = rows.withColumn("trigger_id", F.lit(trigger_id)).withColumn("batch_id", F.lit(batch_id))
        if spec.action in ("FILE", "TABLE"):
            target = spec.target if spec.action == "FILE" else f"{self.output}/{spec.target}"
            marked.write.mode("overwrite").option("partitionOverwriteMode", "dynamic").partitionBy("trigger_id", "batch_id").parquet(target)
            return
        fn = self.registry.functions[spec.target]
        if self.distributed:

            def each(part: Iterable[Row]) -> None:
                for row in part:
                    fn(row)

            marked.foreachPartition(each)
            return
        context = ActionContext(batch_id, trigger_id)
        n = 0
        for row in marked.toLocalIterator():
            fn(row, context)
            n += 1
        self.last_detected[trigger_id] = n
        self.pending += context.updates

    def drain(self, batch_id: int) -> int:
        """Apply what actions asked for until nothing is left; the number of batches. A cascade that is too deep is an error."""
        empty = self.spark.createDataFrame([], "op_seq long, op string, src long, dst long")
        for k in range(self.most_cascades):
            if not self.pending:
                return k
            self.process(empty, batch_id + k)
        if self.pending:
            raise RuntimeError("actions keep asking for updates")
        return self.most_cascades

    def start(self, stream: DataFrame, checkpoint: str, available_now: bool = False, every: str = "10 seconds"):
        """Run over a stream of updates; offsets are kept in the checkpoint folder."""
        writer = stream.writeStream.foreachBatch(lambda df, i: self.process(df, i)).option("checkpointLocation", checkpoint)
        return (writer.trigger(availableNow=True) if available_now else writer.trigger(processingTime=every)).start()


UPDATES = "op_seq long, op string, src long, dst long, eid long, grp int"


def read_updates(spark: SparkSession, path: str, schema: str = UPDATES) -> DataFrame:
    """A stream over a folder of update files, one file a batch."""
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).parquet(path)


def with_lateness(updates: DataFrame, delay: str, column: str = "ts") -> DataFrame:
    """Watermarked updates. A time without a zone is read as UTC, since watermarks need an instant."""
    return updates.withColumn(column, F.col(column).cast("timestamp")).withWatermark(column, delay)


def dedupe_updates(updates: DataFrame, keys: list[str]) -> DataFrame:
    return updates.dropDuplicatesWithinWatermark(keys)


def expiring(edges: DataFrame, seconds: int, now: str) -> DataFrame:
    """Deletions of the edges that are older than `seconds` at `now`: a graph over a sliding window."""
    old = F.col("ts") < F.lit(now).cast("timestamp_ntz") - F.make_dt_interval(secs=F.lit(seconds))
    return edges.where(old).select(F.col("eid").alias("op_seq"), F.lit("-").alias("op"), "src", "dst", "eid")
