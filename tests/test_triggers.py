import pytest

from subgraph_engine.sources.store import CommitLog
from subgraph_engine.streaming.engine import ContinuousEngine, TriggerRegistry
from subgraph_engine.streaming.source import UpdateStreamSource

TRIANGLE = "CONTINUOUS MATCH a-[]->b-[]->c, c-[]->a ON {} ACTION {}"


def updates(spark, *ops):
    return spark.createDataFrame([(i, op, a, b) for i, (op, a, b) in enumerate(ops)], "op_seq long, op string, src long, dst long")


@pytest.fixture
def engine(spark, tmp_path):
    log = CommitLog(spark, str(tmp_path / "log"), compact_every=2)
    log.start(spark.createDataFrame([(1, 2)], "src long, dst long"))
    return ContinuousEngine(spark, log, TriggerRegistry(allowed=(str(tmp_path),)), str(tmp_path / "out"))


def test_an_action_breaks_the_cycle_it_sees(spark, engine, tmp_path):
    seen = []

    def act(row, context):
        seen.append((row.a, row.b, row.c, row.change))
        if row.change == "EMERGED":
            context.enqueue("-", 3, 1)

    engine.registry.register_action("act", act)
    engine.registry.register("t", TRIANGLE.format("ALL", "UDF act"))
    found = f"{tmp_path}/found"
    engine.registry.register("f", TRIANGLE.format("EMERGENCE", f"FILE '{found}'"))
    assert engine.process(updates(spark, ("+", 2, 3)), 0) and not seen
    assert engine.process(updates(spark, ("+", 3, 1)), 1)
    assert sorted(seen) == [(1, 2, 3, "EMERGED"), (2, 3, 1, "EMERGED"), (3, 1, 2, "EMERGED")]
    assert not engine.process(updates(spark, ("+", 3, 1)), 1)  # a replay changes nothing
    assert spark.read.parquet(found).count() == 3
    assert engine.drain(2) == 1
    assert sorted(seen)[0] == (1, 2, 3, "DELETED") and {(r.src, r.dst) for r in engine.log.edges().collect()} == {(1, 2), (2, 3)}


def test_a_failed_action_leaves_the_graph_as_it_was(spark, engine):
    calls = []

    def fails(row, context):
        calls.append(row)
        if len(calls) == 1:
            raise RuntimeError("once")

    engine.registry.register_action("fails", fails)
    engine.registry.register("t", "CONTINUOUS MATCH a-[]->b ON EMERGENCE ACTION UDF fails")
    batch = updates(spark, ("+", 7, 8))
    with pytest.raises(RuntimeError):
        engine.process(batch, 0)
    assert engine.log.edges().count() == 1 and engine.process(batch, 0)
    assert engine.log.edges().count() == 2 and len(calls) == 2


def test_modules_outside_allowed_folders_are_refused(engine, tmp_path):
    (tmp_path / "acts.py").write_text("def hello(row, context):\n    pass\n")
    engine.registry.register("ok", f"CONTINUOUS MATCH a-[]->b ON ALL ACTION UDF hello IN '{tmp_path}/acts.py'")
    with pytest.raises(PermissionError):
        engine.registry.register("no", "CONTINUOUS MATCH a-[]->b ON ALL ACTION UDF other IN '/usr/acts.py'")
    engine.registry.drop("ok")
    assert engine.registry.list() == []


def test_generated_stream(spark, tmp_path):
    spark.dataSource.register(UpdateStreamSource)
    q = spark.readStream.format("edge_updates").option("maxRows", 40).load().writeStream.format("memory").queryName("generated").trigger(processingTime="0 seconds").option("checkpointLocation", str(tmp_path / "cp")).start()
    try:
        for _ in range(60):
            if spark.sql("SELECT count(*) AS n FROM generated").first().n >= 40:
                break
            q.processAllAvailable()
    finally:
        q.stop()
    assert spark.sql("SELECT count(*) AS n FROM generated WHERE op = '-'").first().n == 10
