import corpus_pipeline
from subgraph_engine.llm.common import table
from subgraph_engine.llm.decontamination import Decontamination
from subgraph_engine.llm.quality_rules import QualityRules

from .helpers import docs as table_of
from .test_near_duplicates import lines_hold, near_lines, normal, plain_components, plain_fingerprint, plain_lines


def test_stages_equal_brute_force(spark, data, tmp_path):
    folder = f"{data}/sf0.001"
    docs = table(spark, folder, "documents")
    stages = dict(corpus_pipeline.STAGES)
    assert list(stages) == ["quality rules", "line dedup", "SimHash near-dedup", "benchmark decontamination", "BPE encoding and decoding"]

    def run(name, docs):
        out = stages[name](spark, docs, folder)
        path = str(tmp_path / name.replace(" ", ""))
        out.write.parquet(path)
        return spark.read.parquet(path)

    texts = lambda df: {r.doc_id: r.text for r in df.select("doc_id", "text").collect()}
    kept = run("quality rules", docs)
    assert kept.columns == docs.columns
    assert texts(kept).keys() == {r.doc_id for r in QualityRules().score(docs).where("kept").collect()}
    lined = run("line dedup", kept)
    assert lined.columns == docs.columns and lines_hold(texts(lined), dict(sorted(texts(kept).items())))
    single = run("SimHash near-dedup", lined)
    groups = plain_components({d: plain_fingerprint(t) for d, t in texts(lined).items()})
    assert single.columns == docs.columns and texts(single).keys() == set(groups.values())
    clean = run("benchmark decontamination", single)
    leaks = {r.doc_id for r in Decontamination().pairs(single, table(spark, folder, "benchmark")).collect()}
    assert clean.columns == docs.columns and texts(clean).keys() == texts(single).keys() - leaks
    last = run("BPE encoding and decoding", clean)
    assert last.count() == clean.count() and {"n_tokens", "ids_sha256", "decoded_sha256"} <= set(last.columns)


def test_line_stage_misses_no_link(spark, data):
    """Every second word misspelt: near by the rule, but with no blocks of a fingerprint in common."""
    base = " ".join(f"{w}{i}" for i, w in enumerate("harbour window forest engine candle mirror silver garden copper bridge".split()))
    near = " ".join(w[:-1] + "q" if i % 2 else w for i, w in enumerate(base.split()))
    assert near_lines(normal(base), normal(near))
    texts = [base, near, "something else\n" + base.replace("window1", "widow1").replace("engine3", "engin3")]
    got = {r.doc_id: r.text for r in dict(corpus_pipeline.STAGES)["line dedup"](spark, table_of(spark, texts), f"{data}/sf0.001").collect()}
    assert got == plain_lines(dict(enumerate(texts))) and got[1] == ""
