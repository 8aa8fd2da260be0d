"""A corpus pipeline of five text operators, each reading what the one before it wrote."""

from __future__ import annotations

from collections.abc import Callable

from subgraph_engine import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession

from subgraph_engine.llm.bpe_codec import BpeRoundTrip
from subgraph_engine.llm.common import stored, table
from subgraph_engine.llm.decontamination import Decontamination
from subgraph_engine.llm.line_dedup import LineDedup
from subgraph_engine.llm.quality_rules import QualityRules
from subgraph_engine.llm.simhash import SimHashDedup


def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the quality rules reject go."""
    return QualityRules().keep(docs)


def lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each group of like lines, one stays in the texts; n_chars is counted anew where it is there."""
    return LineDedup().replace(docs)


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group stays."""
    return SimHashDedup().keep_one(docs)


def benchmarks(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that contain a benchmark item go."""
    return Decontamination().clean(docs, table(spark, sf_dir, "benchmark"))


def tokens(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Ids, and the digest of what they decode to, of every text that is left."""
    return BpeRoundTrip(_tokenizer_assets.path("word_bpe_49k.json")).apply(docs)


STAGES: list[tuple[str, Callable[[SparkSession, DataFrame, str], DataFrame]]] = [
    ("quality rules", quality),
    ("line dedup", lines),
    ("SimHash near-dedup", near_duplicates),
    ("benchmark decontamination", benchmarks),
    ("BPE encoding and decoding", tokens),
]
#: SQL expresses neither SimHash groups nor BPE; the tests compare with brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = stored(stage(spark, docs, sf_dir), "stage-" + name.replace(" ", "-"))
    return STAGES[-1][1](spark, docs, sf_dir)
