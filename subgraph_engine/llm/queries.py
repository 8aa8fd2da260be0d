"""The queries that apply each operator, with production parameters, to its whole table, and their SQL where SQL can tell."""

from __future__ import annotations

from collections.abc import Callable

from subgraph_engine import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .bpe_codec import BpeRoundTrip
from .common import table
from .decontamination import Decontamination
from .html_extraction import HtmlExtraction
from .line_dedup import LineDedup
from .lm_scoring import LmScorer
from .quality_rules import QualityRules
from .simhash import SimHashDedup
from .substring_dedup import SubstringDedup
from .token_counts import TokenCounts
from .url_filter import UrlFilter

#: The rules that the URL filter applies.
URL_RULES = (("com/", "allow"), ("example.com/en/", "block"), ("www.example.com/en/", "allow"), ("net/es/", "block"), ("net/fr/", "block"))


def op1_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return LineDedup().apply(table(spark, sf_dir, "documents").select("doc_id", "text")).select("doc_id", "n_lines", "n_removed", "text")


def op2_substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    kept = SubstringDedup(width=20).apply(table(spark, sf_dir, "documents").select("doc_id", "text"))
    return kept.select("doc_id", "n_words", "n_removed", F.sha2("text", 256).alias("kept_sha256"))


def op3_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    return QualityRules().score(table(spark, sf_dir, "documents").select("doc_id", "text")).drop("text")


def op4_bpe_round_trip(spark: SparkSession, sf_dir: str) -> DataFrame:
    return BpeRoundTrip(_tokenizer_assets.path("word_bpe_49k.json")).apply(table(spark, sf_dir, "documents").select("doc_id", "text")).drop("text")


def op5_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    return Decontamination().pairs(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))


def op6_lm_scoring(spark: SparkSession, sf_dir: str) -> DataFrame:
    return LmScorer().apply(table(spark, sf_dir, "documents"))


def op7_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return TokenCounts(_tokenizer_assets.path("byte_bpe_50k.json")).apply(table(spark, sf_dir, "documents").select("doc_id", "text")).drop("text")


def op8_simhash_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return SimHashDedup().apply(table(spark, sf_dir, "documents"))


def op9_url_filter(spark: SparkSession, sf_dir: str) -> DataFrame:
    return UrlFilter(URL_RULES).apply(table(spark, sf_dir, "pages").select("page_id", "url")).drop("url")


def op10_html_extraction(spark: SparkSession, sf_dir: str) -> DataFrame:
    return HtmlExtraction().apply(table(spark, sf_dir, "pages"))


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "op1_line_dedup": op1_line_dedup,
    "op2_substring_dedup": op2_substring_dedup,
    "op3_quality_rules": op3_quality_rules,
    "op4_bpe_round_trip": op4_bpe_round_trip,
    "op5_decontamination": op5_decontamination,
    "op6_lm_scoring": op6_lm_scoring,
    "op7_token_counts": op7_token_counts,
    "op8_simhash_dedup": op8_simhash_dedup,
    "op9_url_filter": op9_url_filter,
    "op10_html_extraction": op10_html_extraction,
}

_FITS = "(host = '{0}' OR ends_with(host, '.{0}')) AND starts_with(path, '{1}')"
_WORDS = r"list_filter(string_split_regex(coalesce(text, ''), '[\x20\x09-\x0D]+'), lambda x: x <> '')"
_SHINGLES = "CASE WHEN len(w) >= 5 THEN list_transform(range(1, len(w) - 3), lambda i: array_to_string(w[i : i + 4], ' ')) WHEN len(w) > 0 THEN [array_to_string(w, ' ')] ELSE [] END"
ORACLES: dict[str, str] = {
    "op5_decontamination": f"""
WITH d AS (SELECT doc_id, list_filter(string_split_regex(lower(coalesce(text, '')), '[^\\p{{L}}\\p{{N}}]+'), lambda x: x <> '') AS w FROM documents),
b AS (SELECT item_id, list_filter(string_split_regex(lower(coalesce(text, '')), '[^\\p{{L}}\\p{{N}}]+'), lambda x: x <> '') AS w FROM benchmark),
ds AS (SELECT DISTINCT doc_id, unnest({_SHINGLES}) AS s FROM d),
bs AS (SELECT DISTINCT item_id, unnest({_SHINGLES}) AS s FROM b),
size AS (SELECT item_id, count(*) AS n FROM bs GROUP BY item_id)
SELECT doc_id, item_id, any_value(n) AS n_shingles, count(*) AS n_shared, count(*) / any_value(n) AS containment
FROM ds JOIN bs USING (s) JOIN size USING (item_id) GROUP BY doc_id, item_id HAVING 100 * count(*) >= 80 * any_value(n)""",
    "op2_substring_dedup": f"""
WITH split AS (SELECT doc_id, {_WORDS} AS ws FROM documents),
windows AS (SELECT doc_id, i, array_to_string(ws[i : i + 19], ' ') AS w FROM (SELECT doc_id, ws, unnest(range(1, len(ws) - 18)) AS i FROM split)),
later AS (SELECT doc_id, i FROM windows QUALIFY row_number() OVER (PARTITION BY w ORDER BY doc_id NULLS FIRST, i) > 1),
gone AS (SELECT DISTINCT doc_id, unnest(range(i, i + 20)) AS p FROM later),
word AS (SELECT doc_id, unnest(ws) AS w, unnest(range(1, len(ws) + 1)) AS p FROM split),
kept AS (SELECT word.doc_id, string_agg(w, ' ' ORDER BY p) AS t, count(*) AS n FROM word ANTI JOIN gone ON word.doc_id = gone.doc_id AND word.p = gone.p GROUP BY word.doc_id)
SELECT doc_id, CAST(len(ws) AS BIGINT) AS n_words, CAST(len(ws) - coalesce(n, 0) AS BIGINT) AS n_removed, sha256(coalesce(t, '')) AS kept_sha256
FROM split LEFT JOIN kept USING (doc_id)""",
    "op9_url_filter": """
WITH cut AS (
  SELECT page_id,
         translate(coalesce(regexp_extract(url, '://([^/?#]*)', 1), ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS host,
         coalesce(regexp_extract(url, '://[^/?#]*([^?#]*)', 1), '') AS path
  FROM pages),
ruled AS (
  SELECT *, CASE """
    + " ".join(f"WHEN {_FITS.format(*r.replace('/', ' /', 1).split(' '))} THEN '{r}'" for r, _ in sorted(URL_RULES, key=lambda x: -len(x[0])))
    + """ END AS rule FROM cut)
SELECT page_id, host, path, rule,
       CASE WHEN rule IN ("""
    + ", ".join(f"'{r}'" for r, v in URL_RULES if v == "block")
    + """) THEN 'block' ELSE 'allow' END AS verdict
FROM ruled""",
}
