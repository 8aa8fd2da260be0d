import re

import duckdb
import pyarrow.parquet as pq
import pytest
from pyspark.sql import functions as F

from subgraph_engine.llm import queries as Q
from subgraph_engine.llm.quality_rules import COUNTS, QualityRules, Rules
from subgraph_engine.llm.url_filter import Bloom, Cascade, UrlFilter, split_url

from .helpers import by_id, docs, oracle, rows

WORD = re.compile(r"[^\x20\x09-\x0D]+")


def plain_counts(text):
    words = WORD.findall(text or "")
    grams = [tuple(words[i : i + 3]) for i in range(len(words) - 2)]
    often = {g for g in grams if grams.count(g) > 1} if len(grams) < 3000 else {g for g, n in __import__("collections").Counter(grams).items() if n > 1}
    inside = {i + k for i, g in enumerate(grams) if g in often for k in range(3)}
    seen, dup = set(), 0
    for line in (text or "").split("\n"):
        if WORD.search(line):
            dup += line in seen
            seen.add(line)
    return len(words), sum(map(len, words)), len(re.findall(r"[#*$%&|<>]", text or "")), dup, len(inside)


ODD = [None, "", " \n\t ", "a", "a b a b a b", "x\nx\nx", "é ü\u00a0ß\x0bq", "\n\nab c\n ab c\nab c", "#*$ %&|<>", "w " * 3000, "long" * 5000, "a\rb\x0cc a\rb\x0cc", "\x1cfs \x85nel"]


def test_counts_of_odd_texts(spark):
    got = by_id(QualityRules().score(docs(spark, ODD).repartition(3)))
    for i, text in enumerate(ODD):
        assert tuple(got[i][c] for c in COUNTS) == plain_counts(text), repr(text)[:40]


def test_query_equals_brute_force(spark, data):
    got = by_id(Q.op3_quality_rules(spark, f"{data}/sf0.01"))
    table = pq.read_table(f"{data}/sf0.01/documents.parquet", columns=["doc_id", "text"]).to_pylist()
    assert len(got) == len(table)
    for r in table:
        n, *_, repeat = want = plain_counts(r["text"])
        row = got[r["doc_id"]]
        assert tuple(row[c] for c in COUNTS) == want
        assert row["base_failed"] == (n < 50 or 100 * repeat > 50 * n)
        assert not (row["base_failed"] and row["kept"])


def test_good_documents_stay_and_bad_ones_mostly_go(spark, data):
    got = by_id(Q.op3_quality_rules(spark, f"{data}/sf0.1"))
    labels = duckdb.connect().execute(f"select doc_id, quality from '{data}/sf0.1/labels.parquet'").fetchall()
    good = [got[d] for d, q in labels if q == 1 and d in got and not got[d]["base_failed"]]
    bad = [got[d] for d, q in labels if q == 0 and d in got]
    assert all(r["kept"] for r in good)
    assert sum(not r["kept"] for r in bad) >= 0.95 * len(bad)


def repeats(size, times, alone):
    """A text with `times` n-grams of `size` words that come twice, and `alone` words that come once."""
    grams = [" ".join(f"g{k}x{i}" for i in range(size)) for k in range(times)]
    return " ".join(x for k, g in enumerate(grams) for x in (g, f"u{k}", g, f"v{k}")) + "".join(f" s{i}" for i in range(alone))


@pytest.mark.parametrize("size, times, alone", [(2, 30, 80), (3, 20, 120), (5, 20, 300), (8, 10, 280), (10, 10, 400)])
def test_each_ngram_limit_rejects_what_base_keeps(spark, size, times, alone):
    place = Rules().ngrams.index(size)
    only = Rules(dup_line_chars=1.0, dup_ngram_chars=tuple(x if i == place else 1.0 for i, x in enumerate(Rules().dup_ngram_chars)))
    got = by_id(QualityRules(only).score(docs(spark, [repeats(size, times, alone), repeats(size, 2, 4 * alone)])))
    assert [(r["base_failed"], r["kept"]) for _, r in sorted(got.items())] == [(False, False), (False, True)]


def test_the_line_limit_rejects_what_base_keeps(spark):
    text = "\n".join(f"line{k}\nother{k}\nline{k}" for k in range(60))
    only = Rules(dup_ngram_chars=(1.0,) * len(Rules().ngrams))
    got = by_id(QualityRules(only).score(docs(spark, [text, "\n".join(f"line{k}" for k in range(60))])))
    assert [(r["base_failed"], r["kept"]) for _, r in sorted(got.items())] == [(False, False), (False, True)]


def test_clashing_and_extra_columns(spark):
    d = docs(spark, ["a b c", None]).withColumn("kept", F.lit("mine")).withColumn("n_words", F.lit(7))
    assert QualityRules().score(d).columns[:2] == ["doc_id", "text"]
    assert QualityRules().keep(d).count() == 0 and QualityRules().keep(d).columns == d.columns
    assert QualityRules().score(docs(spark, [])).count() == 0


@pytest.mark.parametrize("url, want", [
    (None, ("", "")), ("", ("", "")), ("nothing", ("", "")), ("http://", ("", "")), ("HTTP://A.B/C?d", ("a.b", "/C")), ("x://h?q/r", ("h", "")), ("x://h#f", ("h", "")),
    ("x://h/p#f?g", ("h", "/p")), ("x://h/a://b/c", ("h", "/a://b/c")), ("x://É.com/", ("É.com", "/")),
])
def test_split_url(url, want):
    assert split_url(url) == want


def test_url_query_equals_sql(spark, data):
    assert rows(Q.op9_url_filter(spark, f"{data}/sf0.01")) == oracle(Q.ORACLES["op9_url_filter"], f"{data}/sf0.01", ["pages"])


def test_cascade_is_exact_over_its_universe():
    listed, others = {f"l{i}" for i in range(300)}, {f"o{i}" for i in range(20_000)}
    first = Bloom.of(listed, 0.1, 1)
    cascade = Cascade.finish(first, listed, {k for k in others if k in first})
    assert len(cascade.levels) > 2
    assert all(k in cascade for k in listed) and not any(k in cascade for k in others)


def test_longest_rule_wins_and_default(spark):
    urls = [None, "u", "http://a.b.com/x/y", "http://b.com/x/", "http://b.com/x", "http://xb.com/x/", "http://q.org/", "http://b.com"]
    f = UrlFilter([("b.com/x/", "block"), ("a.b.com/", "block"), ("a.b.com/x/y", "allow"), ("com/", "allow")], default="block")
    got = [(r.rule, r.verdict) for r in f.apply(spark.createDataFrame([(i, u) for i, u in enumerate(urls)], "page_id long, url string")).orderBy("page_id").collect()]
    assert got == [(None, "block"), (None, "block"), ("a.b.com/x/y", "allow"), ("b.com/x/", "block"), ("com/", "allow"), ("com/", "allow"), (None, "block"), (None, "block")]
    assert UrlFilter([("com/", "allow")]).apply(spark.createDataFrame([], "url string, rule int")).count() == 0
