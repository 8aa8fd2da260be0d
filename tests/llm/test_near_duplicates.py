import random
import re
from collections import Counter

import pyarrow.parquet as pq
import pytest
import xxhash
from pyspark.sql import functions as F

from subgraph_engine.llm import line_dedup
from subgraph_engine.llm import queries as Q
from subgraph_engine.llm.common import components
from subgraph_engine.llm.line_dedup import LineDedup
from subgraph_engine.llm.simhash import SimHashDedup, forest

from .helpers import by_id, docs


def plain_fingerprint(text, size=3):
    words = (text or "").encode().lower().split()
    if not words:
        return 0
    k = min(size, len(words))
    h = [xxhash.xxh64_intdigest(b" ".join(words[i : i + k]), 42) for i in range(len(words) - k + 1)]
    return sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h))


class Union:
    def __init__(self, items):
        self.up = {x: x for x in items}

    def find(self, x):
        while self.up[x] != x:
            self.up[x] = self.up[self.up[x]]
            x = self.up[x]
        return x

    def join(self, a, b):
        a, b = self.find(a), self.find(b)
        self.up[max(a, b)] = min(a, b)


def plain_components(fps):
    u = Union(fps)
    ids = sorted(fps)
    for i, a in enumerate(ids):
        for b in ids[i + 1 :]:
            if (fps[a] ^ fps[b]).bit_count() <= 2:
                u.join(a, b)
    return {d: u.find(d) for d in ids}


def test_query_equals_brute_force(spark, data):
    table = pq.read_table(f"{data}/sf0.001/documents.parquet", columns=["doc_id", "text"]).to_pylist()
    fps = {r["doc_id"]: plain_fingerprint(r["text"]) for r in table}
    want = plain_components(fps)
    got = by_id(Q.op8_simhash_dedup(spark, f"{data}/sf0.001"))
    assert {d: (r["fingerprint"], r["component_id"]) for d, r in got.items()} == {d: (f"{fps[d]:016x}", want[d]) for d in fps}


def test_odd_texts_and_chains(spark):
    long = " ".join(f"w{i}" for i in range(60))
    texts = [None, "", " ", "A", "a", "x  y\nz", "X Y Z", long, long.upper(), long + " end", "ß Ä ä", "dup " * 50]
    want = plain_components({i: plain_fingerprint(t) for i, t in enumerate(texts)})
    got = by_id(SimHashDedup().apply(docs(spark, texts)))
    assert {i: r["component_id"] for i, r in got.items()} == want
    assert {i: r["fingerprint"] for i, r in got.items()} == {i: f"{plain_fingerprint(t):016x}" for i, t in enumerate(texts)}
    kept = SimHashDedup().keep_one(docs(spark, texts + [long]).withColumn("fp", F.lit(1)))
    assert sorted(r.doc_id for r in kept.collect()) == sorted(set(want.values())) and kept.columns == ["doc_id", "text", "fp"]


def test_forest_connects_dense_groups():
    import numpy as np

    rng = np.random.default_rng(1)
    centre = int(rng.integers(1 << 62))
    group = np.unique(np.array([centre ^ (1 << int(a)) ^ (1 << int(b)) for a in range(64) for b in range(64)] + [7], np.uint64))
    u = Union(group.tolist())
    for a, b in forest(group, 2):
        u.join(a, b)
    assert len({u.find(x) for x in group.tolist()}) == 2


def test_components_of_a_long_chain(spark):
    edges = spark.range(300).select(F.col("id").alias("a"), (F.col("id") + 1).alias("b"))
    got = components(edges).collect()
    assert len(got) == 301 and {r.root for r in got} == {0}
    assert components(edges.limit(0)).count() == 0


def normal(line):
    return re.sub(r"[\W_]+", " ", line.lower()).strip()


def plain_sim(line):
    words = line.split(" ")
    h = [xxhash.xxh64_intdigest(w.encode(), 42) for w in words]
    return sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h))


def distance(a, b):
    row = list(range(len(b) + 1))
    for i, x in enumerate(a, 1):
        last, row[0] = row[0], i
        for j, y in enumerate(b, 1):
            last, row[j] = row[j], min(row[j] + 1, row[j - 1] + 1, last + (x != y))
    return row[-1]


def near_lines(a, b):
    """All that links two normalised lines but for the search: five words, half of them in common, edit similarity 0.8."""
    x, y = a.split(), b.split()
    if min(len(x), len(y)) < 5 or abs(len(a) - len(b)) * 100 > 20 * max(len(a), len(b)) or 2 * len(set(x) & set(y)) < max(len(set(x)), len(set(y))):
        return False
    while x and y and x[0] == y[0]:
        x, y = x[1:], y[1:]
    while x and y and x[-1] == y[-1]:
        x, y = x[:-1], y[:-1]
    return distance(" ".join(x), " ".join(y)) <= 20 * max(len(a), len(b)) // 100


def plain_lines(texts, near=near_lines):
    """Texts without the later lines of each group, all pairs compared, without keys."""
    first = {}
    for d, t in texts.items():
        for i, raw in enumerate((t or "").split("\n")):
            if normal(raw):
                first.setdefault(normal(raw), (d, i))
    u = Union(first.values())
    names = list(first)
    for i, a in enumerate(names):
        for b in names[i + 1 :]:
            if near(a, b):
                u.join(first[a], first[b])
    return {d: None if t is None else "\n".join(raw for i, raw in enumerate(t.split("\n")) if not normal(raw) or u.find(first[normal(raw)]) == (d, i)) for d, t in texts.items()}


def lines_hold(got, texts, least=0.9):
    """Whether between equal lines alone and all near pairs go as many lines as they should: nothing more, and `least` of the near ones at least."""
    equal, want = plain_lines(texts, near=lambda a, b: False), plain_lines(texts)
    lost = lambda out: sum(len((texts[d] or "").split("\n")) - len((t or "").split("\n")) for d, t in out.items())
    parts = lambda t: Counter((t or "").split("\n"))
    assert all(not parts(want[d]) - parts(got[d]) for d in texts if want[d])
    return lost(equal) + least * (lost(want) - lost(equal)) <= lost(got) <= lost(want)


def test_lines_equal_brute_force(spark):
    base = "the quick brown fox jumps over the lazy dog and then sleeps under a tree for many hours until the evening comes again"
    longer = " ".join(f"word{i % 37}x{i}" for i in range(120))
    texts = [
        base, f"first\n{base.upper()}!\nlast one", None, "", "short line\nshort line", f"{base}\n{base}", base.replace("quick", "quicke"), f"a b c d e\n\nA, b c d e.", "a b c d e f g\nother words are in this line",
        longer, longer.replace("word5x5", "word5x6"), longer + " tail", longer.replace("word9x9", "zzz"), "one two three four five six\r\nuno dos tres cuatro cinco seis",
    ]
    got = {i: r["text"] for i, r in by_id(LineDedup().apply(docs(spark, texts))).items()}
    assert got == plain_lines(dict(enumerate(texts)))


def test_line_query_on_a_table(spark, data):
    table = {r["doc_id"]: r["text"] for r in pq.read_table(f"{data}/sf0.001/documents.parquet", columns=["doc_id", "text"]).to_pylist()}
    got = by_id(Q.op1_line_dedup(spark, f"{data}/sf0.001"))
    assert lines_hold({d: r["text"] for d, r in got.items()}, table)
    assert sum(r["n_removed"] for r in got.values()) > 0


def test_lines_of_repeated_rows_and_clashing_columns(spark):
    d = spark.createDataFrame([(None, "a b c d e f", 5), (1, "A b c d e f", 6), (1, "A b c d e f", 7)], "doc_id long, text string, n_lines int")
    assert sorted((r.doc_id is None, r.text) for r in LineDedup().replace(d).collect()) == [(False, ""), (False, ""), (True, "a b c d e f")]
    assert LineDedup().apply(d.limit(0)).count() == 0


def test_lines_with_a_word_changed_are_found(spark, data):
    """Recall by length, of lines in which one word was misspelt or exchanged."""
    rng = random.Random(17)
    lines = sorted({normal(x) for r in pq.read_table(f"{data}/sf0.01/documents.parquet", columns=["text"]).to_pylist() for x in (r["text"] or "").split("\n")})
    lines = [x for x in lines if 5 <= len(x.split()) <= 300]
    pairs = []
    for x in rng.sample(lines, 1200):
        words = x.split()
        i = rng.randrange(len(words))
        words[i] = words[i] + "q" if rng.random() < 0.5 else "zq" + words[i][::-1]
        if near_lines(x, " ".join(words)):
            pairs.append((x, " ".join(words)))
    got = by_id(LineDedup().apply(docs(spark, [x for p in pairs for x in p])))
    found = [got[2 * i + 1]["n_removed"] > 0 for i in range(len(pairs))]
    for low, high in ((5, 9), (10, 19), (20, 49), (50, 300)):
        own = [f for f, (x, _) in zip(found, pairs, strict=True) if low <= len(x.split()) <= high]
        print(low, high, sum(own), len(own))
        assert len(own) > 30 and sum(own) >= 0.9 * len(own), (low, high, sum(own), len(own))


def test_two_components_meet_across_a_key(spark):
    """A chain whose ends are too far apart: the lines of a key aren't all like its smallest one."""
    words = [f"word{i}" for i in range(30)]
    chain = [" ".join(["other" + w if i < 2 * k else w for i, w in enumerate(words)]) for k in range(5)]
    texts = dict(enumerate(chain))
    got = {i: r["text"] for i, r in by_id(LineDedup().apply(docs(spark, chain))).items()}
    assert got == plain_lines(texts) and sum(t != "" for t in got.values()) == 1


def test_very_long_and_very_short_lines(spark):
    long = " ".join(f"w{i % 999}" for i in range(70_000))
    texts = [long, long.replace("w5 ", "x5 ", 3), long + " tail", "Menu", "menu!", "--", "--", "a b", "A b.", ""]
    got = {i: r["text"] for i, r in by_id(LineDedup().apply(docs(spark, texts))).items()}
    assert got == {i: t if i in (0, 3, 5, 6, 7, 9) else "" for i, t in enumerate(texts)}




def test_links_with_a_fifth_of_the_text_changed_are_all_found(spark, data):
    """Lines in which many words were misspelt or exchanged, up to the threshold: as all pairs compared."""
    rng = random.Random(5)
    lines = sorted({normal(x) for r in pq.read_table(f"{data}/sf0.001/documents.parquet", columns=["text"]).to_pylist() for x in (r["text"] or "").split("\n")})
    lines = rng.sample([x for x in lines if 5 <= len(x.split()) <= 40], 60)
    texts = ["a a a a b c", "a a a a b d", "x x x x x y", "x x x x x z"]
    for x in lines:
        for share in (0.2, 0.35, 0.5):
            words = x.split()
            for i in rng.sample(range(len(words)), max(1, int(share * len(words)))):
                words[i] = words[i][:-1] + "q" if rng.random() < 0.7 else words[i] + "z"
            texts += [x, " ".join(words)]
    got = {i: r["text"] for i, r in by_id(LineDedup().apply(docs(spark, texts))).items()}
    assert got == plain_lines(dict(enumerate(texts)))


def test_exact_search_in_rounds(spark, data, monkeypatch):
    """All links of a table, with the search by fingerprints finding none and the exact one in several rounds."""
    table = {r["doc_id"]: r["text"] for r in pq.read_table(f"{data}/sf0.001/documents.parquet", columns=["doc_id", "text"]).to_pylist()[:60]}
    monkeypatch.setattr(line_dedup, "ROUND_BYTES", 200_000)
    monkeypatch.setattr(LineDedup, "by_blocks", lambda self, lines: lines.select(F.col("h").alias("a"), F.col("h").alias("b")).limit(0))
    assert {d: r["text"] for d, r in by_id(LineDedup().apply(docs(spark, list(table.values())))).items()} == {i: t for i, t in enumerate(plain_lines(dict(enumerate(table.values()))).values())}


@pytest.mark.parametrize("rare", [3])
def test_search_by_pairs_of_frequent_words(spark, monkeypatch, rare):
    """Lines of few different words, near each other about the threshold: as all pairs compared, whether words count as rare or not."""
    rng = random.Random(rare)
    vocabulary = [f"{a}{b}" for a in ("harbour", "window", "of", "engine", "an", "mirror") for b in ("", "s", "land", "x1")]
    texts = []
    for size in (5, 6, 8, 12, 20):
        for _ in range(6):
            words = [rng.choice(vocabulary) for _ in range(size)]
            texts.append(" ".join(words))
            for share in (0.1, 0.3, 0.5):
                near = list(words)
                for i in rng.sample(range(size), max(1, int(share * size))):
                    near[i] = near[i][:-1] + "q" if rng.random() < 0.6 else rng.choice(vocabulary)
                texts.append(" ".join(near))
    monkeypatch.setattr(line_dedup, "RARE", rare)
    monkeypatch.setattr(LineDedup, "ranks", lambda self, lines: (bytes(1 + i % 7 for i in range(2**line_dedup.RANK_BITS)), rare))
    monkeypatch.setattr(LineDedup, "by_blocks", lambda self, lines: lines.select(F.col("h").alias("a"), F.col("h").alias("b")).limit(0))
    got = {i: r["text"] for i, r in by_id(LineDedup().apply(docs(spark, texts))).items()}
    assert got == plain_lines(dict(enumerate(texts)))


def test_rows_of_a_round_are_made_and_shuffled_once(spark):
    """Both sides of the search's join read the same exchange."""
    texts = [f"one two three four five w{i} x{i % 3}" for i in range(12)]
    lines = docs(spark, texts).select(F.xxhash64("text").alias("h"), F.col("text").alias("line"))
    part = LineDedup().sketched(lines)[0].withColumn("root", F.col("h"))
    found = LineDedup().meeting(part, 1, 0)
    assert found.collect()
    assert "ReusedExchange" in found._jdf.queryExecution().executedPlan().toString()
