import hashlib
import random

import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from subgraph_engine.llm import queries as Q
from subgraph_engine.llm import substring_dedup as S
from subgraph_engine.llm.substring_dedup import SubstringDedup

from .helpers import docs, oracle, rows


def plain(texts, width):
    seen, out = {}, []
    split = [(t or "").encode().split() for t in texts]
    for ws in split:
        gone = set()
        for i in range(len(ws) - width + 1):
            w = tuple(ws[i : i + width])
            if w in seen:
                gone |= set(range(i, i + width))
            seen.setdefault(w, 1)
        kept = [w for i, w in enumerate(ws) if i not in gone]
        out.append((len(ws), len(gone), b" ".join(kept).decode()))
    return out


def got(spark, texts, width=20, **more):
    return [(r.n_words, r.n_removed, r.text) for r in SubstringDedup(width, **more).apply(docs(spark, texts).repartition(5)).orderBy("doc_id").collect()]


def test_odd_texts(spark):
    long = " ".join(f"w{i}" for i in range(300))
    texts = [None, "", " \n", "a b c", long, long.replace(" ", "\n"), "x " + long, long + " y", "p " * 500, "p " * 90, " ".join(f"w{i}" for i in range(50, 90)), "é ü " * 30, "\x0b\x0ca\tb " * 40, long[:200] + " z " + long[200:]]
    assert got(spark, texts) == plain(texts, 20)


def test_random_texts_from_few_words(spark):
    rng = random.Random(3)
    texts = [" ".join(rng.choice("abc") for _ in range(rng.randint(0, 90))) for _ in range(60)]
    assert got(spark, texts, 6, gram=3) == plain(texts, 6)
    assert got(spark, texts, 3, gram=5) == plain(texts, 3)


def test_hash_collisions_dont_matter(spark, monkeypatch):
    class Weak(SubstringDedup):
        pass

    packed = [b"a b c d e", b"b c d e f", b"x y z a b"]
    import numpy as np

    strong = S.span_hashes
    monkeypatch.setattr(S, "span_hashes", lambda v, s, e: strong(v, s, e) % np.uint64(2))
    mask, n = S.bucket_windows(packed, np.array([1, 2, 0]), np.array([0, 5, 9]), 3)
    assert n.tolist() == [3, 3, 3]
    assert [bin(int(m)) for m in mask] == ["0b111", "0b100", "0b111"]


def test_query_equals_sql(spark, data):
    assert rows(Q.op2_substring_dedup(spark, f"{data}/sf0.01")) == oracle(Q.ORACLES["op2_substring_dedup"], f"{data}/sf0.01", ["documents"])


def test_null_and_repeated_ids_empty_table_extra_columns(spark):
    long = " ".join(f"w{i}" for i in range(40))
    d = spark.createDataFrame([(None, long, 1), (3, long, 2), (3, long, 3), (4, None, 4)], "doc_id long, text string, n_words int")
    r = {(x.doc_id, x.n_removed) for x in SubstringDedup().apply(d).collect()}
    assert r == {(None, 0), (3, 40), (4, 0)}
    assert SubstringDedup().apply(d.limit(0)).count() == 0
