import random

from subgraph_engine import _tokenizer_assets
import pyarrow.parquet as pq
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from tokenizers import Tokenizer

from subgraph_engine.llm import queries as Q
from subgraph_engine.llm.bpe import MergeTable, PrefixCoder, encode_sorted, plain_merge
from subgraph_engine.llm.bpe_codec import BpeCodec, BpeRoundTrip, ByteDecoder, WordTransducer
from subgraph_engine.llm.token_counts import PrefixCounts, TokenCounter, TokenCounts

from .helpers import by_id, docs

BYTE, WORD = _tokenizer_assets.path("byte_bpe_50k.json"), _tokenizer_assets.path("word_bpe_49k.json")
ODD = [
    None, "", " ", "\n", "a", " a", "a ", "a  b", "a   b\n\n c", "it's we've I'll 'tis don't''", "x y z", "é é Å Å", "ΑΣ Σ ΟΔΟΣ", "İstanbul", "naïve 日本語 テスト", "12345 3.14 ½ Ⅷ ²",
    "a<|endoftext|>b <|startoftext|> <|endoftext|>", "a\x1cb\x1fc", "a\x85b c", "\U00016ea0x \U00010d50", "ab" * 3000, "!?" * 900, "z" * 5000 + " end", "tab\tcr\r\nlf", "</w> x</w>y", "w " * 2000,
]


@pytest.fixture(scope="module")
def byte_lib():
    return Tokenizer.from_file(BYTE)


@pytest.fixture(scope="module")
def word_lib():
    return Tokenizer.from_file(WORD)


@pytest.mark.parametrize("path", [BYTE, WORD])
def test_prefix_program_equals_merging(path):
    table, rng = MergeTable(path), random.Random(5)
    words = {bytes(rng.choice(b"abtheings'. \xc3\xa9\xe2\x80\x99noa") for _ in range(rng.randint(1, 25))) for _ in range(1500)} | {b"aaaa" * 9, b"a" * 35}
    got = encode_sorted(table, words)
    assert all(got[w] == plain_merge(table, w) for w in words)


@pytest.mark.parametrize("path", [BYTE, WORD])
def test_every_token_encodes_to_itself(path):
    table = MergeTable(path)
    coder = PrefixCoder(table)
    for raw, i in sorted((table.final if table.suffix else table.inner).items()):
        coder.advance(raw)
        assert coder.ids() == [i]


@pytest.mark.parametrize("path", [BYTE, WORD])
def test_transducer_emits_early_and_keeps_little(path):
    table, rng = MergeTable(path), random.Random(7)
    word = bytes(rng.choice(b"theinganerstoaaa") for _ in range(12_000)) + b"ha" * 3000 + b"a" * 2000
    t, out, most = WordTransducer(table), [], 0
    for i in range(0, len(word), 37):
        out += t.feed(word[i : i + 37])
        most = max(most, len(t.buffer))
    assert out and most <= 3 * t.keep
    out += t.close()
    coder = PrefixCoder(table)
    coder.advance(word)
    assert out == coder.ids()


def test_odd_texts_encode_as_the_library_does(word_lib):
    codec = BpeCodec(WORD)
    for text, (n, ids, names) in zip(ODD, codec.encode([t or "" for t in ODD]), strict=True):
        want = word_lib.encode(text or "", add_special_tokens=False).ids
        assert n == len(want) and ids == b"".join(i.to_bytes(4, "little") for i in want), repr(text)[:50]
        assert names == word_lib.decode(want, skip_special_tokens=False)
        assert list(codec.stream([text or ""])) == want


@settings(max_examples=150, deadline=None)
@given(st.text(st.one_of(st.sampled_from("abc'stre  \n\t é́Σ1!"), st.characters(exclude_categories=["Cs"])), max_size=40))
def test_any_text(text):
    lib, codec, counter = _libs()
    want = lib[1].encode(text, add_special_tokens=False).ids
    assert codec.encode([text])[0][1] == b"".join(i.to_bytes(4, "little") for i in want)
    assert counter.count([text]) == [len(lib[0].encode(text, add_special_tokens=False).ids)]


_kept = []


def _libs():
    if not _kept:
        _kept.append(((Tokenizer.from_file(BYTE), Tokenizer.from_file(WORD)), BpeCodec(WORD), TokenCounter(BYTE)))
    return _kept[0]


@settings(max_examples=120, deadline=None)
@given(st.text(st.sampled_from("abthe'sre  \n\t é1!."), max_size=30))
def test_every_prefix(text):
    lib, _, counter = _libs()
    counts = PrefixCounts(counter, text)
    want = [len(lib[0].encode(text[:n], add_special_tokens=False).ids) for n in range(len(text) + 1)]
    assert [counts.at(n) for n in range(len(text) + 1)] == want
    for limit in range(len(want)):
        assert counts.longest(limit) == max(n for n, k in enumerate(want) if k <= limit)
        assert counter.within(text, limit) == counts.longest(limit)


def test_decoder_holds_back_unfinished_characters():
    d = ByteDecoder()
    assert [d.feed(b"a\xe2\x82"), d.feed(b"\xac!\xf0"), d.close()] == ["a", "€!", "�"]
    codec = BpeCodec(WORD)
    text = "hello wörld 's 日本語 <|endoftext|> x"
    assert codec.text_of(codec.stream([text])) == "hello wörld 's 日本語 <|endoftext|> x"


def test_count_query_equals_the_library(spark, data, byte_lib):
    got = by_id(Q.op7_token_counts(spark, f"{data}/sf0.01"))
    table = pq.read_table(f"{data}/sf0.01/documents.parquet", columns=["doc_id", "text"]).to_pylist()
    want = byte_lib.encode_batch([r["text"] for r in table], add_special_tokens=False)
    for r, e in zip(table, want, strict=True):
        row = got[r["doc_id"]]
        assert (row["n_tokens"], row["n_bytes"], row["over_limit"]) == (len(e.ids), len(r["text"].encode()), len(e.ids) > 512)
    for r in table[:150]:
        n = got[r["doc_id"]]["cut_chars"]
        assert len(byte_lib.encode(r["text"][:n], add_special_tokens=False).ids) <= 512
        assert all(len(byte_lib.encode(r["text"][:k], add_special_tokens=False).ids) > 512 for k in range(n + 1, min(n + 12, len(r["text"]) + 1)))


def test_round_trip_query_equals_the_library(spark, data, word_lib):
    import hashlib

    got = by_id(Q.op4_bpe_round_trip(spark, f"{data}/sf0.01"))
    table = pq.read_table(f"{data}/sf0.01/documents.parquet", columns=["doc_id", "text"]).to_pylist()
    for r in table:
        ids = word_lib.encode(r["text"], add_special_tokens=False).ids
        row = got[r["doc_id"]]
        assert row["n_tokens"] == len(ids)
        assert row["ids_sha256"] == hashlib.sha256(b"".join(i.to_bytes(4, "little") for i in ids)).hexdigest()
        assert row["decoded_sha256"] == hashlib.sha256(word_lib.decode(ids, skip_special_tokens=False).encode()).hexdigest()


def test_odd_rows_and_empty_tables(spark, byte_lib):
    rows = by_id(TokenCounts(BYTE, 3).apply(docs(spark, ODD)))
    for i, t in enumerate(ODD):
        assert rows[i]["n_tokens"] == len(byte_lib.encode(t or "", add_special_tokens=False).ids), repr(t)[:50]
    assert TokenCounts(BYTE).apply(docs(spark, [])).count() == 0 and BpeRoundTrip(WORD).apply(docs(spark, [])).count() == 0
    assert BpeRoundTrip(WORD).apply(docs(spark, ["a b"]), digests=False).first().decoded == "a</w> b</w>"


def test_long_runs_pass_in_blocks(word_lib, monkeypatch):
    from subgraph_engine.llm import bpe_codec

    monkeypatch.setattr(bpe_codec, "BLOCK", 50)
    codec, rng = BpeCodec(WORD), random.Random(11)
    assert len(list(bpe_codec.blocks_of("it's" * 200))) == 1
    texts = ["ab" * 300, "ABCdef" * 80 + "it's" * 30, "!?" * 200 + "'s", "日本語" * 100, "é" * 300, "é" * 200, "İ" * 150, "1" * 200, "x<|endoftext|>" * 30, "word " * 100 + "z" * 400, "가각" * 120, "ΣΑΣ" * 60]
    texts += ["".join(rng.choice("abc'sreé1!. <|>") for _ in range(400)) for _ in range(60)]
    for text in texts:
        want = word_lib.encode(text, add_special_tokens=False).ids
        assert list(codec.stream([text])) == want, text[:40]
        assert len(list(bpe_codec.blocks_of(text))) > 1 or "'" in text or "<" in text


def test_every_text_goes_through_the_transducer_and_the_decoder(monkeypatch):
    from subgraph_engine.llm import bpe_codec

    fed, said, read = [], [], []
    for kind, log in ((bpe_codec.TextTransducer, fed), (bpe_codec.FileDecoder, said)):
        monkeypatch.setattr(kind, "feed", lambda self, x, *a, f=kind.feed, log=log: log.append(x) or f(self, x, *a))
    monkeypatch.setattr(bpe_codec.Automaton, "read", lambda self, s, d, out, f=bpe_codec.Automaton.read: read.append(d) or f(self, s, d, out))
    codec = BpeCodec(WORD)
    texts = ["one two", "three", "two " * 9, "a" * 5000]
    for t in texts:
        codec.digests(t)
    assert fed == texts and len(said) == len(texts)
    assert {b"one", b"two", b"three", b"a" * 5000} <= set(read)


def test_lookahead_is_tight_and_sufficient():
    table, rng = MergeTable(WORD), random.Random(13)
    assert table.lookahead < 200
    codec = BpeCodec(WORD)
    for alphabet in (b"theinganers", b"ha", b"aeo", b"!?.", b"abtheings'. \xc3\xa9\xe2\x80\x99noa"):
        for _ in range(200):
            w = bytes(rng.choice(alphabet) for _ in range(rng.randint(1, 60)))
            ids = []
            codec.machine.close(codec.machine.read(0, w, ids), ids)
            assert ids == plain_merge(table, w)
    assert max(map(len, codec.machine.text)) <= table.lookahead + table.longest


def test_repeated_rows_and_clashing_columns(spark):
    df = spark.createDataFrame([(1, "a b", "x", 7)] * 2 + [(None, None, None, None)], "doc_id long, text string, decoded_sha256 string, n_bytes long")
    out = BpeRoundTrip(WORD).apply(df).collect()
    assert len(out) == 3 and out[0] == out[1] and len(out[0].decoded_sha256) == 64 and out[0].n_bytes == 7
    out = TokenCounts(BYTE).apply(df).collect()
    assert len(out) == 3 and out[0] == out[1] and out[0].n_bytes == 3 and out[0].decoded_sha256 == "x"
