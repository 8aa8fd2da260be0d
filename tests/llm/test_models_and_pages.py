import math
import re
import zlib
from collections import Counter

import numpy as np
import pyarrow.parquet as pq

from subgraph_engine.llm import lm_scoring as L
from subgraph_engine.llm import queries as Q
from subgraph_engine.llm.decontamination import Decontamination
from subgraph_engine.llm.html_extraction import HtmlExtraction, blocks_of, judge
from subgraph_engine.llm.lm_scoring import LmScorer

from .helpers import by_id, docs, oracle, rows


def plain_base(texts):
    split = {d: (t or "").encode().lower().split() for d, t in texts.items()}
    held = {d: zlib.crc32(str(d).encode()) % 7 == 2 for d in texts}
    c = Counter(w for d, ws in split.items() if not held[d] for w in [*ws, None])
    n, v = sum(c.values()), len(c)
    return {d: (held[d], len(ws) + 1, sum(c[w] > 0 for w in [*ws, None]), n, sum(math.log10((c[w] + 1) / (n + v + 1)) for w in [*ws, None])) for d, ws in split.items()}


def test_base_score_and_model(spark, data):
    table = {r["doc_id"]: r["text"] for r in pq.read_table(f"{data}/sf0.01/documents.parquet", columns=["doc_id", "text"]).to_pylist()}
    got = by_id(Q.op6_lm_scoring(spark, f"{data}/sf0.01"))
    for d, (held, n, known, train, base) in plain_base(table).items():
        r = got[d]
        assert (r["held_out"], r["n_tokens"], r["n_known"], r["train_tokens"]) == (held, n, known, train)
        assert math.isclose(r["base_score"], base, rel_tol=1e-9)
        assert -2.41 * (len(table[d].encode()) + 1) < r["score"] < 0
    per_byte = [r["score"] / (len(table[d].encode()) + 1) for d, r in got.items() if r["held_out"]]
    assert np.mean(per_byte) > -0.75  # a uniform model has -2.41


def plain_ppm(train, text, order):
    counts = {}
    for t in train:
        s = [*t, 256]
        for i, x in enumerate(s):
            for k in range(min(i, order) + 1):
                counts.setdefault(tuple(s[i - k : i]), Counter())[x] += 1
    total, s = 0.0, [*text, 256]
    for i, x in enumerate(s):
        out, p = set(), 1.0
        for k in range(min(i, order), -1, -1):
            c = {y: n for y, n in counts.get(tuple(s[i - k : i]), {}).items() if y not in out}
            if c:
                scale = sum(c.values()) + len(c)
                if x in c:
                    p *= c[x] / scale
                    break
                p *= len(c) / scale
                out |= c.keys()
        else:
            p /= 257 - len(out)
        total += math.log10(p)
    return total


def test_model_equals_a_plain_trie(spark):
    texts = ["abracadabra abra", "cadabra BRA", None, "", "zebra abacus", "é ü", "aaaa aaaa", "new things only", "abra q", "xyz"]
    table = dict(enumerate(texts))
    train = [(t or "").encode().lower() for d, t in table.items() if zlib.crc32(str(d).encode()) % 7 != 2]
    got = by_id(LmScorer(order=3).apply(docs(spark, texts)))
    for d, t in table.items():
        assert math.isclose(got[d]["score"], plain_ppm(train, (t or "").encode().lower(), 3), rel_tol=1e-9, abs_tol=1e-9), t


def test_probabilities_add_up():
    raw = np.frombuffer(b"the cat sat on the mat; the cat ate", np.uint8)
    pairs = np.zeros(256 * 257, np.int64)
    code, _ = L.gram_codes(raw, np.array([0, len(raw)]), 1)
    singles = np.bincount(code & 511, minlength=257)
    two = code[(code >> 56) == 2]
    np.add.at(pairs, ((two >> 9) & 511) * 257 + (two & 511), 1)
    low = L.low_levels(pairs, singles)
    for context in (ord("t"), ord("z")):
        every = np.arange(257) | context << 9 | 2 << 56
        assert math.isclose(float((10 ** L.log_probs(every, low)).sum()), 1.0, rel_tol=1e-9)


def test_scores_of_odd_tables(spark):
    assert LmScorer().apply(docs(spark, [])).count() == 0
    d = spark.createDataFrame([(None, "a b"), (1, None), (1, None)], "doc_id long, text string")
    assert LmScorer().apply(d).count() == 3


def test_leaks_equal_sql(spark, data):
    assert rows(Q.op5_decontamination(spark, f"{data}/sf0.01")) == oracle(Q.ORACLES["op5_decontamination"], f"{data}/sf0.01", ["documents", "benchmark"])


def test_leaks_of_odd_rows(spark):
    item = " ".join(f"i{k}" for k in range(30))
    items = spark.createDataFrame([(1, item), (2, None), (3, "two words"), (4, ""), (5, " ".join(f"q{k}" for k in range(5)))], "item_id long, text string")
    near = item.replace("i3 ", "changed ")
    far = item.replace("i7 ", "x ").replace("i17 ", "y ")
    texts = [None, "", "before " + item.upper() + "! after", near, far, "Two words.", "two words more", "q0 q1 q2 q3 q4", "lead " * 5000 + item]
    got = sorted((r.doc_id, r.item_id) for r in Decontamination().pairs(docs(spark, texts), items).collect())
    assert got == [(2, 1), (3, 1), (5, 3), (7, 5), (8, 1)]
    assert sorted(r.doc_id for r in Decontamination().clean(docs(spark, texts), items).collect()) == [0, 1, 4, 6]
    assert Decontamination().pairs(docs(spark, texts), items.limit(0)).count() == 0


def plain_article(page):
    import html

    body = re.search(r"<article>(.*?)(</article>|$)", page, re.S)[1]
    parts = re.split(r"</?(?:p|h1)>", body)
    return "\n".join(x for x in (" ".join(html.unescape(re.sub(r"<[^>]*>?", " " if False else "", p.replace("<br>", " "))).split()) for p in parts) if x)


def test_pages_keep_their_articles(spark, data):
    table = pq.read_table(f"{data}/sf0.01/pages.parquet").to_pylist()
    got = by_id(Q.op10_html_extraction(spark, f"{data}/sf0.01"), "page_id")
    for r in table:
        want = plain_article(r["html"])
        assert (got[r["page_id"]]["text"], got[r["page_id"]]["n_chars"]) == (want, len(want))


def text_of(page):
    return [t for _, t in blocks_of(page)]


def test_markup_that_is_never_main_text():
    page = """<body class="has-sidebar"><header>Top</header><nav>Menu</nav><div class="cookie-notice">Cookies</div><main><h1>A &amp; B</h1><p>One
    <b>two</b>&nbsp;x<script>no()</script><p>Three<br>four<form>send</form><aside>side</aside><div id="comments"><article class="comment">me too</article></div></main><footer>end</footer>"""
    assert text_of(page) == ["A & B", "One two x", "Three four"]
    assert text_of("") == [] and text_of("<p>cut &am") == ["cut &am"] and text_of("a < b<!-- c") == ["a < b"]
    assert text_of('<div class="ad">buy<article>text</article>') == ["text"]


def test_long_pages_of_open_tags_take_linear_time():
    import time

    def took(n):
        began = time.perf_counter()
        found = text_of("<div><b><i>" * n + "</u></span></em>" * n + "x")
        assert found == ["x"]
        return time.perf_counter() - began

    took(1000)
    assert took(40_000) < 40 * max(took(4_000), 0.02)
    assert text_of("<p>a" * 100_000) == ["a"] * 100_000


def test_repeated_runs_are_boilerplate_but_copied_articles_stay():
    common = " ".join(f"m{i}" for i in range(12))
    pages = [[(False, common), (False, " ".join(f"p{k}w{i}" for i in range(40)))] for k in range(5)]
    assert judge(pages, 8, 0.5) == [p[1][1] for p in pages]
    copied = [[(True, " ".join(f"c{i}" for i in range(50)))] for _ in range(10)]
    assert judge(copied, 8, 0.5) == [p[0][1] for p in copied]
    inside = [[(True, common), (True, " ".join(f"p{k}w{i}" for i in range(40)))] for k in range(10)]
    assert judge(inside, 8, 0.5) == [p[1][1] for p in inside]


def test_odd_pages(spark):
    d = spark.createDataFrame([(1, None, None), (2, "http://h/", ""), (2, "http://h/", ""), (None, "x", "<p>hi")], "page_id long, url string, html string")
    got = sorted((str(r.page_id), r.text, r.n_chars) for r in HtmlExtraction().apply(d).collect())
    assert got == [("1", "", 0), ("2", "", 0), ("2", "", 0), ("None", "hi", 2)]
    assert HtmlExtraction().apply(d.limit(0)).count() == 0


def test_runs_are_counted_over_all_groups_of_a_host(spark, monkeypatch):
    """Two pages of a host share a menu that no tag tells; others have none. Groups of two pages would mostly part them."""
    from subgraph_engine.llm import html_extraction

    own = lambda k: " ".join(f"p{k}w{i}" for i in range(40))
    menu = lambda k: " ".join(f"m{k // 2}x{i}" for i in range(12))
    pages = [(k, f"http://h.example/{k}", f"<div>{menu(k)}</div><p>{own(k)}</p>") for k in range(40)]
    notice = " ".join(f"n{i}" for i in range(12))
    pages += [(100 + k, f"http://i.example/{k}", f"<article><p>{notice}</p><p>{own(k)}</p></article>") for k in range(40)]
    table = spark.createDataFrame(pages, "page_id long, url string, html string")
    for group, counted in ((2, 5), (256, 8192)):
        monkeypatch.setattr(html_extraction, "GROUP_PAGES", group)
        monkeypatch.setattr(html_extraction, "COUNTED_PAGES", counted, raising=False)
        got = {r.page_id: r.text for r in HtmlExtraction().apply(table).collect()}
        assert got == {k: own(k % 100) for k, _, _ in pages}, group


def test_counted_runs_travel_in_less_than_their_hashes():
    import numpy as np

    from subgraph_engine.llm.html_extraction import pack_counts, unpack_counts

    rng = np.random.default_rng(2)
    for keys in (np.array([], np.uint64), np.array([0, 2**64 - 1], np.uint64), np.unique(rng.integers(0, 2**64, 20_000, dtype=np.uint64))):
        counts = rng.integers(1, 3, len(keys)) if len(keys) < 3 else np.where(rng.random(len(keys)) < 0.01, 70_000, 1)
        packed = pack_counts(keys, counts)
        got = unpack_counts(packed)
        assert got[0].tolist() == keys.tolist() and got[1].tolist() == counts.tolist()
    assert len(packed) < 7.5 * len(keys)
