"""Main text of HTML pages: markup first, then a suffix array over each host's pages.

Markup tells parts that are never main text (menus, forms, scripts, comments) and, on many pages, the article. What remains is judged by
repetition: the token streams of a host's pages are joined, their suffixes sorted by doubling up to the length of a run, and runs found on
several pages mark the host's boilerplate. A large host's pages are sorted in groups, and each run is counted over all groups. Blocks outside an article that such runs cover go. Blocks inside an article go only on strong
evidence, a run on most pages of a page group whose pages are otherwise their own, so that copied articles stay.
"""

from __future__ import annotations

import html as entities
import json
import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.pandas.types import to_arrow_type

from .common import ship, units

#: Pages of a host whose suffixes are sorted at a time, about; runs are counted over all of a host's groups. Pages whose runs are counted in one
#: task, about: of a larger host, runs are dealt to several.
GROUP_PAGES, COUNTED_PAGES = 2048, 8192
#: Hosts with more pages than that, up to this number, are broadcast with their page counts; beyond it they are joined.
BROADCAST_HOSTS = 1_000_000

_ZSTD = pa.Codec("zstd", compression_level=9)
_TOKEN = re.compile(r"<!--.*?(?:-->|\Z)|<(/?)([a-zA-Z][^\s/>]*)((?:[^>\"']|\"[^\"]*\"|'[^']*')*)(?:>|\Z)|<[!?/][^>]*(?:>|\Z)|[^<]+|<", re.S)
_ATTR = re.compile(r"([a-zA-Z_:-]+)\s*(?:=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s\"'>]+)))?")
_RAW = frozenset("script style textarea title iframe noembed noframes xmp".split())
_VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
_SKIP = frozenset("head nav footer aside form noscript template svg canvas button select dialog menu object audio video math datalist".split())
_BLOCK = frozenset(
    "address article aside blockquote body caption center dd details dialog dir div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hgroup hr html legend li main menu nav ol option p pre section summary table tbody td tfoot th thead tr ul".split()
)
_CHROME = frozenset(
    "ad ads advert adverts advertisement advertising sponsor sponsored promo promotion banner cookie cookies consent gdpr notice popup modal overlay newsletter subscribe signup sidebar rail menu nav navbar navigation breadcrumb breadcrumbs footer share sharing social related recommended widget login pagination pager toolbar masthead copyright".split()
)
_REPLIES = frozenset("comment comments disqus replies reply respond".split())
_ROLES = frozenset("navigation banner contentinfo complementary search form dialog alert alertdialog menu menubar toolbar".split())
#: Elements that a paragraph's end is looked for in.
_SCOPES = frozenset("p div td li article section body".split())
_CLOSES_P = _BLOCK - {"option", "body", "html"}


def hints(tag: str, attrs: str) -> str:
    """'chrome' or 'replies' if an element's attributes say that it isn't main text, else ''."""
    found = {m[1].lower(): m[2] or m[3] or m[4] or "" for m in _ATTR.finditer(attrs)}
    if "hidden" in found or found.get("aria-hidden", "").lower() == "true" or re.search(r"display\s*:\s*none|visibility\s*:\s*hidden", found.get("style", "").lower()):
        return "chrome"
    if found.get("role", "").lower() in _ROLES:
        return "chrome"
    for name in ("class", "id"):
        for word in found.get(name, "").lower().split():
            parts = re.split(r"[-_:]+", word)
            if parts[0] in ("has", "with", "no", "without", "is"):
                continue
            if _REPLIES & set(parts):
                return "replies"
            if _CHROME & set(parts) or "header" in parts and tag in ("div", "section") and "article" not in parts:
                return "chrome"
    return ""


def blocks_of(page: str) -> list[tuple[bool, str]]:
    """(inside an article, text) of each block that markup doesn't rule out, in page order."""
    out: list[tuple[bool, str]] = []
    text: list[str] = []
    stack: list[tuple[str, str, str, bool]] = []  # tag, why it is skipped, what is skipped inside it, whether it makes an article
    open_at: dict[str, list[int]] = {}  # places of each tag in the stack, so that nothing has to be searched however many tags stay open
    scopes: list[int] = []
    skipped, inside, replies = "", 0, 0

    def flush() -> None:
        if text:
            joined = " ".join(entities.unescape("".join(text)).split())
            if joined:
                out.append((inside > 0, joined))
            text.clear()

    def close(at: int) -> None:
        nonlocal skipped, inside, replies
        while len(stack) > at:
            tag, why, _, article = stack[-1]
            if tag in _BLOCK:
                flush()
            inside -= article
            replies -= why == "replies"
            stack.pop()
            open_at[tag].pop()
            if tag in _SCOPES:
                scopes.pop()
        skipped = stack[-1][2] if stack else ""

    at, size = 0, len(page)
    while at < size:
        m = _TOKEN.match(page, at)
        at = m.end()
        if m[2] is None:
            if m[0][0] != "<" or m[0] == "<":
                if not skipped:
                    text.append(m[0])
            continue
        tag = m[2].lower()
        if m[1]:
            if open_at.get(tag):
                close(open_at[tag][-1])
            elif tag in _BLOCK:
                flush()
            continue
        if tag in _BLOCK:
            flush()
        elif tag in ("br", "wbr", "img"):
            text.append(" " * (tag != "wbr" and not skipped))
        if tag in _CLOSES_P and scopes and stack[scopes[-1]][0] == "p":
            close(scopes[-1])
        if tag in _RAW:
            end = re.compile(rf"</{tag}\b[^>]*(?:>|\Z)", re.I).search(page, at)
            at = end.end() if end else size
            continue
        if tag in _VOID or m[3].endswith("/") and tag not in _BLOCK:
            continue
        why = "" if tag in ("html", "body") else "chrome" if tag in _SKIP or tag == "header" and not inside else hints(tag, m[3])
        article = tag in ("article", "main") and not why and not replies
        if article:
            skipped = ""
            inside += 1
        skipped = why or skipped
        replies += why == "replies"
        open_at.setdefault(tag, []).append(len(stack))
        if tag in _SCOPES:
            scopes.append(len(stack))
        stack.append((tag, why, skipped, article))
    flush()
    return out


def runs_of(sizes: np.ndarray, run: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Of blocks of these sizes, one after the other with a place between: where each starts, and where each run starts and how long it is."""
    first = np.concatenate([[0], np.cumsum(sizes + 1)])
    n = first[-1]
    end = np.repeat(first[1:] - 1, sizes + 1)
    whole = np.arange(n) + run <= end
    head = np.zeros(n, bool)
    head[first[:-1]] = True
    at = np.flatnonzero((np.arange(n) < end) & (whole | (head & ~whole)))
    return first, at, np.minimum(run, end[at] - at)


def run_keys(hashed: np.ndarray, at: np.ndarray, span: np.ndarray) -> np.ndarray:
    """64 bits for each run, from its words' hashes, that are the same wherever it is found."""
    key = span.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)
    for j in range(int(span.max(initial=0))):
        key = (key ^ np.where(span > j, hashed[np.minimum(at + j, len(hashed) - 1)], np.uint64(0))) * np.uint64(0xBF58476D1CE4E5B9)
        key ^= key >> np.uint64(29)
    return key


def squeeze(raw: bytes) -> bytes:
    """raw, compressed, after its length."""
    return len(raw).to_bytes(8, "little") + _ZSTD.compress(raw, asbytes=True)


def unsqueeze(packed: bytes) -> bytes:
    return _ZSTD.decompress(packed[8:], int.from_bytes(packed[:8], "little"), asbytes=True)


def pack_counts(keys: np.ndarray, counts: np.ndarray) -> bytes:
    """Keys in order, as differences, and their counts, all first bytes first, so that equal ones follow each other."""
    table = np.stack([np.diff(keys, prepend=np.uint64(0)), counts.astype(np.uint64)])
    return squeeze(table.view(np.uint8).reshape(2, -1, 8).transpose(0, 2, 1).tobytes())


def unpack_counts(packed: bytes) -> tuple[np.ndarray, np.ndarray]:
    steps, counts = np.ascontiguousarray(np.frombuffer(unsqueeze(packed), np.uint8).reshape(2, 8, -1).transpose(0, 2, 1)).view(np.uint64)[..., 0]
    return np.cumsum(steps, dtype=np.uint64), counts.astype(np.int64)


def page_runs(texts: list[str], run: int) -> np.ndarray:
    """The distinct runs of a page's blocks."""
    words = [t.split() for t in texts]
    _, at, span = runs_of(np.array([len(w) for w in words], np.int64), run)
    hashed = np.array([xxhash.xxh64_intdigest(w) for ws in words for w in (*ws, "")], np.uint64)
    return np.unique(run_keys(hashed, at, span))


def shared_runs(pages: list[list[np.ndarray]], run: int, known: tuple[np.ndarray, np.ndarray, np.ndarray] | None = None) -> list[list[np.ndarray]]:
    """For every token of every block of every page: on how many pages the most widespread run of `run` tokens that covers it is found.

    A run stays inside a block; a block shorter than that is a run itself. 1: it is on its own page only. known: if these pages are a part of a
    host, each token's hash, and the runs that are on several of the host's pages, in order, with the number of pages.
    """
    blocks = [(p, b) for p, bs in enumerate(pages) for b in bs]
    if not blocks:
        return [[] for _ in pages]
    sizes = np.array([len(b) for _, b in blocks])
    first, at, span = runs_of(sizes, run)
    token = np.full(first[-1], -1, np.int64)
    for (_, b), s in zip(blocks, first[:-1].tolist(), strict=True):
        token[s : s + len(b)] = b
    page = np.repeat([p for p, _ in blocks], sizes + 1)
    n = len(token)
    end = np.repeat(first[1:] - 1, sizes + 1)
    token[first[1:] - 1] = -1
    _, rank = np.unique(token, return_inverse=True)
    rank = rank.astype(np.int64)
    have = 1
    while have < run:  # ranks of suffixes by their first `have` tokens; a block's end sorts first and equals itself only
        step = min(have, run - have)
        other = np.zeros(n, np.int64)
        reach = np.minimum(np.arange(n) + step, end)
        other = rank[reach] + 1
        _, rank = np.unique(rank * (n + 2) + other, return_inverse=True)
        have += step
    key = rank[at] * (run + 1) + span
    order = np.lexsort((page[at], key))
    k, p = key[order], page[at][order]
    new = np.ones(len(k), bool)
    new[1:] = (k[1:] != k[:-1]) | (p[1:] != p[:-1])
    group = np.ones(len(k), bool)
    group[1:] = k[1:] != k[:-1]
    gid = np.cumsum(group) - 1
    spread = np.bincount(gid, weights=new).astype(np.int64)[gid]
    if known is not None:
        hashes, keys, totals = known
        mine = run_keys(hashes[token], at[order], span[order])
        near = np.minimum(np.searchsorted(keys, mine), len(keys) - 1)
        spread = np.where(keys[near] == mine, totals[near], spread)
    covered = np.ones(n, np.int64)
    for s, e, v in zip(at[order].tolist(), (at + span)[order].tolist(), spread.tolist(), strict=True):
        if v > 1:
            np.maximum(covered[s:e], v, out=covered[s:e])
    out: list[list[np.ndarray]] = [[] for _ in pages]
    for (p, b), s in zip(blocks, first[:-1].tolist(), strict=True):
        out[p].append(covered[s : s + len(b)])
    return out


def judge(pages: list[list[tuple[bool, str]]], run: int, most: float, of: int | None = None, shared_by: tuple[np.ndarray, np.ndarray] | None = None) -> list[str]:
    """Main texts of one host's pages, or of some of its `of` pages: then shared_by are the runs that are on several of these, in order, and on how many."""
    ids: dict[str, int] = {}
    tokens = [[np.array([ids.setdefault(w, len(ids)) for w in t.split()], np.int64) for _, t in bs] for bs in pages]
    known = (np.array([*map(xxhash.xxh64_intdigest, ids), 0], np.uint64), *shared_by) if shared_by is not None else None
    found = shared_runs(tokens, run, known)
    wide = max(8.0, 0.5 * (of or len(pages)))
    out = []
    for bs, cover in zip(pages, found, strict=True):
        article = any(i for i, _ in bs)
        own = [c for (i, _), c in zip(bs, cover, strict=True) if i or not article]
        shared = sum(int((c > 1).sum()) for c in own) / max(1, sum(map(len, own)))
        kept = []
        for (i, t), c in zip(bs, cover, strict=True):
            if article and not i:
                continue
            if i:
                gone = shared < most and (c > wide).mean() == 1.0
            else:
                gone = shared < 1.0 and (c > 1).mean() >= most
            if not gone:
                kept.append(t)
        out.append("\n".join(kept))
    return out


class HtmlExtraction:
    """text and n_chars of every page.

    A null or empty page has an empty text. Pages without a host (null url, none in it) are one host. Repeated rows are judged apart, as copies of
    a page. Tags that never close and pages cut off in the middle are read as far as they go. An empty table gives an empty result.
    """

    def __init__(self, run: int = 8, most: float = 0.5):
        self.run, self.most = run, most

    def apply(self, pages: DataFrame, id: str = "page_id", url: str = "url", html: str = "html") -> DataFrame:
        """(id, url, text, n_chars)."""
        ship(pages.sparkSession)
        run, most = self.run, self.most
        host = F.coalesce(F.lower(F.regexp_extract(url, r"://([^/?#]*)", 1)), F.lit(""))
        rows = pages.select(F.col(id), F.col(url), F.col(html), host.alias("_host"))
        large = rows.groupBy("_host").agg(F.count("*").alias("_n")).where(F.col("_n") > GROUP_PAGES)
        n_large = large.count()
        large = F.broadcast(large) if n_large <= BROADCAST_HOSTS else large
        salt = F.pmod(F.xxhash64(id, url), F.ceil(F.coalesce("_n", F.lit(1)) / GROUP_PAGES)).cast("int")
        rows = rows.join(large, "_host", "left").select(id, url, html, "_host", salt.alias("_salt"), "_n")
        kinds = [pages.schema[id], pages.schema[url]]
        packed = "_host string, _salt int, _n long, _pages binary"
        ends = pa.schema([pa.field(c, to_arrow_type(pages.schema[c].dataType)) for c in (id, url)])

        def parse(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            """The pages of a group that are near each other are one row, compressed together."""
            for batch in units(batches, html):
                groups: dict[tuple, list[int]] = {}
                for i, key in enumerate(zip(*(batch.column(c).to_pylist() for c in ("_host", "_salt", "_n")), strict=True)):
                    groups.setdefault(key, []).append(i)
                blobs = []
                for at in groups.values():
                    mine = batch.take(pa.array(at))
                    names = pa.BufferOutputStream()
                    with pa.ipc.new_stream(names, ends) as writer:
                        writer.write_batch(pa.RecordBatch.from_arrays([mine.column(c).cast(ends.field(c).type) for c in (id, url)], schema=ends))
                    names = names.getvalue().to_pybytes()
                    texts = json.dumps([blocks_of(h or "") for h in mine.column(html).to_pylist()], ensure_ascii=True, separators=(",", ":")).encode()
                    blobs.append(squeeze(len(names).to_bytes(8, "little") + names + texts))
                columns = zip(*groups, strict=True) if groups else ((), (), ())
                yield pa.RecordBatch.from_arrays([*(pa.array(c, t) for c, t in zip(columns, (pa.string(), pa.int32(), pa.int64()), strict=True)), pa.array(blobs, pa.binary())], ["_host", "_salt", "_n", "_pages"])

        def texts(table: pa.Table, shared_by: tuple[np.ndarray, np.ndarray] | None = None) -> pa.Table:
            found: list[list] = []
            names = []
            for blob in table.column("_pages").to_pylist():
                raw = unsqueeze(blob)
                size = 8 + int.from_bytes(raw[:8], "little")
                names.append(pa.ipc.open_stream(raw[8:size]).read_all())
                found += json.loads(raw[size:])
            kept = judge(found, run, most, table.column("_n")[0].as_py() if table.num_rows else None, shared_by)
            names = pa.concat_tables(names) if names else ends.empty_table()
            return pa.table({id: names.column(id), url: names.column(url), "text": pa.array(kept, pa.string()), "n_chars": pa.array([len(t) for t in kept], pa.int64())})

        out = T.StructType([*kinds, T.StructField("text", T.StringType()), T.StructField("n_chars", T.LongType())])
        found = rows.mapInArrow(parse, packed)
        if not n_large:
            return found.groupBy("_host", "_salt").applyInArrow(lambda table: texts(table), out)
        counted = self.counted(rows.where("_n IS NOT NULL"), html)

        def judged(table: pa.Table, runs: pa.Table) -> pa.Table:
            if not runs.num_rows:
                return texts(table)
            keys, totals = map(np.concatenate, zip(*map(unpack_counts, runs.column("keys").to_pylist()), strict=True))
            order = np.argsort(keys)
            return texts(table, (keys[order], totals[order]))

        return found.groupBy("_host", "_salt").cogroup(counted.groupBy("_host", "_salt")).applyInArrow(judged, out)

    def counted(self, rows: DataFrame, html: str) -> DataFrame:
        """(_host, _salt, keys): for each group of pages its runs that are on several of the host's pages, and on how many, packed."""
        run, each = self.run, COUNTED_PAGES
        schema = "_host string, _part int, _salt int, keys binary"

        def pack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for batch in units(batches, html):
                near: dict[tuple, list[np.ndarray]] = {}
                for h, host, salt, n in zip(*(batch.column(c).to_pylist() for c in (html, "_host", "_salt", "_n")), strict=True):
                    near.setdefault((host, salt, n), []).append(page_runs([t for _, t in blocks_of(h or "")], run))
                lines = []
                for (host, salt, n), found in near.items():
                    keys, counts = np.unique(np.concatenate(found), return_counts=True)
                    part = (keys >> np.uint64(33)).astype(np.int64) % -(-n // each)
                    lines += [(host, p, salt, pack_counts(keys[part == p], counts[part == p])) for p in np.unique(part).tolist()]
                columns = zip(*lines, strict=True) if lines else ((), (), (), ())
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(columns, (pa.string(), pa.int32(), pa.int32(), pa.binary()), strict=True)], ["_host", "_part", "_salt", "keys"])

        def merge(table: pa.Table) -> pa.Table:
            raw, salts = [unpack_counts(x) for x in table.column("keys").to_pylist()], np.array(table.column("_salt").to_pylist())
            sizes = np.array([len(k) for k, _ in raw])
            every = np.concatenate([k for k, _ in raw])
            keys, which = np.unique(every, return_inverse=True)
            totals = np.zeros(len(keys), np.int64)
            np.add.at(totals, which, np.concatenate([n for _, n in raw]))
            keys, totals = keys[totals > 1], totals[totals > 1]
            owner = np.repeat(salts, sizes)
            at = np.minimum(np.searchsorted(keys, every), max(0, len(keys) - 1))
            hit = keys[at] == every if len(keys) else np.zeros(len(every), bool)
            pairs = np.unique(owner[hit].astype(np.int64) * max(1, len(keys)) + at[hit])
            whose, which = pairs // max(1, len(keys)), pairs % max(1, len(keys))
            found = [(s, which[whose == s]) for s in np.unique(whose).tolist()]
            host = table.column("_host")[0].as_py()
            return pa.table({"_host": pa.array([host] * len(found), pa.string()), "_salt": pa.array([s for s, _ in found], pa.int32()), "keys": pa.array([pack_counts(keys[w], totals[w]) for _, w in found], pa.binary())})

        packed = rows.mapInArrow(pack, schema)
        return packed.groupBy("_host", "_part").applyInArrow(merge, "_host string, _salt int, keys binary")
