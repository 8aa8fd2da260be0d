"""Exact removal of word windows that already occurred earlier in the corpus, by super-k-mers.

Every window of `width` words has a minimiser, the smallest hash of its short grams. Consecutive windows that share it travel as one packed
string to the bucket of the minimiser. So all copies of a window meet in one bucket, where sorting finds and counts them exactly, and a
word travels about three times instead of once for each window that holds it.

Copies don't pile up: a map task sends each packed string once, with its first occurrence; the bucket answers for each packed string; and
occurrences fetch the answer through a join whose hot keys Spark can split. Grams that are frequent throughout the corpus come last in
the order of minimisers, so that a line found in very many texts doesn't draw their windows into one bucket.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import input_bytes, ship, units, utf8
from .quality_rules import byte_hashes, span_hashes, word_spans

#: Bytes of packed strings that a bucket holds on average.
BUCKET_BYTES = 12 << 20
#: Input bytes for each part in which texts and marks meet.
PART_BYTES = 3 << 20
#: Windows in a packed string at most, so that a long holds a mark for each.
LONGEST_RUN = 60
_NULL_ID = -(2**63)


def sliding_min(a: np.ndarray, width: int) -> np.ndarray:
    have = 1
    while have * 2 <= width:
        a = np.minimum(a[:-have], a[have:])
        have *= 2
    return np.minimum(a[: len(a) - (width - have)], a[width - have :]) if have < width else a


def ids(column: pa.Array) -> np.ndarray:
    """Integer ids with null as the smallest."""
    return column.cast(pa.int64()).fill_null(_NULL_ID).to_numpy(zero_copy_only=False)


class SuperKmers:
    """Cuts the texts of a record batch into packed strings."""

    def __init__(self, width: int, gram: int, hot: np.ndarray):
        self.width, self.gram, self.hot = width, gram, hot

    def grams(self, hashes: np.ndarray, owner: np.ndarray) -> np.ndarray:
        n = len(hashes) - self.gram + 1
        if n <= 0:
            return np.zeros(0, np.uint64)
        at = np.arange(n)
        return span_hashes(hashes, at, at + self.gram) >> np.uint64(1)

    def cut(self, raw: np.ndarray, at: np.ndarray):
        """For each packed string: minimiser, first word (within the batch), last word, text; and the words' normalised bytes."""
        starts, ends, first = word_spans(raw, at)
        lens = ends - starts
        begin = np.zeros(len(lens) + 1, np.int64)
        np.cumsum(lens + 1, out=begin[1:])
        norm = np.full(begin[-1], 32, np.uint8)
        word_of = np.repeat(np.arange(len(lens)), lens)
        if len(word_of):
            norm[np.arange(len(word_of)) + word_of] = raw[np.repeat(starts - np.concatenate([[0], np.cumsum(lens)[:-1]]), lens) + np.arange(len(word_of))]
        owner = np.repeat(np.arange(len(at) - 1), np.diff(first))
        w = self.width
        if len(starts) < w:
            none = np.zeros(0, np.int64)
            return none.astype(np.uint64), none, none, none, first, begin, norm
        g = self.grams(byte_hashes(raw, starts, ends), owner)
        if len(self.hot):
            g = np.where(np.isin(g, self.hot), g | np.uint64(1 << 63), g)
        low = sliding_min(g, w - self.gram + 1)
        fits = np.flatnonzero(owner[: len(owner) - w + 1] == owner[w - 1 :])
        low = low[fits]
        new = np.ones(len(fits), bool)
        new[1:] = (fits[1:] != fits[:-1] + 1) | (low[1:] != low[:-1]) | (owner[fits[1:]] != owner[fits[:-1]])
        head = np.flatnonzero(new)
        size = np.diff(np.append(head, len(fits)))
        pieces = -(-size // LONGEST_RUN)
        if len(pieces) and pieces.max() > 1:
            k = np.arange(pieces.sum()) - np.repeat(np.cumsum(pieces) - pieces, pieces)
            head = np.repeat(head, pieces) + k * LONGEST_RUN
            size = np.diff(np.append(head, len(fits)))
        return low[head], fits[head], fits[head] + size + w - 2, owner[fits[head]], first, begin, norm


def bucket_windows(packed: list[bytes], docs: np.ndarray, at_word: np.ndarray, width: int) -> tuple[np.ndarray, np.ndarray]:
    """For distinct packed strings with their first occurrences: marks of the windows that don't start earlier elsewhere, and their numbers."""
    raw = np.frombuffer(b"\n".join(packed) + b"\n", np.uint8)
    at = np.zeros(len(packed) + 1, np.int64)
    np.cumsum([len(p) + 1 for p in packed], out=at[1:])
    starts, ends, first = word_spans(raw, at)
    owner = np.repeat(np.arange(len(packed)), np.diff(first))
    fits = np.flatnonzero(owner[: len(owner) - width + 1] == owner[width - 1 :])
    own = owner[fits]
    place = fits - first[own]
    key = span_hashes(byte_hashes(raw, starts, ends), fits, fits + width)
    order = np.lexsort((at_word[own] + place, docs[own], key))
    same = np.zeros(len(order), bool)
    same[1:] = key[order[1:]] == key[order[:-1]]
    data = raw.tobytes()
    text = lambda i: data[starts[fits[i]] : ends[fits[i] + width - 1]]
    head = None
    fresh = np.ones(len(order), bool)
    seen: set[bytes] = set()
    for j in np.flatnonzero(same):  # the hash only brings candidates together; the words decide
        if not same[j - 1] or head is None:
            head = order[j - 1]
            seen = {text(head)}
        this = text(order[j])
        if this in seen:
            fresh[order[j]] = False
        else:
            seen.add(this)
    marks = np.bincount(own, weights=None, minlength=len(packed))
    mask = np.zeros(len(packed), np.uint64)
    np.bitwise_or.at(mask, own[fresh], np.uint64(1) << place[fresh].astype(np.uint64))
    return mask, marks


class SubstringDedup:
    """Removes each word covered by a window of `width` words that also starts earlier: in a smaller doc_id, or earlier in the same text.

    Windows are judged on the input. A null text has no words; null ids count as the smallest; rows that repeat an id with the same text are
    the same document, and each is judged as that. An id is expected to stand for one text: marks of different texts under one id are
    merged by place. Texts with fewer than `width` words stay whole. An empty table gives an empty result.
    """

    def __init__(self, width: int = 20, gram: int = 2):
        self.width, self.gram = width, min(gram, width)

    def _hot(self, docs: DataFrame, id: str, text: str, share: float) -> np.ndarray:
        """Hashes of grams that make up more than `share` of all: at most 1 / share of them, however large the corpus."""
        cutter = SuperKmers(self.width, self.gram, np.zeros(0, np.uint64))

        def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for batch in units(batches, text):
                raw, at = utf8(batch.column(text))
                starts, ends, _ = word_spans(raw, at)
                g, n = np.unique(cutter.grams(byte_hashes(raw, starts, ends), None), return_counts=True)
                often = n >= max(2, share * n.sum() / 2)
                total = pa.array([int(n.sum())], pa.int64())
                yield pa.RecordBatch.from_arrays([pa.array([None], pa.int64()), total], ["gram", "n"])
                yield pa.RecordBatch.from_arrays([pa.array(g[often].astype(np.int64)), pa.array(n[often].astype(np.int64))], ["gram", "n"])

        counts = docs.select(text).mapInArrow(count, "gram long, n long").groupBy("gram").agg(F.sum("n").alias("n"))
        rows = counts.where((F.col("n") >= 16)).orderBy(F.desc("n")).limit(int(2 / share) + 1).collect()
        whole = next((r.n for r in rows if r.gram is None), 0)
        return np.sort(np.array([r.gram for r in rows if r.gram is not None and r.n > share * whole], np.uint64))

    def _packed(self, docs: DataFrame, id: str, text: str, hot: np.ndarray, buckets: int) -> DataFrame:
        """(bucket, blob): packed strings of one map unit for one bucket, each once, with count and first occurrence."""
        cutter = SuperKmers(self.width, self.gram, hot)

        def pack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            squeeze = zstandard.ZstdCompressor(level=6)
            for batch in units(batches, text):
                keys = ids(batch.column(id))
                low, head, tail, owner, first, begin, norm = cutter.cut(*utf8(batch.column(text)))
                data = norm.tobytes()
                found: dict[bytes, list] = {}
                words = head - first[owner]
                spans = zip((low % np.uint64(buckets)).tolist(), begin[head].tolist(), (begin[tail + 1] - 1).tolist(), keys[owner].tolist(), words.tolist(), strict=True)
                for b, s, e, d, k in spans:
                    x = data[s:e]
                    have = found.get(x)
                    if have is None:
                        found[x] = [b, d, k, 1]
                    else:
                        have[3] += 1
                        if (d, k) < (have[1], have[2]):
                            have[1], have[2] = d, k
                by: dict[int, list[bytes]] = {}
                for x in sorted(found):
                    by.setdefault(found[x][0], []).append(x)
                out_b, out_x = [], []
                for b, xs in by.items():
                    meta = np.array([found[x][1:] for x in xs], np.int64).T.tobytes()
                    out_b.append(b)
                    out_x.append(squeeze.compress(len(xs).to_bytes(8, "little") + meta + b"\n".join(xs)))
                yield pa.RecordBatch.from_arrays([pa.array(out_b, pa.int32()), pa.array(out_x, pa.binary())], ["bucket", "blob"])

        return docs.select(id, text).mapInArrow(pack, "bucket int, blob binary")

    def _answers(self, packed: DataFrame, buckets: int) -> DataFrame:
        """For each packed string that repeats or holds a repeated window: its first occurrence, and which windows start there first."""
        width = self.width

        def answer(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            found: dict[bytes, tuple[int, int, int]] = {}
            expand = zstandard.ZstdDecompressor()
            for batch in batches:
                for blob in batch.column("blob"):
                    data = expand.decompress(blob.as_py())
                    n = int.from_bytes(data[:8], "little")
                    d, k, c = np.frombuffer(data, np.int64, 3 * n, 8).reshape(3, n).tolist()
                    for x, *one in zip(data[8 + 24 * n :].split(b"\n"), d, k, c, strict=True):
                        have = found.get(x)
                        found[x] = tuple(one) if have is None else (*min(have[:2], tuple(one[:2])), have[2] + one[2])
            if not found:
                return
            xs = list(found)
            d, k, c = np.array(list(found.values()), np.int64).T
            mask, n = bucket_windows(xs, d, k, width)
            full = (np.uint64(1) << n.astype(np.uint64)) - np.uint64(1)
            told = np.flatnonzero((c > 1) | (mask != full))
            h = [xxhash.xxh3_128_intdigest(xs[i]) for i in told]
            signed = lambda x: np.array(x, np.uint64).astype(np.int64)
            cols = [signed([x >> 64 for x in h]), np.array([x & 0x7FFFFFFF for x in h], np.int32), d[told], k[told], mask[told].astype(np.int64), full[told].astype(np.int64)]
            yield pa.RecordBatch.from_arrays([pa.array(x) for x in cols], ["x1", "x2", "doc0", "word0", "fresh", "full"])

        return packed.repartitionById(buckets, F.col("bucket")).select("blob").mapInArrow(answer, "x1 long, x2 int, doc0 long, word0 long, fresh long, full long")

    def _occurrences(self, docs: DataFrame, id: str, text: str, hot: np.ndarray) -> DataFrame:
        cutter = SuperKmers(self.width, self.gram, hot)

        def occur(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for batch in units(batches, text):
                keys = ids(batch.column(id))
                _, head, tail, owner, first, begin, norm = cutter.cut(*utf8(batch.column(text)))
                data = norm.tobytes()
                h = b"".join([xxhash.xxh3_128_digest(data[s:e]) for s, e in zip(begin[head].tolist(), (begin[tail + 1] - 1).tolist(), strict=True)])
                h = np.frombuffer(h, ">i8").reshape(-1, 2).astype(np.int64)
                cols = [np.ascontiguousarray(h[:, 0]), (h[:, 1] & 0x7FFFFFFF).astype(np.int32), keys[owner], (head - first[owner]).astype(np.int32)]
                yield pa.RecordBatch.from_arrays([pa.array(x) for x in cols], ["x1", "x2", "doc", "word"])

        return docs.select(id, text).mapInArrow(occur, "x1 long, x2 int, doc long, word int")

    def marks(self, docs: DataFrame, id: str = "doc_id", text: str = "text") -> DataFrame:
        """(doc, marks): for each document with a repeated window, its (word, bits): windows from that word on that start earlier elsewhere."""
        ship(docs.sparkSession)
        buckets = max(int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions")), -(-input_bytes(docs) * 5 // BUCKET_BYTES))
        hot = self._hot(docs, id, text, 1 / (4 * buckets))
        answers = self._answers(self._packed(docs, id, text, hot, buckets), buckets)
        at = self._occurrences(docs, id, text, hot).join(answers, ["x1", "x2"])
        first = (F.col("doc") == F.col("doc0")) & (F.col("word") == F.col("word0"))
        bits = F.when(first, F.col("full").bitwiseXOR(F.col("fresh"))).otherwise(F.col("full"))
        return at.select("doc", "word", bits.alias("bits")).where("bits <> 0").groupBy("doc").agg(F.collect_list(F.struct("word", "bits")).alias("marks"))

    def apply(self, docs: DataFrame, id: str = "doc_id", text: str = "text") -> DataFrame:
        """docs with the kept words, joined by one space, as text, and n_words and n_removed; columns of those names are replaced."""
        width = self.width
        names = ["n_words", "n_removed"]
        keep = [c for c in docs.columns if c not in names]
        schema = T.StructType([T.StructField(f.name, f.dataType) for f in docs.schema if f.name in keep] + [T.StructField(c, T.LongType()) for c in names])

        def drop(batch: pa.RecordBatch, marks: dict[int, list[dict]]) -> pa.RecordBatch:
            texts, totals, gone = [], [], []
            for t, d in zip(batch.column(text).to_pylist(), ids(batch.column(id)).tolist(), strict=True):
                words = (t or "").encode().split()
                totals.append(len(words))
                found = marks.get(d)
                if found:
                    cover = np.zeros(len(words) + 1, np.int64)
                    at = np.array([x["word"] for x in found], np.int64)
                    bits = np.array([x["bits"] for x in found], np.int64)
                    on = np.unpackbits(bits.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").astype(bool)
                    i, j = np.nonzero(on)
                    start = at[i] + j
                    start = start[start + width <= len(words)]
                    np.add.at(cover, start, 1)
                    np.add.at(cover, start + width, -1)
                    words = [w for w, k in zip(words, (np.cumsum(cover)[:-1] == 0).tolist(), strict=True) if k]
                gone.append(totals[-1] - len(words))
                texts.append(b" ".join(words).decode())
            new = {text: pa.array(texts, pa.string()), "n_words": pa.array(totals, pa.int64()), "n_removed": pa.array(gone, pa.int64())}
            return pa.RecordBatch.from_arrays([new[c] if c in new else batch.column(c) for c in schema.names], schema.names)

        n_parts = max(docs.sparkSession.sparkContext.defaultParallelism, -(-input_bytes(docs) // PART_BYTES))
        part = F.pmod(F.xxhash64(F.coalesce(F.col(id).cast("long"), F.lit(_NULL_ID))), F.lit(n_parts)).cast("int")

        def pack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            """Rows in compressed blobs, one for each part and unit."""
            squeeze = zstandard.ZstdCompressor(level=3)
            for batch in units(batches, text, 4 << 20):
                parts = batch.column("_part").to_numpy(zero_copy_only=False)
                rows = batch.select(keep)
                out_p, out_x = [], []
                for p in np.unique(parts).tolist():
                    sink = pa.BufferOutputStream()
                    with pa.ipc.new_stream(sink, rows.schema) as writer:
                        writer.write_batch(rows.take(pa.array(np.flatnonzero(parts == p))))
                    out_p.append(p)
                    out_x.append(squeeze.compress(sink.getvalue().to_pybytes()))
                yield pa.RecordBatch.from_arrays([pa.array(out_p, pa.int32()), pa.array(out_x, pa.binary())], ["part", "blob"])

        def finish(rows: pa.Table, marked: pa.Table) -> pa.Table:
            marks = dict(zip(marked.column("doc").to_pylist(), marked.column("marks").to_pylist(), strict=True))
            expand = zstandard.ZstdDecompressor()
            batches = [b for x in rows.column("blob") for b in pa.ipc.open_stream(expand.decompress(x.as_py()))]
            return pa.Table.from_batches([drop(b, marks) for b in batches] or [pa.RecordBatch.from_pylist([], schema=pa.schema([]))])

        blobs = docs.select(*keep, part.alias("_part")).mapInArrow(pack, "part int, blob binary")
        marks = self.marks(docs, id, text).select("doc", "marks", F.pmod(F.xxhash64("doc"), F.lit(n_parts)).cast("int").alias("part"))
        return blobs.groupBy("part").cogroup(marks.groupBy("part")).applyInArrow(finish, schema)
