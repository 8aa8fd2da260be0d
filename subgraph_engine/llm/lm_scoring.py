"""Log probabilities of texts under a byte model by partial matching, and under single tokens, both learnt from the whole corpus.

The model is a trie of byte contexts with the counts of what follows. A symbol unseen in a context is reached by an escape to the context one
byte shorter, in which the symbols of the longer one are excluded. Counts are full at every order, so the symbols of a context are among those of
each shorter one; what is excluded after an escape is then known from sums, and the code length of each gram is computed once for the
corpus instead of once for each byte.

Nothing that grows with the corpus is broadcast or collected. Documents are dealt into units. A unit asks the shards of the trie and of the
vocabulary for its own distinct grams and words, bringing its counts along; a shard adds up, computes and answers; the unit
looks its documents up in the answers. Grams with the same last two context bytes share a shard, so all longer contexts that back off to
them do too; the counts of single bytes and byte pairs, a table of fixed size, are known to all.
"""

from __future__ import annotations

import zlib
from collections import Counter
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import forget, input_bytes, ship, stored, units, utf8

END = 256
SYMBOLS = 257
BITS = 9
#: Input bytes for each unit of documents, and for each shard of the trie and the vocabulary.
UNIT_INPUT, SHARD_INPUT = 6 << 20, 16 << 20
#: Text bytes whose grams are sorted at a time: few enough for the processor's cache.
STEP_BYTES = 1 << 18


def is_train(id_text: str, folds: int = 7, held: int = 2) -> bool:
    return zlib.crc32(id_text.encode()) % folds != held


def lowered(raw: np.ndarray) -> np.ndarray:
    return raw + np.where((raw >= 65) & (raw <= 90), np.uint8(32), np.uint8(0))


def gram_codes(raw: np.ndarray, at: np.ndarray, order: int) -> tuple[np.ndarray, np.ndarray]:
    """For each symbol of each text, its end included: length and symbols of the gram that ends there, as one integer; and first places."""
    n = len(at) - 1
    lens = np.diff(at)
    first = at + np.arange(n + 1)
    sym = np.full(first[-1], END, np.int64)
    owner = np.repeat(np.arange(n), lens)
    sym[np.arange(len(raw)) + owner] = raw
    place = np.arange(first[-1]) - np.repeat(first[:-1], lens + 1)
    code = sym.copy()
    for k in range(1, order + 1):
        code[k:] |= np.where(place[k:] >= k, sym[:-k] << (BITS * k), 0)
    return code | (np.minimum(place, order) + 1) << 56, first


def drop_first(code: np.ndarray) -> np.ndarray:
    """The grams without their first symbol. All have the same length."""
    length = int(code[0] >> 56) if len(code) else 1
    return code & ((1 << BITS * (length - 1)) - 1) | (length - 1) << 56


def sums_by(code: np.ndarray, n: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    u, inv = np.unique(code, return_inverse=True)
    return u, np.bincount(inv, weights=n, minlength=len(u)).astype(np.int64) if len(u) else np.zeros(0, np.int64)


class Level:
    """Counts of one order: of grams, and of their contexts' totals, distinct symbols and those symbols' mass one order lower."""

    def __init__(self, code: np.ndarray, n: np.ndarray, lower: Level | None):
        seen = n > 0
        self.code, self.n = code[seen], n[seen]
        context = self.code >> BITS
        self.context, head = np.unique(context, return_index=True)
        add = lambda x: np.add.reduceat(x, head) if len(head) else np.zeros(0, np.int64)
        self.total, self.kinds = add(self.n), np.diff(np.append(head, len(context)))
        self.mass = add(lower.count(drop_first(self.code))) if lower is not None and len(self.code) else np.zeros(len(head), np.int64)

    def count(self, code: np.ndarray) -> np.ndarray:
        if not len(self.code):
            return np.zeros(len(code), np.int64)
        i = np.minimum(np.searchsorted(self.code, code), len(self.code) - 1)
        return np.where(self.code[i] == code, self.n[i], 0)

    def at(self, code: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Total, kinds and lower mass of the grams' contexts; zeros for unseen contexts."""
        if not len(self.context):
            zero = np.zeros(len(code), np.int64)
            return zero, zero, zero
        context = code >> BITS
        i = np.minimum(np.searchsorted(self.context, context), len(self.context) - 1)
        there = self.context[i] == context
        return tuple(np.where(there, x[i], 0) for x in (self.total, self.kinds, self.mass))


def log_probs(code: np.ndarray, levels: list[Level]) -> np.ndarray:
    """log10 of each gram's last symbol given the others. code: grams of one length; levels: by order, at least as many as the length."""
    out = np.zeros(len(code))
    done = np.zeros(len(code), bool)
    out_kinds = np.zeros(len(code), np.int64)  # excluded symbols, and their mass in the present context
    out_mass = np.zeros(len(code), np.int64)
    for order in range(int(code[0] >> 56) - 1 if len(code) else -1, -1, -1):
        level = levels[order]
        total, kinds, mass = level.at(code)
        n = level.count(code)
        left, new = total - out_mass, kinds - out_kinds
        scale = np.maximum(left + new, 1)
        hit = ~done & (n > 0)
        out[hit] += np.log10(n[hit] / scale[hit])
        done |= hit
        escape = ~done & (new > 0)
        out[escape] += np.log10(new[escape] / scale[escape])
        here = kinds > 0
        out_kinds, out_mass = np.where(here, kinds, out_kinds * 0), np.where(here, mass, out_mass * 0)
        if order:
            code = drop_first(code)
    out[~done] -= np.log10(np.maximum(1, SYMBOLS - out_kinds[~done]))
    return out


def low_levels(pairs: np.ndarray, singles: np.ndarray) -> list[Level]:
    """Orders 0 and 1 from counts of (byte, symbol) pairs and of all symbols."""
    at = np.flatnonzero(singles)
    zero = Level(at | 1 << 56, singles[at], None)
    at = np.flatnonzero(pairs)
    return [zero, Level((at // SYMBOLS) << BITS | at % SYMBOLS | 2 << 56, pairs[at], zero)]


def upper_levels(code: np.ndarray, n: np.ndarray, order: int, low: list[Level]) -> list[Level]:
    """All orders from the counts of the longest grams and of the shorter ones at texts' beginnings."""
    length = code >> 56
    full: dict[int, tuple[np.ndarray, np.ndarray]] = {}
    for k in range(order + 1, 2, -1):
        c, m = code[length == k], n[length == k]
        if k + 1 in full and len(full[k + 1][0]):
            c, m = np.concatenate([c, drop_first(full[k + 1][0])]), np.concatenate([m, full[k + 1][1]])
        full[k] = sums_by(c, m)
    levels = list(low)
    for k in range(3, order + 2):
        levels.append(Level(*full[k], levels[-1]))
    return levels


class LmScorer:
    """held_out, n_tokens, n_known, train_tokens, base_score and score of every text.

    Training texts are those whose id, as text, has a CRC-32 that leaves another remainder than `held` modulo `folds`; a null id counts as
    the empty text. Texts are lower-cased (A-Z). A null or empty text has its end as the only token and symbol. Without training texts,
    every symbol is as likely as any other. Ids need not be distinct. An empty table gives an empty result.
    """

    def __init__(self, order: int = 4, folds: int = 7, held: int = 2):
        if not 2 <= order <= 5:
            raise ValueError("order is 2 to 5")
        self.order, self.folds, self.held = order, folds, held

    def _table(self, docs: DataFrame, text: str):
        """Counts of symbols and byte pairs, and of tokens, of the training texts: a table of 257 * 257 numbers at most."""

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            sums = np.zeros(SYMBOLS * SYMBOLS + 1, np.int64)
            for batch in units((b.filter(b.column("train")) for b in batches), text, STEP_BYTES):
                raw, at = utf8(batch.column(text))
                code, _ = gram_codes(lowered(raw), at, 1)
                first = (code >> 56) == 1
                pair = np.where(first, 256, code >> BITS & 511) * SYMBOLS + (code & 511)
                sums[:-1] += np.bincount(pair, minlength=SYMBOLS * SYMBOLS)
                sums[-1] += sum(len(t.encode().split()) + 1 for t in batch.column(text).fill_null("").to_pylist())
            at = np.flatnonzero(sums)
            yield pa.RecordBatch.from_arrays([pa.array(at), pa.array(sums[at])], ["k", "n"])

        rows = docs.mapInArrow(run, "k long, n long").groupBy("k").agg(F.sum("n").alias("n")).collect()
        sums = np.zeros(SYMBOLS * SYMBOLS + 1, np.int64)
        for r in rows:
            sums[r.k] = r.n
        pairs = sums[:-1].reshape(SYMBOLS, SYMBOLS)
        return pairs[:256].ravel(), pairs.sum(axis=0), int(sums[-1])

    def apply(self, docs: DataFrame, id: str = "doc_id", text: str = "text") -> DataFrame:
        ship(docs.sparkSession)
        spark, order = docs.sparkSession, self.order
        crc = F.crc32(F.coalesce(F.col(id).cast("string"), F.lit("")).cast("binary"))
        size = input_bytes(docs)
        cores = spark.sparkContext.defaultParallelism
        n_units, n_shards = max(cores, -(-size // UNIT_INPUT)), max(cores, -(-size // SHARD_INPUT))
        base = docs.select(F.col(id), F.col(text), (crc % self.folds != self.held).alias("train"))
        pairs, singles, n_train = self._table(base, text)
        low = low_levels(pairs, singles)
        unit = F.pmod(F.xxhash64(F.coalesce(F.col(id).cast("string"), F.lit("")), F.length(text)), F.lit(n_units)).cast("int")
        dealt = base.withColumn("unit", unit)

        def shard_of(code: np.ndarray) -> np.ndarray:
            key = (code >> BITS) & ((1 << 2 * BITS) - 1)
            return ((key * 0x9E3779B1 >> 12) & 0x7FFFFFFF) % n_shards

        def words_of(batch: pa.RecordBatch) -> list[list[bytes]]:
            return [t.encode().lower().split() for t in batch.column(text).fill_null("").to_pylist()]

        def ask(table: pa.Table) -> pa.Table:
            squeeze = zstandard.ZstdCompressor(level=3)
            words: dict[bytes, int] = {}
            codes, counts = [np.zeros(0, np.int64)], [np.zeros(0, np.int64)]
            for batch in units(table.to_batches(), text, STEP_BYTES):
                train = batch.column("train").to_numpy(zero_copy_only=False)
                for ws, t in zip(words_of(batch), train.tolist(), strict=True):
                    for w, n in Counter(ws).items():
                        words[w] = words.get(w, 0) + (n if t else 0)
                raw, at = utf8(batch.column(text))
                code, first = gram_codes(lowered(raw), at, order)
                learn = np.repeat(train, np.diff(first))
                u, n = np.unique(code[learn], return_counts=True)
                other = np.unique(code[~learn])
                codes += [u, other]
                counts += [n, np.zeros(len(other), np.int64)]
                if sum(map(len, codes)) > 4 * len(codes[0]) + 1_000_000:
                    u, n = sums_by(np.concatenate(codes), np.concatenate(counts))
                    codes, counts = [u], [n]
            code, n = sums_by(np.concatenate(codes), np.concatenate(counts))
            far = (code >> 56) > 2
            code, n = code[far], n[far]
            rows = []
            shard = shard_of(code)
            for s in np.unique(shard).tolist():
                own = shard == s
                rows.append(("g", s, squeeze.compress(np.diff(code[own], prepend=0).tobytes() + n[own].tobytes())))
            by: dict[int, list[bytes]] = {}
            for w in sorted(words):
                by.setdefault(zlib.crc32(w) % n_shards, []).append(w)
            for s, ws in by.items():
                rows.append(("w", s, squeeze.compress(np.array([len(ws)] + [words[w] for w in ws], np.int64).tobytes() + b"\n".join(ws))))
            u = table.column("unit")[0].as_py()
            return pa.table({"unit": pa.array([u] * len(rows), pa.int32()), "kind": pa.array([r[0] for r in rows], pa.string()), "shard": pa.array([r[1] for r in rows], pa.int32()), "blob": pa.array([r[2] for r in rows], pa.binary())})

        def answer(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            squeeze, expand = zstandard.ZstdCompressor(level=3), zstandard.ZstdDecompressor()
            grams: dict[int, list] = {}
            total: dict[bytes, int] = {}
            asked = []
            for batch in batches:
                for r in batch.to_pylist():
                    data = expand.decompress(r["blob"])
                    if r["kind"] == "g":
                        c, n = np.frombuffer(data, np.int64).reshape(2, -1)
                        grams.setdefault(r["shard"], []).append((r["unit"], np.cumsum(c), n))
                    else:
                        k = int.from_bytes(data[:8], "little")
                        n = np.frombuffer(data, np.int64, k, 8)
                        ws = data[8 + 8 * k :].split(b"\n")
                        for w, c in zip(ws, n.tolist(), strict=True):
                            total[w] = total.get(w, 0) + c
                        asked.append((r["unit"], r["shard"], ws))
            out = []
            for s, parts in grams.items():
                code, n = sums_by(np.concatenate([c for _, c, _ in parts]), np.concatenate([n for _, _, n in parts]))
                levels = upper_levels(code, n, order, low)
                value = np.zeros(len(code))
                for k in range(3, order + 2):
                    own = (code >> 56) == k
                    value[own] = log_probs(code[own], levels)
                out += [(u, "g", s, squeeze.compress(value[np.searchsorted(code, c)].tobytes()), 0) for u, c, _ in parts]
            known = sum(c > 0 for c in total.values())
            for i, (u, s, ws) in enumerate(asked):
                out.append((u, "w", s, squeeze.compress(np.array([total[w] for w in ws], np.int64).tobytes()), known if i == 0 else 0))
            kinds = [pa.int32(), pa.string(), pa.int32(), pa.binary(), pa.int64()]
            yield pa.RecordBatch.from_arrays([pa.array([r[i] for r in out], k) for i, k in enumerate(kinds)], ["unit", "kind", "shard", "blob", "known"])

        dealt = dealt.repartition(n_units, "unit")
        asked = dealt.groupBy("unit").applyInArrow(ask, "unit int, kind string, shard int, blob binary")
        answers = stored(asked.repartitionById(n_shards, F.col("shard")).mapInArrow(answer, "unit int, kind string, shard int, blob binary, known long"), "lm-answers")
        v = answers.agg(F.sum("known")).first()[0] or 0
        end_count = int(singles[END])
        denominator = np.log10(n_train + v + (end_count > 0) + 1)

        def score(docs_of: pa.Table, told: pa.Table) -> pa.Table:
            expand = zstandard.ZstdDecompressor()
            grams, counts = {}, {}
            for r in told.to_pylist():
                (grams if r["kind"] == "g" else counts)[r["shard"]] = np.frombuffer(expand.decompress(r["blob"]), np.float64 if r["kind"] == "g" else np.int64)
            words: set[bytes] = set()
            steps = []
            for batch in units(docs_of.to_batches(), text, STEP_BYTES):
                raw, at = utf8(batch.column(text))
                c, first = gram_codes(lowered(raw), at, order)
                u = np.unique(c)
                in_docs = words_of(batch)
                for ws in in_docs:
                    words.update(ws)
                steps.append((u, np.searchsorted(u, c).astype(np.int32), first, in_docs))
            code = np.unique(np.concatenate([u for u, *_ in steps])) if steps else np.zeros(0, np.int64)
            value = np.zeros(len(code))
            length = code >> 56
            shard = np.where(length > 2, shard_of(code), -1)
            for s in np.unique(shard).tolist():
                if s >= 0:
                    value[shard == s] = grams[s]
            for k in (1, 2):
                value[length == k] = log_probs(code[length == k], low)
            by: dict[int, list[bytes]] = {}
            for w in sorted(words):
                by.setdefault(zlib.crc32(w) % n_shards, []).append(w)
            tally = {w: c for s, ws in by.items() for w, c in zip(ws, counts[s].tolist(), strict=True)}
            logs = dict(zip(tally, np.log10(np.fromiter(tally.values(), np.int64, len(tally)) + 1).tolist(), strict=True))
            end_log = float(np.log10((end_count if n_train else 0) + 1))
            n_tokens, n_known, base_score, total = [], [], [], []
            for u, place, first, in_docs in steps:
                v_at = value[np.searchsorted(code, u)][place]
                total += np.add.reduceat(v_at, first[:-1]).tolist() if len(first) > 1 else []
                for ws in in_docs:
                    found = list(map(logs.__getitem__, ws))  # zero for an unseen word alone
                    n_tokens.append(len(ws) + 1)
                    n_known.append(len(ws) - found.count(0.0) + (end_count > 0))
                    base_score.append(float(sum(found) + end_log - (len(ws) + 1) * denominator))
            return pa.table({
                id: docs_of.column(id), "held_out": pa.array([not t for t in docs_of.column("train").to_pylist()]), "n_tokens": pa.array(n_tokens, pa.int64()), "n_known": pa.array(n_known, pa.int64()),
                "train_tokens": pa.array([n_train] * len(n_tokens), pa.int64()), "base_score": pa.array(base_score, pa.float64()), "score": pa.array(total, pa.float64()),
            })

        fields = [docs.schema[id], T.StructField("held_out", T.BooleanType())] + [T.StructField(c, T.LongType()) for c in ("n_tokens", "n_known", "train_tokens")] + [T.StructField(c, T.DoubleType()) for c in ("base_score", "score")]
        self.forget = lambda: forget(answers)
        return dealt.groupBy("unit").cogroup(answers.select("unit", "kind", "shard", "blob").repartition(n_units, "unit").groupBy("unit")).applyInArrow(score, T.StructType(fields))
