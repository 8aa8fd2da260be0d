"""Near-duplicate documents by SimHash, with exact comparison in tiles.

Fingerprints within the radius agree on all but `radius` of the blocks that they are cut into, so pairs need comparing only inside the groups
that share such blocks. Inside a group, fingerprints stand in order of their population counts, which differ by at most the radius in a
linked pair; a tile of a frontier meets only the tiles within that range, by exclusive-or and bit counts. A search that takes each linked
fingerprint out at once leaves one edge for each fingerprint, however dense the group.
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import combinations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import components, cut, ship, units, utf8
from .quality_rules import word_spans

TILE = 2048
#: Distinct fingerprints up to which so many blocks are cut: a group stays a small share of them. Every choice finds all pairs.
BLOCKS = ((8_000_000, 1), (4_000_000_000, 2), (1 << 62, 3))


def fingerprints(raw: np.ndarray, at: np.ndarray, size: int, seed: int = 42) -> np.ndarray:
    """Of each text: bit i is one if over half of its shingles' hashes have it; zero without words."""
    lower = raw + np.where((raw >= 65) & (raw <= 90), np.uint8(32), np.uint8(0))
    starts, ends, first = word_spans(lower, at)
    n = len(at) - 1
    out = np.zeros(n, np.uint64)
    data = lower.tobytes()
    digest = xxhash.xxh64_intdigest
    hashes: list[int] = []
    owners, counts = [], []
    begin, stop = starts.tolist(), ends.tolist()
    single = np.zeros(len(starts), bool)  # whether the next word follows after exactly one space
    if len(starts) > 1:
        single[:-1] = (starts[1:] == ends[:-1] + 1) & (lower[np.minimum(ends[:-1], len(lower) - 1)] == 32)
    gaps = np.zeros(len(starts) + 1, np.int64)
    np.cumsum(~single, out=gaps[1:])
    for d in range(n):
        a, b = int(first[d]), int(first[d + 1])
        if a == b:
            continue
        k = min(size, b - a)
        plain = gaps[b - 1] == gaps[a]
        if plain:
            hashes += [digest(data[s:e], seed) for s, e in zip(begin[a : b - k + 1], stop[a + k - 1 : b], strict=True)]
        else:
            words = [data[s:e] for s, e in zip(begin[a:b], stop[a:b], strict=True)]
            hashes += [digest(b" ".join(words[i : i + k]), seed) for i in range(b - a - k + 1)]
        owners.append(d)
        counts.append(b - a - k + 1)
    if not owners:
        return out
    h = np.array(hashes, np.uint64)
    sums = np.zeros((len(owners), 64), np.int64)
    edge = np.concatenate([[0], np.cumsum(counts)])
    step = 1 << 17
    for lo in range(0, len(h), step):
        hi = min(len(h), lo + step)
        bits = np.unpackbits(h[lo:hi].view(np.uint8).reshape(-1, 8), axis=1, bitorder="little")
        a = int(np.searchsorted(edge, lo, side="right")) - 1
        b = int(np.searchsorted(edge, hi, side="left"))
        cuts = np.maximum(edge[a:b], lo) - lo
        sums[a:b] += np.add.reduceat(bits, cuts, axis=0, dtype=np.int64)
    on = 2 * sums > np.array(counts)[:, None]
    out[owners] = np.packbits(on, axis=1, bitorder="little").reshape(-1, 8).view(np.uint64)[:, 0]
    return out


def forest(group: np.ndarray, radius: int) -> list[tuple[int, int]]:
    """(fingerprint, representative) edges that connect what links connect in group, its distinct fingerprints; one edge each at most."""
    pop = np.bitwise_count(group)
    order = np.argsort(pop, kind="stable")
    left, pop = group[order], pop[order].astype(np.int64)
    out = []
    while len(left) > 1:
        root = left[0]
        front, front_pop = left[:1], pop[:1]
        left, pop = left[1:], pop[1:]
        while len(front) and len(left):
            near = np.zeros(len(left), bool)
            for i in range(0, len(front), TILE):
                tile, span = front[i : i + TILE], front_pop[i : i + TILE]
                lo, hi = np.searchsorted(pop, [span.min() - radius, span.max() + radius + 1])
                for j in range(lo, hi, TILE):
                    other = left[j : min(j + TILE, hi)]
                    near[j : j + len(other)] |= (np.bitwise_count(tile[:, None] ^ other[None, :]) <= radius).any(axis=0)
            front, front_pop = left[near], pop[near]
            left, pop = left[~near], pop[~near]
            out += [(int(x), int(root)) for x in front]
    return out


class SimHashDedup:
    """Fingerprints, links at `radius` or fewer differing bits, and components.

    A text without words (null, empty, white space) has fingerprint zero and is linked like any other. component_id is the smallest id
    reachable, null ids aside; it is null only if all ids are. Repeated rows are in one component. An empty table gives an empty result.
    """

    def __init__(self, shingle: int = 3, radius: int = 2):
        self.shingle, self.radius = shingle, radius

    def fingerprint(self, docs: DataFrame, id: str = "doc_id", text: str = "text") -> DataFrame:
        ship(docs.sparkSession)
        size = self.shingle

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for batch in units(batches, text):
                f = fingerprints(*utf8(batch.column(text)), size)
                yield pa.RecordBatch.from_arrays([batch.column(id), pa.array(f.view(np.int64))], [id, "fp"])

        return docs.select(id, text).mapInArrow(run, T.StructType([docs.schema[id], T.StructField("fp", T.LongType())]))

    def links(self, fps: DataFrame) -> DataFrame:
        """Edges (a, b) between fingerprints that connect exactly what links of at most `radius` bits connect. fps: distinct `fp`."""
        radius = self.radius
        n = fps.count()
        blocks = radius + next(extra for most, extra in BLOCKS if n <= most)
        edges = [round(i * 64 / blocks) for i in range(blocks + 1)]
        masks = []
        for kept in combinations(range(blocks), blocks - radius):
            m = sum(((1 << edges[b + 1]) - 1) ^ ((1 << edges[b]) - 1) for b in kept)
            masks.append(m - (1 << 64) if m >> 63 else m)
        keyed = fps.select("fp", F.explode(F.array(*[F.xxhash64(F.col("fp").bitwiseAND(F.lit(m)), F.lit(i)) for i, m in enumerate(masks)])).alias("key"))
        parts = max(1, min(4096, 1 + n * len(masks) // 200_000))

        def compare(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            rest_key, rest_fp = np.zeros(0, np.int64), np.zeros(0, np.uint64)

            def emit(key: np.ndarray, fp: np.ndarray) -> pa.RecordBatch:
                cuts = np.flatnonzero(np.append(True, key[1:] != key[:-1])) if len(key) else np.zeros(0, np.int64)
                sizes = np.diff(np.append(cuts, len(key)))
                a, b = [], []
                two = cuts[sizes == 2]
                near = two[np.bitwise_count(fp[two] ^ fp[two + 1]) <= radius]
                a.append(fp[near])
                b.append(fp[near + 1])
                for s, k in zip(cuts[sizes > 2].tolist(), sizes[sizes > 2].tolist(), strict=True):
                    pairs = forest(fp[s : s + k], radius)
                    if pairs:
                        x = np.array(pairs, np.uint64)
                        a.append(x[:, 0])
                        b.append(x[:, 1])
                return pa.RecordBatch.from_arrays([pa.array(np.concatenate(x).view(np.int64)) for x in (a, b)], ["a", "b"])

            for batch in batches:
                key = np.concatenate([rest_key, batch.column("key").to_numpy(zero_copy_only=False)])
                fp = np.concatenate([rest_fp, batch.column("fp").to_numpy(zero_copy_only=False).view(np.uint64)])
                if not len(key):
                    continue
                whole = int(np.searchsorted(key, key[-1], side="left"))
                yield emit(key[:whole], fp[:whole])
                rest_key, rest_fp = key[whole:], fp[whole:]
            yield emit(rest_key, rest_fp)

        dealt = keyed.repartition(max(parts, int(fps.sparkSession.conf.get("spark.sql.shuffle.partitions"))), "key").sortWithinPartitions("key")
        return dealt.mapInArrow(compare, "a long, b long")

    def classes(self, docs: DataFrame, id: str = "doc_id", text: str = "text") -> DataFrame:
        """(id, fp, root, component_id) of every row."""
        marked = cut(self.fingerprint(docs, id, text))
        fps = marked.groupBy("fp").agg(F.min(id).alias("_low"))
        roots = components(self.links(fps.select("fp")))
        rooted = fps.join(roots.withColumnRenamed("node", "fp"), "fp", "left").withColumn("root", F.coalesce("root", "fp"))
        lows = rooted.groupBy("root").agg(F.min("_low").alias("component_id"))
        return marked.join(rooted.select("fp", "root"), "fp").join(lows, "root").select(id, "fp", "root", "component_id")

    def apply(self, docs: DataFrame, id: str = "doc_id", text: str = "text") -> DataFrame:
        """(id, fingerprint as 16 hexadecimal digits, component_id)."""
        c = self.classes(docs, id, text)
        return c.select(id, F.lpad(F.lower(F.hex("fp")), 16, "0").alias("fingerprint"), "component_id")

    def keep_one(self, docs: DataFrame, id: str = "doc_id", text: str = "text") -> DataFrame:
        """One row of each component, that of the smallest id (null last), with the columns of docs."""
        size, schema = self.shingle, T.StructType([*docs.schema, T.StructField("_fp", T.LongType())])
        stay = self.classes(docs, id, text).groupBy("root").agg(F.min(F.struct(F.col(id).isNull().alias("no"), F.col(id).alias("id"), "fp")).alias("s"))
        stay = stay.select(F.col("s.id").alias("_id"), F.col("s.fp").alias("_of"))

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for batch in units(batches, text):
                f = fingerprints(*utf8(batch.column(text)), size)
                yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(f.view(np.int64))], schema.names)

        marked = docs.mapInArrow(run, schema)
        one = marked.join(stay, marked[id].eqNullSafe(stay["_id"]) & (marked["_fp"] == stay["_of"]))
        return one.dropDuplicates([id, "_fp"]).select(*docs.columns)
