"""Two-edge paths a -> b -> z counted by their ends, for patterns that are pairs of such paths.

A diamond is two paths with the same ends, so its instances follow from the number of paths between each two ends and need no row each. Both
relations are dealt into cells, a range of a by a range of z; an edge goes to those cells alone in which another continues it. A cell has all
paths between its ends, so no path is shuffled.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from functools import reduce
from math import ceil, isqrt

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: Edges to a range of ends, about; paths that a cell makes at a time, unless one start has more.
RANGE_EDGES, PATHS = 200_000, 4_000_000
#: The same for edges that travel packed; rows of triples that are packed at a time.
PACKED_EDGES, PACK_ROWS = 3_000_000, 500_000


def bounds(edges: DataFrame, end: str, ranges: int) -> list[int]:
    """The values that part `end` into about equal ranges."""
    if ranges < 2:
        return []
    found = edges.agg(F.percentile_approx(end, [i / ranges for i in range(1, ranges)], 10 * ranges)).first()[0]
    return sorted(set(found or []))


def place(end: str, at: list[int]) -> Column:
    """The range of a value."""
    return reduce(Column.__add__, [(F.col(end) > x).cast("int") for x in at], F.lit(0))


def paths_between(first: pa.Table, second: pa.Table, most: int) -> Iterator[tuple]:
    """Paths as row numbers of first, in order of a, and second, in order of b; some starts at a time with all their paths."""
    a, b, keys = (t.column(c).to_numpy() for t, c in ((first, "a"), (first, "b"), (second, "b")))
    low, high = np.searchsorted(keys, b, "left"), np.searchsorted(keys, b, "right")
    ends = np.concatenate([[0], np.cumsum(high - low)])
    starts = np.concatenate([np.flatnonzero(np.append(True, a[1:] != a[:-1])), [len(a)]])
    s = 0
    while s < len(starts) - 1:
        e = int(np.searchsorted(ends[starts], ends[starts[s]] + most, "right")) - 1
        e = min(max(e, s + 1), len(starts) - 1)
        x, y = starts[s], starts[e]
        sizes = (high - low)[x:y]
        l = np.repeat(np.arange(x, y), sizes)
        r = np.arange(len(l)) - np.repeat(ends[x:y] - ends[x], sizes) + np.repeat(low[x:y], sizes)
        if len(l):
            yield l, r
        s = e


def in_cells(left: DataFrame, right: DataFrame, count: Callable[[Iterator[tuple], pa.Table, pa.Table], pa.Table], schema: str) -> DataFrame:
    """count() of each cell. left: (a, b, ...), right: (b, z, ...), without repeated pairs.

    count gets the paths, some starts at a time with all their paths, as row numbers of both tables, and both tables.
    """
    left, right = left.where("a IS NOT NULL AND b IS NOT NULL"), right.where("b IS NOT NULL AND z IS NOT NULL")
    right = right.select(*[F.col(c).alias(c) for c in right.columns])  # both may be made of one frame
    n = max(left.count(), right.count())
    k = max(isqrt(left.sparkSession.sparkContext.defaultParallelism), ceil(n / RANGE_EDGES))
    rows, columns = bounds(left, "a", k), bounds(right, "z", k)
    wide = len(columns) + 1
    left, right = left.withColumn("_i", place("a", rows)), right.withColumn("_j", place("z", columns))
    to = right.groupBy("b").agg(F.collect_set("_j").alias("_js"))
    out_of = left.groupBy("b").agg(F.collect_set("_i").alias("_is"))
    cell = lambda i, j: (F.col(i).cast("long") * wide + F.col(j)).alias("_cell")
    left_names, right_names = [c for c in left.columns if c != "_i"], [c for c in right.columns if c != "_j"]
    left = left.join(to, "b").select(*left_names, "_i", F.explode("_js").alias("_j")).select(*left_names, cell("_i", "_j"))
    right = right.join(out_of, "b").select(*right_names, "_j", F.explode("_is").alias("_i")).select(*right_names, cell("_i", "_j"))
    most = PATHS

    def run(first: pa.Table, second: pa.Table) -> pa.Table:
        first, second = first.sort_by("a"), second.sort_by("b")
        return count(paths_between(first, second, most), first, second)

    return left.groupBy("_cell").cogroup(right.groupBy("_cell")).applyInArrow(run, schema)


def packed(x: np.ndarray) -> bytes:
    """Integers from their smallest on, in as few bytes each as they need, compressed."""
    low = int(x.min())
    x = (x - low).astype(np.min_scalar_type(int(x.max()) - low))
    return np.array([low, x.itemsize], np.int64).tobytes() + pa.compress(x.tobytes(), "zstd", asbytes=True)


def unpacked(raw: bytes, n: int) -> np.ndarray:
    low, width = np.frombuffer(raw, np.int64, 2).tolist()
    return np.frombuffer(pa.decompress(raw[16:], n * width, "zstd", asbytes=True), f"u{width}").astype(np.int64) + low


def packed_path_pairs(triples: DataFrame, n: int, rows: list[int], columns: list[int]) -> DataFrame:
    """(z, cnt): `path_pairs` by end, apart, of the distinct edges a -> b and b -> z in the rows of triples (a, b, z), about n.

    rows and columns part a and z into ranges. Triples are shuffled by b once; both kinds of edges of a b are made distinct there and go to the
    cells as compressed blocks, in place of a row for each edge and cell.
    """
    triples = triples.where("b IS NOT NULL").withColumn("_bucket", F.pmod(F.xxhash64("b"), F.lit(max(1, ceil(n / PACK_ROWS)))))
    rows, columns, most = np.array(rows, np.int64), np.array(columns, np.int64), PATHS
    wide = len(columns) + 1

    def distinct(t: pa.Table, end: str) -> tuple[np.ndarray, np.ndarray]:
        t = t.select(["b", end])
        t = t.filter(t.column(end).is_valid()).group_by(["b", end]).aggregate([]).sort_by([("b", "ascending"), (end, "ascending")])
        return t.column("b").to_numpy(), t.column(end).to_numpy()

    def pack(t: pa.Table) -> pa.Table:
        sides = [distinct(t, "a"), distinct(t, "z")]
        middles = np.unique(np.concatenate([b for b, _ in sides]))
        at = [np.searchsorted(middles, b) for b, _ in sides]
        ranges = [np.searchsorted(bounds, end) for bounds, (_, end) in zip((rows, columns), sides, strict=True)]
        has = [np.zeros((k + 1, len(middles)), bool) for k in (len(rows), len(columns))]
        for side in (0, 1):
            has[side][ranges[side], at[side]] = True
        out = {"_cell": [], "left": [], "n": [], "bs": [], "ends": []}
        for side in (0, 1):
            b, end = sides[side]
            for mine in np.unique(ranges[side]).tolist():
                own = np.flatnonzero(ranges[side] == mine)
                for other in np.flatnonzero(has[1 - side].any(axis=1)).tolist():
                    go = own[has[1 - side][other, at[side][own]]]
                    if len(go):
                        i, j = (mine, other) if side == 0 else (other, mine)
                        for name, value in zip(out, (i * wide + j, side == 0, len(go), packed(np.diff(b[go], prepend=0)), packed(end[go])), strict=True):
                            out[name].append(value)
        return pa.table(out, pa.schema([("_cell", pa.int64()), ("left", pa.bool_()), ("n", pa.int64()), ("bs", pa.binary()), ("ends", pa.binary())]))

    def run(blocks: pa.Table) -> pa.Table:
        both = {True: [], False: []}
        for left, n, bs, ends in zip(*[blocks.column(c) for c in ("left", "n", "bs", "ends")], strict=True):
            both[left.as_py()].append((np.cumsum(unpacked(bs.as_py(), n.as_py())), unpacked(ends.as_py(), n.as_py())))
        sides = []
        for left, name, by in ((True, "a", 1), (False, "z", 0)):
            columns = [np.concatenate([block[c] for block in both[left]]) for c in (0, 1)]
            order = np.argsort(columns[by], kind="stable")
            sides.append(pa.table({"b": columns[0][order], name: columns[1][order]}))
        return ends_of_pairs(paths_between(*sides, most), *sides, apart=True)

    blocks = triples.groupBy("_bucket").applyInArrow(pack, "_cell long, left boolean, n long, bs binary, ends binary")
    return blocks.groupBy("_cell").applyInArrow(run, "z long, cnt long")


def ends_of_pairs(paths: Iterator[tuple], first: pa.Table, second: pa.Table, apart: bool) -> pa.Table:
    """(z, cnt): pairs of the paths of a cell with the same ends, ordered."""
    a, z = first.column("a").to_numpy(), second.column("z").to_numpy()
    ends, z = np.unique(z, return_inverse=True)
    out = np.zeros(len(ends), np.int64)
    for l, r in paths:
        start = a[l[0] : l[-1] + 1]
        start = np.cumsum(np.append(False, start[1:] != start[:-1]))
        key = start[l - l[0]] * len(ends) + z[r]
        size = (int(start[-1]) + 1) * len(ends)
        if size <= 4 * len(key):
            n = np.bincount(key, minlength=size).reshape(-1, len(ends))
            out += np.einsum("ij,ij->j", n, n) - (n.sum(axis=0) if apart else 0)
        else:
            key, n = np.unique(key, return_counts=True)
            np.add.at(out, key % len(ends), n * (n - 1) if apart else n * n)
    return pa.table({"z": pa.array(ends, pa.int64()), "cnt": pa.array(out)})


def path_pairs(left: DataFrame, right: DataFrame, by_end: bool = False, apart: bool = False) -> DataFrame:
    """(cnt), by_end: (z, cnt): pairs of paths with the same ends, ordered, a path with itself too unless they have to be apart.

    Sums of cells; whoever reads them adds them up.
    """

    def count(paths: Iterator[tuple], first: pa.Table, second: pa.Table) -> pa.Table:
        found = ends_of_pairs(paths, first, second, apart)
        return found if by_end else pa.table({"cnt": pa.array([int(found.column("cnt").to_numpy().sum())], pa.int64())})

    return in_cells(left.select("a", "b"), right.select("b", "z"), count, "z long, cnt long" if by_end else "cnt long")


def diamond_changes(edges: DataFrame) -> DataFrame:
    """(t, emerged, deleted) of the diamond, from edges' lifetimes (src, dst, born, gone).

    A path lives from its later birth to its earlier death. Of two ends, with L paths before a batch, S of which outlive it and N after it,
    N * N - S * S diamonds emerge and L * L - S * S are deleted.
    """
    never = 2**31 - 1

    def count(paths: Iterator[tuple], first: pa.Table, second: pa.Table) -> pa.Table:
        value = lambda t, c: t.column(c).fill_null(never).to_numpy().astype(np.int64)
        a, z = value(first, "a"), value(second, "z")
        born, gone = [value(t, "born") for t in (first, second)], [value(t, "gone") for t in (first, second)]
        ends, z = np.unique(z, return_inverse=True)
        made, lost = {}, {}
        for l, r in paths:
            _, start = np.unique(a[l[0] : l[-1] + 1], return_inverse=True)
            key = start[l - l[0]].astype(np.int64) * len(ends) + z[r]
            since, until = np.maximum(born[0][l], born[1][r]), np.minimum(gone[0][l], gone[1][r])
            ever = since < until
            key, since, until = key[ever], since[ever], until[ever]
            dies = until < never
            key, t, down = np.concatenate([key, key[dies]]), np.concatenate([since, until[dies]]), np.repeat([0, 1], [len(key), int(dies.sum())])
            order = np.lexsort((t, key))
            key, t, down = key[order], t[order], down[order]
            if not len(key):
                continue
            new = np.flatnonzero(np.append(True, (key[1:] != key[:-1]) | (t[1:] != t[:-1])))
            fewer = np.add.reduceat(down, new)
            more = np.diff(np.append(new, len(key))) - fewer
            key, t = key[new], t[new]
            total = np.cumsum(more - fewer)
            own = np.flatnonzero(np.append(True, key[1:] != key[:-1]))
            total -= np.repeat((total - more + fewer)[own], np.diff(np.append(own, len(key))))
            before = total - more + fewer
            stay = before - fewer
            for into, n in ((made, total * total - stay * stay), (lost, before * before - stay * stay)):
                at, i = np.unique(t, return_inverse=True)
                sums = np.zeros(len(at), np.int64)
                np.add.at(sums, i, n)
                for x, y in zip(at.tolist(), sums.tolist(), strict=True):
                    into[x] = into.get(x, 0) + y
        at = sorted(x for x in made if x > 0)
        return pa.table({"t": pa.array(at, pa.int32()), "emerged": pa.array([made[x] for x in at], pa.int64()), "deleted": pa.array([lost[x] for x in at], pa.int64())})

    left = edges.select(F.col("src").alias("a"), F.col("dst").alias("b"), "born", "gone")
    right = edges.select(F.col("src").alias("b"), F.col("dst").alias("z"), "born", "gone")
    cells = in_cells(left, right, count, "t int, emerged long, deleted long")
    return cells.groupBy("t").agg(F.sum("emerged").alias("emerged"), F.sum("deleted").alias("deleted"))
