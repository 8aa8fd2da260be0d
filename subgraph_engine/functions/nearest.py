"""The nearest vectors of each vector in its label, by matrix products over blocks.

A product in whatever order of summation picks the candidates, with a margin that covers rounding; only these are summed term by term, and
rounded as Spark rounds.
"""

from __future__ import annotations

from decimal import ROUND_HALF_UP, Decimal

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Vectors to a block, about; values of a product that are held at a time.
BLOCK, VALUES = 8192, 1 << 21
#: Decimals that similarities are rounded to.
DECIMALS = 9


def nearest_in_cells(unit: DataFrame, k: int) -> DataFrame:
    """(src, dst, sim): of unit (vec_id, label, u), vectors of length one, each vector's k nearest in each block of its label, at least."""
    sizes = unit.groupBy("label").agg(F.ceil(F.count("*") / BLOCK).cast("int").alias("_n"))
    dealt = unit.join(sizes, "label").withColumn("_own", F.pmod(F.xxhash64("vec_id"), F.col("_n")).cast("int"))
    other = F.explode(F.sequence(F.lit(0), F.col("_n") - 1))
    left = dealt.select("label", F.col("_own").alias("i"), other.alias("j"), F.col("vec_id").alias("id"), "u")
    right = dealt.select(F.col("label").alias("label"), other.alias("i"), F.col("_own").alias("j"), F.col("vec_id").alias("id"), F.col("u").alias("u"))
    values, scale, step = VALUES, 10**DECIMALS, Decimal(1).scaleb(-DECIMALS)

    def rounded(x: np.ndarray) -> np.ndarray:
        """Units of the last decimal, halves away from zero, as the shortest decimal that stands for each value has it."""
        size = np.abs(x) * scale
        out = np.floor(size + 0.5).astype(np.int64)
        for i in np.flatnonzero(np.abs(size - np.floor(size) - 0.5) < 1e-4).tolist():
            out[i] = int(Decimal(repr(abs(float(x[i])))).quantize(step, ROUND_HALF_UP).scaleb(DECIMALS))
        return np.where(x < 0, -out, out)

    def run(first: pa.Table, second: pa.Table) -> pa.Table:
        a, b = (t.column("id").to_numpy() for t in (first, second))
        u, w = (t.column("u").combine_chunks().values.to_numpy().reshape(t.num_rows, -1) for t in (first, second))
        found = []
        rows = max(1, values // max(1, len(b)))
        for s in range(0, len(a), rows):
            near = u[s : s + rows] @ w.T
            near[a[s : s + rows, None] == b[None, :]] = -np.inf
            least = np.partition(near, max(0, len(b) - k), axis=1)[:, max(0, len(b) - k)]
            x, y = np.nonzero((near >= (least - 3 / scale)[:, None]) & (near > -np.inf))
            exact = np.zeros(len(x))
            for d in range(u.shape[1]):
                exact += u[s + x, d] * w[y, d]
            sim = rounded(exact)
            order = np.lexsort((b[y], -sim, x))
            x, y, sim = x[order], y[order], sim[order]
            begin = np.flatnonzero(np.append(True, x[1:] != x[:-1])) if len(x) else np.zeros(0, np.int64)
            rank = np.arange(len(x)) - np.repeat(begin, np.diff(np.append(begin, len(x))))
            best = rank < k
            found.append((a[s + x[best]], b[y[best]], sim[best] / scale))
        return pa.table({c: np.concatenate([f[i] for f in found]) if found else np.zeros(0, t) for i, (c, t) in enumerate((("src", np.int64), ("dst", np.int64), ("sim", np.float64)))})

    keys = ("label", "i", "j")
    return left.groupBy(*keys).cogroup(right.groupBy(*keys)).applyInArrow(run, "src long, dst long, sim double")
