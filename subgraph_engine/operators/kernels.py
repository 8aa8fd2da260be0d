"""Intersections of sorted arrays outside the JVM, for the strategies that need them."""

from __future__ import annotations

from collections.abc import Sequence

import numpy as np
import pandas as pd
from pyspark.sql import functions as F
from pyspark.sql import types as T


def gallop(small: np.ndarray, large: np.ndarray) -> np.ndarray:
    """Values of small that are in large: exponential steps find a range for each value, a binary search in it the place; all at once."""
    if not len(small) or not len(large):
        return small[:0]
    low = np.zeros(len(small), np.int64)
    step = np.ones(len(small), np.int64)
    last = len(large) - 1
    while True:
        ahead = np.minimum(low + step, last)
        go = (large[ahead] < small) & (ahead > low)
        if not go.any():
            break
        low = np.where(go, ahead, low)
        step = np.where(go, step * 2, step)
    high = np.minimum(low + step, last)
    while (wide := low < high).any():
        mid = (low + high) // 2
        right = large[mid] < small
        low, high = np.where(wide & right, mid + 1, low), np.where(wide & ~right, mid, high)
    return small[large[np.minimum(low, last)] == small]


def gallop_intersect(lists: Sequence[np.ndarray]) -> np.ndarray:
    """Intersection of sorted arrays without repeats, the smallest first."""
    if not lists:
        return np.zeros(0, np.int64)
    out, *rest = sorted((np.asarray(x) for x in lists), key=len)
    for x in rest:
        out = gallop(out, x)
    return out


@F.pandas_udf(T.ArrayType(T.LongType()))
def gallop_arrays(a: pd.Series, b: pd.Series) -> pd.Series:
    return pd.Series([gallop_intersect([x, y]) for x, y in zip(a, b, strict=True)])


@F.pandas_udf(T.LongType())
def gallop_count(a: pd.Series, b: pd.Series) -> pd.Series:
    """Size of the intersection of two sorted arrays."""
    return pd.Series([len(gallop_intersect([x, y])) for x, y in zip(a, b, strict=True)])
