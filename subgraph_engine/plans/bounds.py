"""The largest output a pattern can have for given relation sizes."""

from __future__ import annotations

import math
from fractions import Fraction
from itertools import product

from ..pattern import PatternGraph


def fractional_cover(pattern: PatternGraph, sizes: dict[str, int] | None = None) -> dict[str, Fraction]:
    """Weights of the edges that cover each variable at least once, with the least sum of weight * log(size).

    For graphs an optimum has weights 0, 1/2 and 1 only, so they are tried out; patterns are small.
    """
    logs = {e.name: math.log(max(2, (sizes or {}).get(e.name, 10**6))) for e in pattern.edges}
    best, found = math.inf, {}
    for w in product((0, 1, 2), repeat=len(pattern.edges)):
        cover = {v: 0 for v in pattern.variables}
        for k, e in zip(w, pattern.edges, strict=True):
            cover[e.src] += k
            if e.dst != e.src:
                cover[e.dst] += k
        cost = sum(k * logs[e.name] for k, e in zip(w, pattern.edges, strict=True))
        if min(cover.values()) >= 2 and cost < best - 1e-9:
            best, found = cost, {e.name: Fraction(k, 2) for k, e in zip(w, pattern.edges, strict=True)}
    return found


def agm_bound(pattern: PatternGraph, sizes: dict[str, int]) -> float:
    cover = fractional_cover(pattern, sizes)
    return math.prod(float(max(0, sizes[n])) ** float(w) for n, w in cover.items() if w)
