"""URL filters: exact rule membership through a cascade of Bloom filters.

The rules' keys are host suffix plus path prefix. A cascade stores them in alternate levels: level 1 holds the listed keys, level 2 those
keys of the corpus that level 1 takes for listed, level 3 the listed keys that level 2 takes for unlisted, and so on until a level errs
for no key of the corpus. For every key of the corpus the answer is then exact, and a lookup needs neither a join nor the list.
"""

from __future__ import annotations

from collections.abc import Iterable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import ship

#: Most rules a cascade may hold: the filter travels to every executor, some 4 bytes a rule and doubling of the corpus.
MOST_RULES = 20_000_000
_LOWER = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


def split_url(url: str | None) -> tuple[str, str]:
    """Host and path of a url: after the first `://` up to `/`, `?`, `#`; then up to `?`, `#`. Both empty without `://` or for null."""
    rest = (url or "").partition("://")[2]
    ends = [i for c in "?#" if (i := rest.find(c)) >= 0]
    rest = rest[: min(ends)] if ends else rest
    slash = rest.find("/")
    host, path = (rest, "") if slash < 0 else (rest[:slash], rest[slash:])
    return host.translate(_LOWER), path


def keys_of(host: str, path: str, lengths: tuple[int, ...]) -> list[str]:
    """Every rule that could fit, longest first, the longer host first among equals. lengths: of the rules' paths."""
    if not host:
        return []
    hosts, at = [host], host.find(".")
    while at >= 0:
        hosts.append(host[at + 1 :])
        at = host.find(".", at + 1)
    found = [(len(h) + n, len(h), h + path[:n]) for h in hosts if h for n in lengths if n <= len(path)]
    return [k for _, _, k in sorted(found, key=lambda x: (-x[0], -x[1]))]


@dataclass
class Bloom:
    bits: np.ndarray
    hashes: int
    seed: int

    @classmethod
    def of(cls, keys: Iterable[str], rate: float, seed: int) -> Bloom:
        keys = list(keys)
        size = max(64, int(-len(keys) * np.log(rate) / np.log(2) ** 2) + 64) if keys else 64
        out = cls(np.zeros(-(-size // 8), np.uint8), max(1, round(-np.log2(rate))), seed)
        for k in keys:
            for i in out.places(k):
                out.bits[i >> 3] |= 1 << (i & 7)
        return out

    def places(self, key: str) -> list[int]:
        h = xxhash.xxh3_128_intdigest(key.encode(), self.seed)
        a, b, m = h & (2**64 - 1), (h >> 64) | 1, len(self.bits) * 8
        return [(a + i * b) % m for i in range(self.hashes)]

    def __contains__(self, key: str) -> bool:
        return all(self.bits[i >> 3] >> (i & 7) & 1 for i in self.places(key))


@dataclass
class Cascade:
    """Levels of Bloom filters; `key in cascade` is exact for the listed keys and for the universe it was built over."""

    levels: list[Bloom]

    @classmethod
    def finish(cls, first: Bloom, listed: set[str], taken: set[str]) -> Cascade:
        """first: over listed; taken: unlisted keys of the universe that first lets pass."""
        levels, ins, outs = [first], taken, listed
        while ins:
            level = Bloom.of(ins, 0.5, len(levels) + 1)
            levels.append(level)
            ins, outs = {k for k in outs if k in level}, ins
        return cls(levels)

    def __contains__(self, key: str) -> bool:
        for i, level in enumerate(self.levels):
            if key not in level:
                return i % 2 == 1
        return len(self.levels) % 2 == 1


class UrlFilter:
    """Allow and block rules like `example.com/en/`: a rule fits its host and all subdomains if the path starts with the rule's.

    rules: (rule, 'allow' or 'block'); the longest rule that fits decides, else `default`. Rules are at most MOST_RULES, a bound of what is
    broadcast; a larger list is refused rather than cut.
    """

    def __init__(self, rules: Iterable[tuple[str, str]], default: str = "allow"):
        self.rules = dict(rules)
        if len(self.rules) > MOST_RULES:
            raise ValueError(f"more than {MOST_RULES} rules")
        for rule, verdict in self.rules.items():
            if verdict not in ("allow", "block") or "/" not in rule:
                raise ValueError(f"no rule: {rule!r} {verdict!r}")
        self.default = default
        self.lengths = tuple(sorted({len(r) - r.find("/") for r in self.rules}))
        self.cascades: dict[str, Cascade] | None = None

    def _keys(self, urls: DataFrame, column: str, first: dict[str, Bloom] | None) -> DataFrame:
        """Keys of the corpus, each once for a record batch; with `first`, only (verdict, key) that it lets pass."""
        lengths = self.lengths

        def emit(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                keys = {k for u in batch.column(0).to_pylist() for k in keys_of(*split_url(u), lengths)}
                if first is None:
                    yield pa.RecordBatch.from_arrays([pa.array(list(keys), pa.string())], ["key"])
                else:
                    rows = [(v, k) for v, bloom in first.items() for k in keys if k in bloom]
                    yield pa.RecordBatch.from_arrays([pa.array([r[i] for r in rows], pa.string()) for i in (0, 1)], ["verdict", "key"])

        return urls.select(column).mapInArrow(emit, "key string" if first is None else "verdict string, key string")

    def fit(self, urls: DataFrame, column: str = "url") -> UrlFilter:
        """Build one cascade for each verdict over all keys of the corpus.

        The first level's rate is set so that it errs for fewer corpus keys than there are rules; these errors come to the driver, which
        bounds what is collected by the list, however large the corpus is.
        """
        ship(urls.sparkSession)
        universe = self._keys(urls, column, None).agg(F.approx_count_distinct("key", 0.05)).first()[0]
        listed = {v: {r for r, w in self.rules.items() if w == v} for v in ("allow", "block")}
        rate = {v: min(0.5, max(1e-12, 0.5**0.5 * len(x) / max(1, universe))) for v, x in listed.items()}
        first = {v: Bloom.of(x, rate[v], 1) for v, x in listed.items()}
        passed = self._keys(urls, column, first).distinct()
        taken: dict[str, set[str]] = {"allow": set(), "block": set()}
        for v, k in passed.toLocalIterator():
            if k not in listed[v]:
                taken[v].add(k)
        self.cascades = {v: Cascade.finish(first[v], listed[v], taken[v]) for v in listed}
        return self

    def judge(self, host: str, path: str) -> tuple[str | None, str]:
        for key in keys_of(host, path, self.lengths):
            for verdict, cascade in self.cascades.items():
                if key in cascade:
                    return key, verdict
        return None, self.default

    def apply(self, pages: DataFrame, column: str = "url") -> DataFrame:
        """pages with host, path, rule and verdict in place of any columns of those names; other columns stay.

        Null urls, and urls without `://`, have an empty host and path, no rule and the default verdict. Only urls that `fit` has seen
        are answered exactly; fit covers every row of the table it is given.
        """
        if self.cascades is None:
            self.fit(pages, column)
        own = UrlFilter.__new__(UrlFilter)
        own.rules, own.default, own.lengths, own.cascades = {}, self.default, self.lengths, self.cascades
        names = ["host", "path", "rule", "verdict"]
        keep = [c for c in pages.columns if c not in names]
        schema = T.StructType([pages.schema[c] for c in keep] + [T.StructField(n, T.StringType()) for n in names])

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                seen: dict[tuple[str, str], tuple[str | None, str]] = {}
                rows = []
                for u in batch.column(column).to_pylist():
                    at = split_url(u)
                    if at not in seen:
                        seen[at] = own.judge(*at)
                    rows.append(at + seen[at])
                new = [pa.array([r[i] for r in rows], pa.string()) for i in range(4)]
                yield pa.RecordBatch.from_arrays([*(batch.column(c) for c in keep), *new], [*keep, *names])

        return pages.select(*keep).mapInArrow(run, schema)
