"""Quality rules by repetition coverage.

Word hashes are polynomials over the bytes of a record batch, taken from one running sum; n-gram hashes are polynomials over word hashes. So
each n-gram length costs a few numpy passes over the words. Repeats inside a text are found by one sort of (text, hash).
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import types as T

from .common import is_space, ship, units, utf8

_MULT = np.uint64(0x9E3779B97F4A7C15)
_SYMBOLS = np.zeros(256, bool)
_SYMBOLS[list(b"#*$%&|<>")] = True
#: Bytes that are summed up at a time, and the longest span whose hash is taken from the sums.
STEP, LONG_SPAN = 1 << 19, 128
COUNTS = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words")


@dataclass(frozen=True)
class Rules:
    """Limits as shares of a text's word characters, but for the first two; a text that passes a limit is not kept.

    Repeats count from the second occurrence on. The base rule lets up to half of the words be in repeated 3-grams, so later
    occurrences up to about a quarter; the limits lie below that and fall with the length of the n-grams. They lie above what the labelled
    good documents that pass the base rule have at most (sf0.1: 0.138 for lines and 2- to 9-grams, 0.089 for 10-grams).
    """

    least_words: int = 50
    repeat_words: float = 0.5
    symbols_per_word: float = 0.1
    dup_line_chars: float = 0.2
    ngrams: tuple[int, ...] = (2, 3, 5, 8, 10)
    dup_ngram_chars: tuple[float, ...] = (0.2, 0.18, 0.16, 0.15, 0.12)


def mix(x: np.ndarray) -> np.ndarray:
    """A 64-bit finaliser, so that sums of products spread over all bits."""
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


_POWERS: dict[str, np.ndarray] = {}


def powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    """The first n powers of the multiplier, and of its inverse, modulo 2**64."""
    have = _POWERS.get("up")
    if have is None or len(have) < n:
        size = max(1 << 16, 1 << (n - 1).bit_length())
        inverse = np.uint64(pow(int(_MULT), -1, 1 << 64))
        for name, base in (("up", _MULT), ("down", inverse)):
            out = np.full(size, base, np.uint64)
            out[0] = 1
            _POWERS[name] = np.multiply.accumulate(out)
    return _POWERS["up"][:n], _POWERS["down"][:n]


def byte_hashes(raw: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """Hashes of the spans raw[s:e], which come in order and don't overlap. Bytes are taken in steps, so that the running sums stay small.

    A polynomial modulo 2**64 has different long texts of equal hash that need no chance; spans over LONG_SPAN bytes are therefore hashed apart.
    """
    out = np.zeros(len(starts), np.uint64)
    first = 0
    while first < len(starts):
        last = max(first + 1, int(np.searchsorted(ends, starts[first] + STEP, side="right")))
        a = starts[first]
        if last == first + 1 and ends[first] - a > LONG_SPAN:
            out[first] = xxhash.xxh3_64_intdigest(raw[a : ends[first]].tobytes())
        else:
            s, e = starts[first:last] - a, ends[first:last] - a
            part = raw[a : ends[last - 1]]
            out[first:last] = span_hashes(part, s, e)
            far = np.flatnonzero(e - s > LONG_SPAN)
            data = part.tobytes() if len(far) else b""
            out[first + far] = [xxhash.xxh3_64_intdigest(data[x:y]) for x, y in zip(s[far].tolist(), e[far].tolist(), strict=True)]
        first = last
    return out


def span_hashes(values: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """Hash of values[s:e] for each s, e: equal for equal content, whatever its place."""
    up, _ = powers(len(values) + 1)
    total = np.zeros(len(values) + 1, np.uint64)
    np.cumsum((values.astype(np.uint64) + np.uint64(1)) * up[:-1], out=total[1:])
    _, down = powers(len(values) + 1)
    return mix((total[ends] - total[starts]) * down[starts] + (ends - starts).astype(np.uint64) * _MULT)


def word_spans(raw: np.ndarray, at: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Starts and ends of the words in raw, and the first word of each text, one more for the end; texts begin at `at`."""
    if not len(raw):
        return np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(len(at), np.int64)
    inside = ~is_space(raw)
    begins = at[:-1][at[:-1] < len(raw)]
    starts = inside.copy()
    starts[1:] &= ~inside[:-1]
    starts[begins] = inside[begins]
    ends = inside.copy()
    ends[:-1] &= ~inside[1:]
    last = at[1:][at[1:] > 0] - 1
    ends[last] = inside[last]
    starts, ends = np.flatnonzero(starts), np.flatnonzero(ends) + 1
    return starts, ends, np.searchsorted(starts, at)


def repeated(owner: np.ndarray, key: np.ndarray, later_only: bool = False) -> np.ndarray:
    """Which of the rows (owner, key) have an equal one; later_only: an equal one before them. Rows stand in order."""
    out = np.zeros(len(key), bool)
    if len(key) > 1:
        own = mix(key + owner.astype(np.uint64) * _MULT)
        order = np.argsort(own, kind="stable")
        same = (own[order][1:] == own[order][:-1]) & (owner[order][1:] == owner[order][:-1])
        out[order[1:][same]] = True
        if not later_only:
            out[order[:-1][same]] = True
    return out


def covers(at: np.ndarray, size: int, n: int) -> np.ndarray:
    """Which of n words are inside the n-grams of `size` words that begin at `at`."""
    edge = np.zeros(n + 1, np.int64)
    np.add.at(edge, at, 1)
    np.add.at(edge, at + size, -1)
    return np.cumsum(edge)[:-1] > 0


def measure(raw: np.ndarray, at: np.ndarray, ngrams: tuple[int, ...]) -> dict[str, np.ndarray]:
    """The base counts of each text and the word characters inside later occurrences of n-grams and lines."""
    n = len(at) - 1
    starts, ends, first = word_spans(raw, at)
    owner = np.repeat(np.arange(n), np.diff(first))
    chars = np.zeros(len(raw) + 1, np.int64)
    np.cumsum((raw & 0xC0) != 0x80, out=chars[1:])
    word_chars = chars[ends] - chars[starts]
    per_text = lambda x: np.bincount(owner, weights=x, minlength=n).astype(np.int64) if len(owner) else np.zeros(n, np.int64)
    symbols = np.zeros(len(raw) + 1, np.int64)
    np.cumsum(_SYMBOLS[raw], out=symbols[1:])
    out = {"n_words": np.diff(first), "word_chars": per_text(word_chars), "n_symbols": symbols[at[1:]] - symbols[at[:-1]]}

    breaks = np.flatnonzero(raw == 10)
    inner = at[1:-1]
    line_starts = np.unique(np.concatenate([[0], breaks + 1, inner])) if len(raw) else np.zeros(0, np.int64)
    line_starts = line_starts[line_starts < len(raw)]
    line_ends = np.append(line_starts[1:], len(raw)) if len(line_starts) else line_starts
    if len(line_starts):
        line_ends = line_ends - (raw[line_ends - 1] == 10)
    low, high = np.searchsorted(starts, line_starts), np.searchsorted(starts, line_ends)
    full = low < high
    line_starts, line_ends, low, high = line_starts[full], line_ends[full], low[full], high[full]
    line_owner = owner[low] if len(low) else low
    dup = repeated(line_owner, byte_hashes(raw, line_starts, line_ends), later_only=True) if len(low) else np.zeros(0, bool)
    out["n_dup_lines"] = np.bincount(line_owner, weights=dup, minlength=n).astype(np.int64) if len(low) else np.zeros(n, np.int64)
    covered = np.zeros(len(starts) + 1, np.int64)
    np.add.at(covered, low[dup], 1)
    np.add.at(covered, high[dup], -1)
    out["dup_line_chars"] = per_text(word_chars * (np.cumsum(covered)[:-1] > 0))

    hashes = byte_hashes(raw, starts, ends)
    for size in sorted({3, *ngrams}):
        fits = np.flatnonzero(owner[: len(owner) - size + 1] == owner[size - 1 :]) if len(owner) >= size else np.zeros(0, np.int64)
        grams = span_hashes(hashes, fits, fits + size)
        inside = covers(fits[repeated(owner[fits], grams, later_only=True)], size, len(starts))
        if size == 3:
            out["n_repeat_words"] = per_text(covers(fits[repeated(owner[fits], grams)], size, len(starts)))
        out[f"dup_chars_{size}"] = per_text(word_chars * inside)
    return out


class QualityRules:
    """Repetition coverage of every text, and whether it is to be kept."""

    def __init__(self, rules: Rules = Rules()):
        self.rules = rules
        self.columns = [*COUNTS, "dup_line_chars", *(f"dup_chars_{k}" for k in rules.ngrams)]

    def verdict(self, m: dict[str, np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
        """base_failed, and kept."""
        r, total = self.rules, np.maximum(1, m["word_chars"])
        failed = (m["n_words"] < r.least_words) | (100 * m["n_repeat_words"] > round(100 * r.repeat_words) * m["n_words"])
        bad = (m["n_symbols"] > r.symbols_per_word * m["n_words"]) | (m["dup_line_chars"] > r.dup_line_chars * total)
        for size, most in zip(r.ngrams, r.dup_ngram_chars, strict=True):
            bad |= m[f"dup_chars_{size}"] > most * total
        return failed, ~(failed | bad)

    def score(self, docs: DataFrame, text: str = "text") -> DataFrame:
        """docs with the counts, base_failed and kept; columns of those names are replaced, others stay.

        A null or empty text has no words and fails. Each row is judged alone, so repeated rows get equal results, and an empty table
        gives an empty result. A text of any length is measured whole; memory follows the longest one.
        """
        ship(docs.sparkSession)
        names = [*self.columns, "base_failed", "kept"]
        keep = [c for c in docs.columns if c not in names]
        schema = T.StructType([docs.schema[c] for c in keep] + [T.StructField(c, T.LongType() if c in self.columns else T.BooleanType()) for c in names])
        me = self

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for batch in units(batches, text):
                m = measure(*utf8(batch.column(text)), me.rules.ngrams)
                failed, kept = me.verdict(m)
                new = [*(pa.array(m[c], pa.int64()) for c in me.columns), pa.array(failed), pa.array(kept)]
                yield pa.RecordBatch.from_arrays([*(batch.column(c) for c in keep), *new], [*keep, *names])

        return docs.select(*keep).mapInArrow(run, schema)

    def keep(self, docs: DataFrame, text: str = "text") -> DataFrame:
        """The rows of docs that pass, with the columns of docs."""
        ship(docs.sparkSession)
        me = self

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for batch in units(batches, text):
                yield batch.filter(pa.array(me.verdict(measure(*utf8(batch.column(text)), me.rules.ngrams))[1]))

        return docs.mapInArrow(run, docs.schema)
