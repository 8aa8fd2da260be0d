"""Exact token counts of texts and of all their prefixes.

A text falls into chunks, a run of non-space characters with at most one space before it, that are encoded apart. Their counts come from the
prefix program of `bpe`: distinct chunks in sorted order share what is known of common beginnings. The running sum over chunks, with
the program's counts inside one chunk, gives the exact count at every prefix. So how many tokens a truncated text has, or where a budget ends,
is answered without encoding again.
"""

from __future__ import annotations

from bisect import bisect_left, bisect_right
from collections.abc import Iterator
from functools import lru_cache
from itertools import accumulate

import pyarrow as pa
import regex
from pyspark.sql import DataFrame
from pyspark.sql import types as T

from .bpe import MergeTable, PrefixCoder, count_sorted, newly_assigned, split_special
from .common import ship, units

#: The pieces that the byte-level vocabulary is applied to.
PIECES = regex.compile(r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+")
_CONTRACTED = frozenset(("'s", "'t", "'re", "'ve", "'m", "'ll", "'d"))
#: Chunks that a worker remembers between record batches.
REMEMBERED = 600_000


@lru_cache(4)
def load(path: str) -> TokenCounter:
    return TokenCounter(path)


class PrefixCounts:
    """Token counts of all prefixes of a text without special strings, measured in code points."""

    def __init__(self, counter: TokenCounter, text: str):
        self.text, self.counter = text, counter
        self._inside: dict[str, list[int]] = {}
        spans = counter.spans(text)
        self.starts, self.ends = [s for s, _ in spans], [e for _, e in spans]
        pieces = [text[s:e] for s, e in spans]
        sizes = counter.piece_counts(set(pieces))
        self.before = [0, *accumulate(map(sizes.__getitem__, pieces))]

    @property
    def total(self) -> int:
        return self.before[-1]

    def inside(self, piece: str) -> list[int]:
        if piece not in self._inside:
            self._inside = {piece: self.counter.inside(piece)}
        return self._inside[piece]

    def at(self, n: int) -> int:
        """Tokens of text[:n]."""
        if n <= 0:
            return 0
        text = self.text
        run = n
        while run and text[run - 1].isspace() and not "\x1c" <= text[run - 1] <= "\x1f":
            run -= 1
        if run < n and n < len(text):  # the white space that now ends the text is one piece
            k = bisect_left(self.starts, run)
            return self.before[k] + self.inside(text[run:n])[-1]
        k = bisect_right(self.starts, n - 1) - 1
        if n == self.ends[k]:
            return self.before[k + 1]
        piece = text[self.starts[k] : self.ends[k]]
        cut = n - self.starts[k]
        if piece in _CONTRACTED and cut > 1:
            return self.before[k] + 1 + self.inside(piece[1:cut])[-1]
        return self.before[k] + self.inside(piece)[cut - 1]

    def longest(self, limit: int) -> int:
        """Code points of the longest prefix that has at most `limit` tokens."""
        if limit >= self.total:
            return len(self.text)
        if limit <= 0:
            return 0
        k = bisect_left(self.before, limit) - 1  # the last piece that begins with tokens to spare
        n = self.ends[k]
        while n < len(self.text) and self.text[n].isspace():
            n += 1
        if k + 1 < len(self.ends) and n < self.ends[k + 1]:
            n = max(n, self.ends[k])
        while n and self.at(n) > limit:
            n -= 1
        return n


class TokenCounter:
    """Counts of a byte-level BPE file; special tokens' strings inside a text count as one token."""

    def __init__(self, path: str):
        self.path = path
        self.table = MergeTable(path)
        self.special = tuple(self.table.special)
        self._plain: dict[str, int] = {}
        self._spaced: dict[str, int] = {}

    def spans(self, text: str) -> list[tuple[int, int]]:
        if newly_assigned(text):
            return [span for _, span in self._library().pre_tokenizer.pre_tokenize_str(text)]
        return [m.span() for m in PIECES.finditer(text)]

    @lru_cache(1)
    def _library(self):
        from tokenizers import Tokenizer

        return Tokenizer.from_file(self.path)

    def piece_counts(self, pieces: set[str]) -> dict[str, int]:
        raw = {p: p.encode() for p in pieces}
        counts = count_sorted(self.table, set(raw.values()))
        return {p: counts[b] for p, b in raw.items()}

    def inside(self, piece: str) -> list[int]:
        """Tokens of every prefix of one piece, by code point."""
        coder = PrefixCoder(self.table)
        coder.advance(piece.encode())
        out, at = [], 0
        for c in piece:
            at += len(c.encode())
            out.append(coder.count[at])
        return out

    def chunk_counts(self, chunks: set[str]) -> dict[str, int]:
        cut = {c: [c[s:e] for s, e in self.spans(c)] for c in chunks}
        sizes = self.piece_counts({p for ps in cut.values() for p in ps})
        return {c: sum(map(sizes.__getitem__, ps)) for c, ps in cut.items()}

    @staticmethod
    def _lines(text: str) -> list[list[str]] | None:
        """Chunks of the lines, if single spaces and line ends are the only white space and stand between chunks."""
        lines = [line.split(" ") for line in text.split("\n")]
        for line in lines:
            if "" in line:
                return None
        return lines if len(text.split()) == sum(map(len, lines)) else None

    def count(self, texts: list[str | None]) -> list[int]:
        """Token counts of many texts."""
        plan: list[list[tuple[list[list[str]] | None, str, bool]]] = []
        plain: set[str] = set()
        spaced: set[str] = set()
        for t in texts:
            parts = []
            for piece, special in split_special(t or "", self.special):
                lines = None if special else self._lines(piece)
                if lines:
                    for line in lines:
                        plain.add(line[0])
                        spaced.update(line[1:])
                parts.append((lines, piece, special))
            plan.append(parts)
        if len(self._plain) + len(self._spaced) > REMEMBERED:
            self._plain, self._spaced = {}, {}
        new = self.chunk_counts((plain - self._plain.keys()) | {" " + c for c in spaced - self._spaced.keys()})
        for c, n in new.items():
            if c[0] == " ":
                self._spaced[c[1:]] = n
            else:
                self._plain[c] = n
        get_plain, get_spaced = self._plain.__getitem__, self._spaced.__getitem__
        out = []
        for parts in plan:
            total = 0
            for lines, piece, special in parts:
                if special:
                    total += 1
                elif lines:
                    total += len(lines) - 1
                    for line in lines:
                        total += get_plain(line[0]) + sum(map(get_spaced, line[1:]))
                elif piece:
                    total += PrefixCounts(self, piece).total
            out.append(total)
        return out

    def _one(self, chunk: str, known: dict[str, int], before: str) -> int:
        n = known.get(chunk)
        return self.chunk_counts({before + chunk})[before + chunk] if n is None else n

    def within(self, text: str, limit: int) -> int:
        """Code points of the longest prefix of text with at most `limit` tokens; a special string is never cut."""
        left, done = limit, 0
        for piece, special in split_special(text, self.special):
            if special:
                if not left:
                    break
                left, done = left - 1, done + len(piece)
                continue
            lines = self._lines(piece)
            if lines:  # look closely only at the chunks about the limit
                before, at, total = 0, 0, 0  # tokens and code points before a line
                for i, line in enumerate(lines):
                    before = total + (i > 0)
                    sizes = [self._one(line[0], self._plain, "")] + [self._one(c, self._spaced, " ") for c in line[1:]]
                    total = before + sum(sizes)
                    if total > left:
                        break
                    at += sum(map(len, line)) + len(line)
                if total <= left:
                    left, done = left - total, done + len(piece)
                    continue
                sums = [before, *accumulate(sizes, initial=before)][1:]
                k = max(0, bisect_left(sums, left) - 3)
                text = " ".join(line)
                begin = sum(map(len, line[:k])) + max(0, k - 1)
                end = sum(map(len, line[: k + 8])) + min(len(line), k + 8) - 1
                have = sums[k] if k else before
                if k == 0 and i:  # the line's end counts only with what follows it
                    text, at, have, end = "\n" + text, at - 1, before - 1, end + 1
                return done + at + begin + PrefixCounts(self, text[begin:end]).longest(left - have)
            counts = PrefixCounts(self, piece)
            if counts.total > left:
                return done + counts.longest(left)
            left, done = left - counts.total, done + len(piece)
        return done


class TokenCounts:
    """n_bytes (UTF-8), n_tokens, over_limit and cut_chars, the longest prefix in code points that has at most `limit` tokens.

    A null or empty text has no bytes and no tokens. Each row is judged alone; columns of those names are replaced, others stay. Texts are
    counted whole; memory follows the longest one and REMEMBERED chunks.
    """

    NAMES = ("n_bytes", "n_tokens", "over_limit", "cut_chars")

    def __init__(self, path: str, limit: int = 512):
        self.path, self.limit = path, limit

    def apply(self, docs: DataFrame, text: str = "text") -> DataFrame:
        ship(docs.sparkSession)
        path, limit, names = self.path, self.limit, list(self.NAMES)
        keep = [c for c in docs.columns if c not in names]
        kinds = (T.LongType(), T.LongType(), T.BooleanType(), T.LongType())
        schema = T.StructType([docs.schema[c] for c in keep] + [T.StructField(c, k) for c, k in zip(names, kinds, strict=True)])

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            counter = load(path)
            for batch in units(batches, text, 8 << 20):
                texts = [t or "" for t in batch.column(text).to_pylist()]
                n = counter.count(texts)
                cut = [len(t) if k <= limit else counter.within(t, limit) for t, k in zip(texts, n, strict=True)]
                new = [pa.array([len(t.encode()) for t in texts], pa.int64()), pa.array(n, pa.int64()), pa.array([k > limit for k in n]), pa.array(cut, pa.int64())]
                yield pa.RecordBatch.from_arrays([*(batch.column(c) for c in keep), *new], [*keep, *names])

        return docs.select(*keep).mapInArrow(run, schema)
