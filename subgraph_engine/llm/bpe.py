"""Byte pair encoding by prefix dynamic programming.

Every prefix of a word has exactly one encoding, and its last token is the only token that ends there and fits the last token of the prefix
before it. Two tokens fit if merging their joined bytes gives the two again. So a word's prefixes are encoded one byte at a time, and
what is known of a prefix serves all words that begin with it.
"""

from __future__ import annotations

import json
import unicodedata
from bisect import bisect_left
from collections.abc import Iterable, Sequence
from functools import cached_property, lru_cache

import regex

NEVER = 1 << 40
#: Pairs of tokens of which it is remembered whether they fit.
FITS = 400_000
_FRESH = regex.compile(r"\p{Cn}")
_KNOWN: set[str] = set()


@lru_cache(1)
def byte_chars() -> dict[str, int]:
    """The printable characters that byte-level vocabularies write for the 256 bytes."""
    plain = [b for b in range(256) if 33 <= b <= 126 or 161 <= b <= 172 or 174 <= b <= 255]
    other = [b for b in range(256) if b not in set(plain)]
    return {chr(b): b for b in plain} | {chr(256 + i): b for i, b in enumerate(other)}


def newly_assigned(text: str) -> bool:
    """Whether a character is unknown to this Python's tables, so that the tokenizer library itself has to class it."""
    if text.isascii():
        return False
    new = set(text) - _KNOWN
    if any(_FRESH.match(c) or unicodedata.category(c) == "Cn" for c in new):
        return True
    _KNOWN.update(new)
    return False


class MergeTable:
    """Vocabulary and merge list of a byte-level tokenizer file; `suffix` marks the last symbol of a word, if the file has one."""

    def __init__(self, path: str):
        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        model = spec["model"]
        self.suffix = model.get("end_of_word_suffix") or ""
        self.special = {t["content"]: t["id"] for t in spec["added_tokens"]}
        self.names = {i: s for s, i in model["vocab"].items()} | {i: s for s, i in self.special.items()}
        self.inner: dict[bytes, int] = {}
        self.final: dict[bytes, int] = {}
        chars = byte_chars()
        for s, i in model["vocab"].items():
            last = self.suffix and s.endswith(self.suffix) and s != self.suffix
            raw = bytes(chars[c] for c in (s[: -len(self.suffix)] if last else s))
            (self.final if last else self.inner)[raw] = i
        self.rank: dict[int, int] = {}
        self.made: dict[int, int] = {}
        self.parts: dict[int, tuple[int, int, int]] = {}
        vocab = model["vocab"]
        for r, (a, b) in enumerate(model["merges"]):
            left, right, made = vocab[a], vocab[b], vocab[a + b]
            self.rank.setdefault(left << 20 | right, r)
            self.made.setdefault(left << 20 | right, made)
            self.parts.setdefault(made, (left, right, r))
        self.longest = max(map(len, [*self.inner, *self.final]))
        self.size = {i: len(b) for d in (self.inner, self.final) for b, i in d.items()}
        self.known: dict[int, bool] = {}
        self._spines: dict[tuple[int, int], list[tuple[int, int]]] = {}

    def spine(self, token: int, side: int) -> list[tuple[int, int]]:
        """Symbols at the left (0) or right (1) edge of token while it is built, each with the rank of the merge that ends it."""
        got = self._spines.get((token, side))
        if got is None:
            got, until = [(token, NEVER)], token
            while until in self.parts:
                end = self.parts[until][2]
                until = self.parts[until][side]
                got.append((until, end))
            self._spines[token, side] = got
        return got

    def fits(self, left: int, right: int) -> bool:
        """Whether no merge ever crosses the border between the two tokens."""
        key = left << 20 | right
        known = self.known.get(key)
        if known is None:
            known = True
            for x, x_end in self.spine(left, 1):
                for y, y_end in self.spine(right, 0):
                    r = self.rank.get(x << 20 | y)
                    if r is not None and r < x_end and r <= y_end:  # of equal merges, the one further left comes first
                        known = False
                        break
                if not known:
                    break
            if len(self.known) > FITS:
                self.known.clear()
            self.known[key] = known
        return known

    def _far(self, reach: dict[int, tuple[list[int], list[int]]], token: int, before: int) -> int:
        """The most that merges of ranks below `before` reach from the right edge of token, each while its left symbol still stands."""
        most = 0
        for x, until in self.spine(token, 1):
            if x in reach:
                ranks, far = reach[x]
                k = bisect_left(ranks, min(until, before))
                most = max(most, far[k - 1] if k else 0)
        return most

    @cached_property
    def settles(self) -> dict[int, int]:
        """For each token, the bytes after its end that decide whether the border there stays.

        A merge takes its left symbol's right neighbour, unless that one's right edge is taken by a merge of a lower rank before, which again
        may be forestalled further right. The longest such chain, for merges in the order of rank, bounds what has to be seen.
        """
        reach: dict[int, tuple[list[int], list[int]]] = {}
        for _, (left, right, rank) in sorted(self.parts.items(), key=lambda p: p[1][2]):
            ranks, far = reach.setdefault(left, ([], []))
            there = self.size[right] + self._far(reach, right, rank)
            far.append(max(there, far[-1] if far else 0))
            ranks.append(rank)
        return {t: max(1, self._far(reach, t, NEVER)) for d in (self.inner, self.final) for t in d.values()}

    @cached_property
    def stems(self) -> frozenset[bytes]:
        """The beginnings of tokens, their whole bytes left out unless they go on, or may end the word."""
        return frozenset(b[:k] for b in self.inner for k in range(1, len(b))) | frozenset(b[:k] for b in self.final for k in range(1, len(b) + 1))

    @cached_property
    def lookahead(self) -> int:
        """Bytes after a border that decide whether a merge crosses it, sufficient for every text: the most that any token needs."""
        return max(self.settles.values())


class PrefixCoder:
    """Encodings and token counts of all prefixes of words that come in sorted order, or of one long word fed in pieces."""

    def __init__(self, table: MergeTable):
        self.table = table
        self.word = b""
        self.last: list[int] = [0]
        self.count: list[int] = [0]
        self.size: list[int] = [0]

    def _extend(self, word: bytes, start: int, stop: int) -> None:
        inner, fits, longest = self.table.inner.get, self.table.fits, self.table.longest
        known = self.table.known.get
        last, size, count = self.last, self.size, self.count
        for i in range(start + 1, stop + 1):
            n = size[i - 1] + 1  # mostly, the last token grows by a byte; only one token fits, so the order of trials is free
            t = inner(word[i - n : i])
            if t is not None and (i == n or known(last[i - n] << 20 | t)):
                last.append(t)
                size.append(n)
                count.append(count[i - n] + 1)
                continue
            for n in range(min(i, longest), 0, -1):
                t = inner(word[i - n : i])
                if t is not None:
                    if i == n:
                        break
                    p = last[i - n]
                    ok = known(p << 20 | t)
                    if ok or ok is None and fits(p, t):
                        break
            else:
                raise ValueError("a byte without a token")
            last.append(t)
            size.append(n)
            count.append(count[i - n] + 1)

    def advance(self, word: bytes) -> None:
        """Make the prefixes of word known, keeping those that it shares with the word before. With a word-end mark, the last byte is open."""
        known = min(len(self.last) - 1, len(word))
        k = 0
        old = self.word
        while k < known and old[k] == word[k]:
            k += 1
        del self.last[k + 1 :], self.size[k + 1 :], self.count[k + 1 :]
        self._extend(word, k, len(word) - bool(self.table.suffix))
        self.word = word

    def finish(self) -> tuple[int, int]:
        """The last token of the whole word and its bytes."""
        word, n = self.word, len(self.word)
        if not self.table.suffix:
            return self.last[n], self.size[n]
        for k in range(min(n, self.table.longest), 0, -1):
            t = self.table.final.get(word[n - k :])
            if t is not None and (k == n or self.table.fits(self.last[n - k], t)):
                return t, k
        raise ValueError("a byte without a token")

    def ids(self) -> list[int]:
        t, k = self.finish()
        at, out = len(self.word) - k, [t]
        while at:
            out.append(self.last[at])
            at -= self.size[at]
        return out[::-1]

    def total(self) -> int:
        _, k = self.finish()
        return self.count[len(self.word) - k] + 1


def encode_sorted(table: MergeTable, words: Iterable[bytes]) -> dict[bytes, list[int]]:
    coder = PrefixCoder(table)
    out = {}
    for w in sorted(words):
        coder.advance(w)
        out[w] = coder.ids()
    return out


def count_sorted(table: MergeTable, words: Iterable[bytes]) -> dict[bytes, int]:
    coder = PrefixCoder(table)
    out = {}
    for w in sorted(words):
        coder.advance(w)
        out[w] = coder.total()
    return out


def plain_merge(table: MergeTable, word: bytes) -> list[int]:
    """The textbook encoding, one merge at a time: the best-ranked pair, leftmost first. Quadratic; for tests."""
    if not word:
        return []
    ends = [table.inner[bytes([b])] for b in word]
    if table.suffix:
        ends[-1] = table.final[word[-1:]]
    while len(ends) > 1:
        r, i = min((table.rank.get(a << 20 | b, NEVER), i) for i, (a, b) in enumerate(zip(ends, ends[1:], strict=False)))
        if r == NEVER:
            break
        ends[i : i + 2] = [table.made[ends[i] << 20 | ends[i + 1]]]
    return ends


def split_special(text: str, special: Sequence[str]) -> list[tuple[str, bool]]:
    """Pieces of text, and whether a piece is a special token's string."""
    if not any(s in text for s in special):
        return [(text, False)]
    pattern = regex.compile("|".join(map(regex.escape, sorted(special, key=len, reverse=True))))
    out, at = [], 0
    for m in pattern.finditer(text):
        out += [(text[at : m.start()], False), (m[0], True)]
        at = m.end()
    return [p for p in [*out, (text[at:], False)] if p[0]]
