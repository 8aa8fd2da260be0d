"""Streaming BPE encoding with bounded lookahead, and decoding with an incremental byte-to-text machine.

A border between two tokens is settled once the lookahead that the merge list asks for lies behind it: no merge can reach it from further away.
The transducer reads a word byte by byte, emits tokens as soon as they are settled and forgets what they were made of, so its state is a bounded
suffix of the word. States and arcs are made when first met and shared by all words; a word met before is one arc. Texts pass through in blocks.
The decoder's state is whether a token went before, or the first bytes of an unfinished character.
"""

from __future__ import annotations

import codecs
import hashlib
import unicodedata
from array import array
from collections.abc import Iterable, Iterator
from functools import lru_cache

import pyarrow as pa
import regex
from pyspark.sql import DataFrame
from pyspark.sql import types as T

from .bpe import MergeTable, byte_chars, newly_assigned, split_special
from .common import ship, units

#: The pieces that the word-end vocabulary is applied to.
PIECES = regex.compile(r"'s|'t|'re|'ve|'m|'ll|'d|[\p{L}]+|[\p{N}]|[^\s\p{L}\p{N}]+")
_LETTERS, _OTHERS = regex.compile(r"\p{L}*"), regex.compile(r"[^\s\p{L}\p{N}]*")
#: Arcs and words that a worker remembers; beyond that it starts afresh.
ARCS, WORDS = 200_000, 200_000
#: Code points of a text that pass through the machine at a time, and how many about a cut inside a run hold no apostrophe or special string.
BLOCK, ABOUT = 1 << 16, 20


@lru_cache(4)
def load(path: str) -> BpeCodec:
    return BpeCodec(path)


class Automaton:
    """The transducer's states and arcs, made when first met. A state is the suffix of a word behind its last settled border; 0 is the empty one.

    With its text, a state has the last token of it, the state before that token, and the state before its last byte. Plain integers in
    lists: nothing that a garbage collector would have to walk.
    """

    def __init__(self, table: MergeTable):
        self.table = table
        self.open = int(bool(table.suffix))  # with a word-end mark, the last byte may still turn out to be the last of the word
        self.clear()

    def clear(self) -> None:
        self.arcs: dict[int, int] = {}
        self.emits: list[tuple[int, tuple[int, ...]]] = []
        self.ends: dict[int, tuple[int, ...]] = {}
        self.text, self.last, self.before, self.shorter = [b""], [0], [0], [0]

    def _arc(self, state: int, byte: int) -> int:
        """Where the byte leads: a state, or the complement of a place in `emits`, a state with the tokens that are settled on the way."""
        table, texts, last = self.table, self.text, self.last
        text = texts[state] + bytes((byte,))
        inner, known = table.inner.get, table.known
        # Only one token fits, so the order of trials is free: mostly the last token grows by the byte, else the new one is short.
        at = self.before[state]
        token = inner(text[len(texts[at]) :])
        if token is None or at and not (known.get(last[at] << 20 | token) or table.fits(last[at], token)):
            at = state
            while True:
                token = inner(text[len(texts[at]) :])
                if token is not None and (not at or table.fits(last[at], token)):
                    break
                if not at:
                    raise ValueError("a byte without a token")
                at = self.shorter[at]
        border = self._settled(text, state, at)
        if border:
            ids = self._back(border)
            to = ~len(self.emits)
            self.emits.append((self.read(0, text[len(texts[border]) :], ids), tuple(ids)))
        else:
            to = len(texts)
            texts.append(text)
            last.append(token)
            self.before.append(at)
            self.shorter.append(state)
        self.arcs[state << 8 | byte] = to
        return to

    def _settled(self, text: bytes, state: int, at: int) -> int:
        """The last border of text that stays, as the state before it. text: state's and a byte; at: the state before its last token.

        What follows goes on from a prefix behind which the text so far begins a token. A border stays if the encodings of all these prefixes
        have it; or, at the latest, once as many bytes have been seen as the token before it asks for.
        """
        stems, texts, before = self.table.stems, self.text, self.before
        border = 0
        if text not in stems:
            border, prefix = at, state
            while prefix and border:
                if text[len(texts[prefix]) :] in stems:
                    other = prefix
                    while border != other:
                        if border > other:  # a state is made after those of its prefixes
                            border = before[border]
                        else:
                            other = before[other]
                prefix = self.shorter[prefix]
        if border:
            return border
        have, border, settles = len(text) - self.open, at, self.table.settles
        while border and have - len(texts[border]) < settles[self.last[border]]:
            border = before[border]
        return border

    def _back(self, state: int) -> list[int]:
        out = []
        while state:
            out.append(self.last[state])
            state = self.before[state]
        return out[::-1]

    def _end(self, state: int) -> tuple[int, ...]:
        out: list[int] = []
        if state and not self.open:
            out = self._back(state)
        elif state:
            text, at = self.text[state], self.shorter[state]
            while True:
                token = self.table.final.get(text[len(self.text[at]) :])
                if token is not None and (not at or self.table.fits(self.last[at], token)):
                    out = [*self._back(at), token]
                    break
                if not at:
                    raise ValueError("a byte without a token")
                at = self.shorter[at]
        self.ends[state] = tuple(out)
        return self.ends[state]

    def read(self, state: int, data: bytes, out: list[int]) -> int:
        """The state after data; what is settled on the way goes to out."""
        arcs = self.arcs.get
        for b in data:
            to = arcs(state << 8 | b)
            if to is None:
                to = self._arc(state, b)
            if to < 0:
                state, ids = self.emits[~to]
                out += ids
            else:
                state = to
        return state

    def close(self, state: int, out: list[int]) -> None:
        ids = self.ends.get(state)
        out += self._end(state) if ids is None else ids


class WordTransducer:
    """Bytes of one word in, tokens out as soon as they are settled; what it keeps is bounded by the lookahead and the longest token."""

    def __init__(self, machine: MergeTable | Automaton):
        self.machine = machine if isinstance(machine, Automaton) else Automaton(machine)
        self.keep = self.machine.table.lookahead + self.machine.table.longest
        self.state = 0

    @property
    def buffer(self) -> bytes:
        """What isn't settled yet."""
        return self.machine.text[self.state]

    def feed(self, data: bytes) -> list[int]:
        m, out = self.machine, []
        for i in range(0, len(data), ARCS // 2):
            if len(m.arcs) > ARCS:
                held = self.buffer
                m.clear()
                self.state = m.read(0, held, out)
            self.state = m.read(self.state, data[i : i + ARCS // 2], out)
        return out

    def close(self) -> list[int]:
        out: list[int] = []
        self.machine.close(self.state, out)
        self.state = 0
        return out


class ByteDecoder:
    """Tokens' bytes in, text out: whole characters at once, the first bytes of an unfinished one later; broken bytes become U+FFFD."""

    def __init__(self):
        self.machine = codecs.getincrementaldecoder("utf-8")("replace")

    def feed(self, data: bytes) -> str:
        return self.machine.decode(data)

    def close(self) -> str:
        return self.machine.decode(b"", True)


class FileDecoder:
    """Ids in, UTF-8 of the file's decoded form out. The file has no decoder of its own, so each byte of a token is written as its printable
    character, marks stay, and a space stands before every token but the first: the machine's one bit of state."""

    def __init__(self, spoken: list[bytes]):
        self.spoken, self.begun = spoken, False

    def feed(self, ids: Iterable[int]) -> bytes:
        out = b"".join(map(self.spoken.__getitem__, ids))
        if out and not self.begun:
            self.begun = True
            return out[1:]
        return out


def blocks_of(text: str) -> Iterator[tuple[str, bool]]:
    """Blocks of a text, and whether a run goes on behind the block. They end behind white space or, in a run without, where nothing composes
    and no apostrophe or special string is near, so that neither normalising nor splitting looks across."""
    at, size = 0, len(text)
    if size > BLOCK and not newly_assigned(text):
        while size - at > BLOCK:
            end = at + BLOCK
            k = max(text.rfind(c, at, end) for c in " \n\t\r")
            if k > at:
                yield text[at : k + 1], False
                at = k + 1
                continue
            while end < size and not _plain_cut(text, end):
                end += 1
                if text[end - 1].isspace():
                    break
            yield text[at:end], end < size and not text[end - 1].isspace()
            at = end
    if at < size:
        yield text[at:], False


def _plain_cut(text: str, at: int) -> bool:
    about, a, b = text[at - ABOUT : at + ABOUT], text[at - 1], text[at]
    if "'" in about or "<" in about or unicodedata.combining(b):
        return False
    compose = lambda x: unicodedata.normalize("NFC", x)
    return compose(a + b) == compose(a) + compose(b)


class TextTransducer:
    """Blocks of one text in, ids out; between blocks it holds a word's state at most."""

    def __init__(self, codec: BpeCodec):
        self.codec = codec
        self.word: WordTransducer | None = None
        self.run = _OTHERS

    def _closed(self, out: list[bytes]) -> None:
        if self.word is not None:
            out.append(array("I", self.word.close()).tobytes())
            self.word = None

    def feed(self, block: str, more: bool = False) -> bytes:
        """Ids, as little-endian unsigned 32-bit integers, that are settled; more: a run goes on behind the block."""
        codec, out = self.codec, []
        segments = split_special(block, codec.specials)
        for k, (segment, special) in enumerate(segments):
            if special:
                self._closed(out)
                out.append(codec.special[segment].to_bytes(4, "little"))
                continue
            plain, pieces = codec.normal(segment)
            if self.word is not None:
                m = self.run.match(plain)
                if m.end():
                    out.append(array("I", self.word.feed(m[0].encode())).tobytes())
                    pieces = PIECES.findall(plain, m.end())
                if m.end() < len(plain):
                    self._closed(out)
            last = pieces.pop() if more and k == len(segments) - 1 and self.word is None and pieces else None
            out += codec.words(pieces)
            if last is not None:
                self.run = _LETTERS if _LETTERS.fullmatch(last) else _OTHERS
                self.word = WordTransducer(codec.machine)
                out.append(array("I", self.word.feed(last.encode())).tobytes())
        if not more:
            self._closed(out)
        return b"".join(out)


class BpeCodec:
    """Ids and decoded text exactly as the tokenizer file gives them, without added special tokens."""

    def __init__(self, path: str):
        self.path = path
        self.table = MergeTable(path)
        self.machine = Automaton(self.table)
        self.special = self.table.special
        self.specials = list(self.special)
        self._words: dict[str, bytes] = {}
        self.spoken = [b""] * (max(self.table.names) + 1)
        for i, name in self.table.names.items():
            self.spoken[i] = b" " + name.encode()

    @lru_cache(1)
    def _library(self):
        from tokenizers import Tokenizer

        return Tokenizer.from_file(self.path)

    def normal(self, text: str) -> tuple[str, list[str]]:
        """The text composed and lower-cased letter by letter, and its pieces."""
        if text.isascii():
            plain = text.lower()
        elif newly_assigned(text):
            lib = self._library()
            plain = lib.normalizer.normalize_str(text)
            return plain, [plain[s:e] for _, (s, e) in lib.pre_tokenizer.pre_tokenize_str(plain)]
        else:
            plain = unicodedata.normalize("NFC", text).replace("Σ", "σ").lower()
        return plain, PIECES.findall(plain)

    def words(self, pieces: list[str]) -> list[bytes]:
        """The ids of each piece: the arc of a word that is known, else the way through the machine byte by byte."""
        known = self._words
        new = set(pieces).difference(known)
        if new:
            if len(known) > WORDS:
                known.clear()
                new = set(pieces)
            machine = self.machine
            if len(machine.arcs) > ARCS:
                machine.clear()
            for p in new:
                ids: list[int] = []
                machine.close(machine.read(0, p.encode(), ids), ids)
                known[p] = array("I", ids).tobytes()
        return list(map(known.__getitem__, pieces))

    def stream(self, text: Iterable[str]) -> Iterator[int]:
        """Ids of a text that comes in pieces cut at white space, as soon as they are settled."""
        machine = TextTransducer(self)
        for part in text:
            for block, more in blocks_of(part):
                yield from array("I", machine.feed(block, more))

    def encode(self, texts: list[str]) -> list[tuple[int, bytes, str]]:
        """For each text: number of ids, ids as little-endian unsigned 32-bit integers, and what the file's decoder makes of them."""
        out = []
        for t in texts:
            machine, decoder = TextTransducer(self), FileDecoder(self.spoken)
            ids = [machine.feed(block, more) for block, more in blocks_of(t)]
            said = b"".join([decoder.feed(array("I", x)) for x in ids])
            out.append((sum(map(len, ids)) // 4, b"".join(ids), said.decode()))
        return out

    def digests(self, text: str) -> tuple[int, str, str]:
        """Number of ids, and SHA-256 of ids and decoded text; only one block's ids are held."""
        machine, decoder, n = TextTransducer(self), FileDecoder(self.spoken), 0
        of_ids, of_text = hashlib.sha256(), hashlib.sha256()
        for block, more in blocks_of(text):
            ids = machine.feed(block, more)
            n += len(ids) // 4
            of_ids.update(ids)
            of_text.update(decoder.feed(array("I", ids)))
        return n, of_ids.hexdigest(), of_text.hexdigest()

    def text_of(self, ids: Iterable[int]) -> str:
        """Readable text: the bytes of the tokens through the incremental decoder, a space after each word's last token."""
        decoder, out, chars = ByteDecoder(), [], byte_chars()
        mark = self.table.suffix
        for i in ids:
            name = self.table.names[i]
            if i in self.special.values():
                out += [decoder.close(), name, " "]
                continue
            last = bool(mark) and name.endswith(mark)
            out.append(decoder.feed(bytes(chars[c] for c in (name[: -len(mark)] if last else name))))
            if last:
                out += [decoder.close(), " "]
        return "".join([*out, decoder.close()]).rstrip(" ")


class BpeRoundTrip:
    """n_tokens, ids_sha256 and decoded_sha256 of every text, or the ids and the decoded text themselves.

    A null text is empty: no ids, the hash of nothing. Each row is judged alone, so repeated rows get equal results; columns of the new
    names are replaced, others stay. With digests, a text of any length passes through in blocks.
    """

    def __init__(self, path: str):
        self.path = path

    def apply(self, docs: DataFrame, text: str = "text", digests: bool = True) -> DataFrame:
        ship(docs.sparkSession)
        path = self.path
        fields = [("n_tokens", T.LongType())] + ([("ids_sha256", T.StringType()), ("decoded_sha256", T.StringType())] if digests else [("ids", T.ArrayType(T.LongType())), ("decoded", T.StringType())])
        names = [n for n, _ in fields]
        keep = [c for c in docs.columns if c not in names]
        schema = T.StructType([docs.schema[c] for c in keep] + [T.StructField(*f) for f in fields])

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            codec = load(path)
            for batch in units(batches, text):
                texts = [t or "" for t in batch.column(text).to_pylist()]
                if digests:
                    rows = [codec.digests(t) for t in texts]
                    new = [pa.array([r[i] for r in rows], pa.string()) for i in (1, 2)]
                else:
                    rows = codec.encode(texts)
                    new = [pa.array([list(array("I", i)) for _, i, _ in rows], pa.list_(pa.int64())), pa.array([d for _, _, d in rows], pa.string())]
                yield pa.RecordBatch.from_arrays([*(batch.column(c) for c in keep), pa.array([r[0] for r in rows], pa.int64()), *new], [*keep, *names])

        return docs.select(*keep).mapInArrow(run, schema)
