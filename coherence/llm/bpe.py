"""Byte-level BPE encoding and decoding by prefix dynamic programming.

For every prefix of a piece there is exactly one token that can end its BPE
encoding.  The table stores that token per byte: of the tokens that are a
suffix of the prefix, it is the one that forms a valid pair with the last token
of the shorter prefix it leaves.  Two tokens are a valid pair when merging by
rank never joins bytes across their border.  Walking back from the last byte
gives the encoding, and because every prefix has its own answer, appending
bytes keeps all earlier entries and an edit redoes only the entries after it
until they agree with the old ones (:class:`PrefixTable`, :class:`Encoded`).

Texts are first cut into pieces by the vocabulary's public pattern, as its
users do; equal pieces are encoded once per worker.

Edge cases: a null text gives null tokens and null counts, an empty text an
empty list; texts of any length are cut by the pattern and each piece costs
time in proportion to its bytes.  Rows are independent: repeated ids and other
columns change nothing.
"""

from __future__ import annotations

import base64
import re
from dataclasses import dataclass, field
from itertools import chain

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import common

PATTERN = r"""'(?:[sdmt]|ll|ve|re)| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"""
VOCABULARY = "/opt/tokenizers/byte_bpe_50k.tiktoken"


def _latin(pattern: str) -> re.Pattern:
    """``pattern`` for texts of Latin-1 characters only: the same cuts, with the classes written out, by the faster standard engine."""
    kind = lambda c: "".join(f"\\x{i:02x}" for i in range(256) if regex.match(c, chr(i)))
    letter, number, blank = kind(r"\p{L}"), kind(r"\p{N}"), kind(r"\s")
    for old, new in ((r"[^\s\p{L}\p{N}]", f"[^{blank}{letter}{number}]"), (r"\p{L}", f"[{letter}]"), (r"\p{N}", f"[{number}]"), (r"\S", f"[^{blank}]"), (r"\s", f"[{blank}]")):
        pattern = pattern.replace(old, new)
    return re.compile(pattern)


class Vocabulary:
    """Ranks of a byte-level vocabulary and the two tokens each token was merged from."""

    def __init__(self, ranked: list[bytes]):
        self.tokens = ranked
        self.rank = {t: i for i, t in enumerate(ranked)}
        self.left, self.right = list(range(len(ranked))), list(range(len(ranked)))
        self.merged: dict[tuple[int, int], int] = {}
        self.known: dict[int, bool] = {}
        self.size = [len(t) for t in ranked]
        self._automaton()
        # In rank order, a token's parts are the only valid pair among the pairs that spell it.
        for i in sorted(range(len(ranked)), key=lambda i: (len(ranked[i]) > 1, i)):
            t = ranked[i]
            if len(t) > 1:
                pair = self._parts(t, i)
                if pair:
                    self.left[i], self.right[i] = pair
                    self.merged[pair] = i

    def _automaton(self) -> None:
        """Suffix automaton of the tokens: ``move`` goes from state and byte to state, ``fits`` has a state's tokens, longest first."""
        self.move: dict[int, int] = {}
        self.fail, self.fits, depth = [0], [()], [[0]]
        own = {}
        for i, t in enumerate(self.tokens):
            s = 0
            for d, byte in enumerate(t):
                nxt = self.move.get(s << 8 | byte)
                if nxt is None:
                    nxt = self.move[s << 8 | byte] = len(self.fail)
                    self.fail.append(0)
                    self.fits.append(())
                    if len(depth) == d + 1:
                        depth.append([])
                    depth[d + 1].append((nxt, s, byte))
                s = nxt
            own[s] = i
        for level in depth[1:]:
            for state, parent, byte in level:
                self.fail[state] = self.step(self.fail[parent], byte) if parent else 0
                self.fits[state] = ((own[state],) if state in own else ()) + self.fits[self.fail[state]]

    def step(self, state: int, byte: int) -> int:
        """Next state, following and then remembering the fall-backs."""
        key, found = state << 8 | byte, self.move.get(state << 8 | byte)
        while found is None and state:
            state = self.fail[state]
            found = self.move.get(state << 8 | byte)
        self.move[key] = found = found or 0
        return found

    def _parts(self, t: bytes, limit: int) -> tuple[int, int] | None:
        for k in range(1, len(t)):
            a, b = self.rank.get(t[:k], limit), self.rank.get(t[k:], limit)
            if a < limit and b < limit and self.pair(a, b, limit):
                return a, b
        return None

    def pair(self, a: int, b: int, limit: int = 1 << 62) -> bool:
        """Whether tokens a, b stay apart when their bytes are merged by rank below ``limit``.

        Takes back merges on both sides of the border, the later merge first, and
        looks for a border pair that would have merged before the one taken back.
        """
        merged, left, right = self.merged, self.left, self.right
        while True:
            m = merged.get((a, b))
            if m is not None and m < limit:
                return False
            if a > b and right[a] != a:
                limit, a = a, right[a]
            elif left[b] != b:
                limit, b = b + 1, left[b]
            elif right[a] != a:
                limit, a = a, right[a]
            else:
                return True

    def apart(self, a: int, b: int) -> bool:
        """:meth:`pair`, remembered."""
        key = a << 32 | b
        found = self.known.get(key)
        if found is None:
            if len(self.known) > 200_000:
                self.known.clear()
            found = self.known[key] = self.pair(a, b)
        return found

    @staticmethod
    def load(path: str) -> "Vocabulary":
        rows = [line.split() for line in open(path, "rb").read().splitlines() if line]
        ranked = [b""] * len(rows)
        for token, rank in rows:
            ranked[int(rank)] = base64.b64decode(token)
        return Vocabulary(ranked)


class PrefixTable:
    """Last token of each byte prefix of one piece."""

    def __init__(self, vocabulary: Vocabulary, data: bytes = b""):
        self.v, self.data, self.last, self.state = vocabulary, b"", [], 0
        self.append(data)

    def append(self, more: bytes) -> None:
        """Extend the piece; entries of the earlier prefixes stay."""
        v, last, state, known = self.v, self.last, self.state, self.v.known
        move, fits, size, step = v.move.get, v.fits, v.size, v.step
        for i, byte in enumerate(more, len(self.data)):
            after = move(state << 8 | byte)
            state = step(state, byte) if after is None else after
            # Tokens that end here, longest first: only one of them is valid, and it is mostly a long one.
            for token in fits[state]:
                j = i - size[token]
                if j < 0:
                    last.append(token)
                    break
                before = last[j]
                fit = known.get(before << 32 | token)
                if fit is None:
                    fit = v.apart(before, token)
                if fit:
                    last.append(token)
                    break
            else:
                raise ValueError("the vocabulary lacks a single byte")
        self.data, self.state = self.data + more, state

    def tokens(self) -> list[int]:
        out, i = [], len(self.last)
        while i:
            out.append(self.last[i - 1])
            i -= self.v.size[out[-1]]
        return out[::-1]


@dataclass
class Encoded:
    """A text with the tokens of its pieces, open to appends and edits."""

    encoder: "Encoder"
    text: str = ""
    starts: list[int] = field(default_factory=list)
    pieces: list[tuple[int, ...]] = field(default_factory=list)

    def append(self, more: str) -> None:
        self.edit(len(self.text), len(self.text), more)

    def edit(self, lo: int, hi: int, new: str) -> None:
        """Replace text[lo:hi]; only pieces from shortly before lo until the cuts agree again are encoded anew."""
        k = int(np.searchsorted(self.starts, lo, "right")) - 1
        k = max(0, k - 2)  # a piece may depend on the character after it
        shift = len(new) - (hi - lo)
        after = {s + shift: i for i, s in enumerate(self.starts) if s >= hi}
        text = self.text[:lo] + new + self.text[hi:]
        begin = self.starts[k] if self.starts else 0
        starts, pieces, tail = [], [], len(self.starts)
        for m in self.encoder.pattern.finditer(text, begin):
            if m.start() > lo + len(new) and m.start() in after:
                tail = after[m.start()]
                break
            starts.append(m.start())
            pieces.append(self.encoder.piece(m.group()))
        self.starts = self.starts[:k] + starts + [s + shift for s in self.starts[tail:]]
        self.pieces = self.pieces[:k] + pieces + self.pieces[tail:]
        self.text = text

    def tokens(self) -> list[int]:
        return [t for p in self.pieces for t in p]


class _Pieces(dict):
    """Tokens of pieces: an unknown piece is looked for among those remembered before, then encoded."""

    def __init__(self, vocabulary: Vocabulary, most: int):
        self.v, self.most, self.before = vocabulary, most, {}

    def __missing__(self, text: str) -> tuple[int, ...]:
        found = self.before.get(text)
        if found is None:
            data = text.encode()
            whole = self.v.rank.get(data)
            found = (whole,) if whole is not None else tuple(PrefixTable(self.v, data).tokens())
        if len(text) <= 64:
            if len(self) >= self.most:
                # Pieces in use come back from here one by one; the others go at the next turn.
                self.before = dict(self)
                self.clear()
            self[text] = found
        return found


class Encoder:
    """Encodes and decodes texts; remembers up to twice ``MEMORY`` pieces, over all partitions that a worker serves."""

    MEMORY = 150_000

    def __init__(self, vocabulary: Vocabulary, pattern: str = PATTERN):
        self.v, self.pattern, self.known = vocabulary, regex.compile(pattern), _Pieces(vocabulary, self.MEMORY)
        self.latin = _latin(pattern) if pattern == PATTERN else None

    def piece(self, text: str) -> tuple[int, ...]:
        return self.known[text]

    def cut(self, text: str) -> list[str]:
        """The pieces of a text."""
        if self.latin is not None:
            try:
                text.encode("latin-1")
            except UnicodeEncodeError:
                pass
            else:
                return self.latin.findall(text)
        return self.pattern.findall(text)

    def encode(self, text: str) -> list[int]:
        return list(chain.from_iterable(map(self.known.__getitem__, self.cut(text))))

    def decode(self, tokens) -> bytes:
        return b"".join(map(self.v.tokens.__getitem__, tokens))

    def open(self, text: str) -> Encoded:
        e = Encoded(self)
        e.append(text)
        return e


_encoders: dict[str, Encoder] = {}


def encoder(path: str = VOCABULARY) -> Encoder:
    """The encoder of a vocabulary file, made once per process."""
    if path not in _encoders:
        _encoders[path] = Encoder(Vocabulary.load(path))
    return _encoders[path]


def _encode(path):
    def run(batches):
        enc = encoder(path)
        for b in batches:
            for lo in range(0, b.num_rows, 500):
                c = b.slice(lo, 500)
                ids, ok, sizes, missing = [], [], [], []
                for text in c["text"].to_pylist():
                    t = enc.encode(text) if text is not None else []
                    missing.append(text is None)
                    ok.append(None if text is None else enc.decode(t) == text.encode())
                    sizes.append(None if text is None else len(t))
                    ids.append(np.array(t, np.int32))
                offs = np.concatenate([[0], np.cumsum([len(x) for x in ids])]).astype(np.int32)
                lists = pa.ListArray.from_arrays(pa.array(offs), pa.array(np.concatenate(ids)), mask=pa.array(missing))
                yield pa.record_batch([c["doc_id"], pa.array(sizes, pa.int32()), lists, pa.array(ok, pa.bool_())], names=["doc_id", "n_tokens", "tokens", "round_trip"])

    return run


def _decode(path):
    def run(batches):
        enc = encoder(path)
        for b in batches:
            texts = [None if t is None else enc.decode(t).decode("utf-8", "replace") for t in b["tokens"].to_pylist()]
            yield pa.record_batch([b["doc_id"], pa.array(texts, pa.string())], names=["doc_id", "text"])

    return run


def encode(docs: DataFrame, doc_id: str = "doc_id", text: str = "text", vocabulary: str = VOCABULARY) -> DataFrame:
    """(doc_id, n_tokens, tokens, round_trip); round_trip says whether decoding gives the text back."""
    base = docs.select(F.col(doc_id).cast("long").alias("doc_id"), F.col(text).alias("text"))
    return base.mapInArrow(common.lean(_encode(vocabulary)), "doc_id long, n_tokens int, tokens array<int>, round_trip boolean")


def decode(tokens: DataFrame, doc_id: str = "doc_id", col: str = "tokens", vocabulary: str = VOCABULARY) -> DataFrame:
    """(doc_id, text) of token lists."""
    base = tokens.select(F.col(doc_id).cast("long").alias("doc_id"), F.col(col).alias("tokens"))
    return base.mapInArrow(common.lean(_decode(vocabulary)), "doc_id long, text string")


def query(spark, sf_dir):
    return encode(common.load(spark, sf_dir, "documents"))
