"""Vectorised word hashing over Arrow string buffers.

A word is a maximal run of ASCII letters, digits, underscores and non-ASCII
bytes, lower-cased for ASCII and Latin-1 letters.  Its 64-bit hash is a
polynomial over its bytes, taken for a whole buffer at once from one prefix
sum of ``byte * P**i`` (mod 2**64) and the inverse powers of the odd base, so
no Python code runs per word or per document.  Null texts count as empty;
texts of any length are cut into segments between words, so scratch memory is
bounded by ``SEG`` bytes and not by the longest text.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa

SEG = 1 << 19
_BASE = 0x9E3779B97F4A7C15
_MOD = 1 << 64

_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32
_WORD = np.zeros(256, dtype=bool)
for _a, _b in ((48, 58), (65, 91), (95, 96), (97, 123), (128, 256)):
    _WORD[_a:_b] = True

_powers: dict[str, np.ndarray] = {}


def _power_tables(n: int) -> tuple[np.ndarray, np.ndarray]:
    have = _powers.get("p")
    if have is None or len(have) < n:
        with np.errstate(over="ignore"):
            base, inverse = np.uint64(_BASE), np.uint64(pow(_BASE, -1, _MOD))
            _powers["p"] = np.cumprod(np.concatenate([[np.uint64(1)], np.full(n - 1, base)]), dtype=np.uint64)
            _powers["q"] = np.cumprod(np.concatenate([[np.uint64(1)], np.full(n - 1, inverse)]), dtype=np.uint64)
    return _powers["p"], _powers["q"]


def mix(h: np.ndarray) -> np.ndarray:
    """Finalise 64-bit hashes so that every bit depends on every bit."""
    h = h ^ (h >> np.uint64(30))
    h *= np.uint64(0xBF58476D1CE4E5B9)
    h ^= h >> np.uint64(27)
    h *= np.uint64(0x94D049BB133111EB)
    h ^= h >> np.uint64(31)
    return h


@dataclass
class Words:
    """Word hashes of a batch: row r owns ``hashes[bounds[r]:bounds[r + 1]]``."""

    hashes: np.ndarray
    bounds: np.ndarray
    rows: np.ndarray

    def ngrams(self, n: int) -> tuple[np.ndarray, np.ndarray]:
        """Hash and row of every n-word sequence inside a row."""
        h, k = self.hashes, len(self.hashes) - n + 1
        if k <= 0:
            return np.empty(0, np.uint64), np.empty(0, np.int64)
        inside = self.rows[: k] == self.rows[n - 1 :]
        g = h[:k].copy()
        for j in range(1, n):
            g *= np.uint64(0xD6E8FEB86659FD93)
            g += h[j : j + k]
        return mix(g[inside]), self.rows[:k][inside]


def buffers(col: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Bytes and row offsets of a string or binary array, nulls as empty."""
    if isinstance(col, pa.ChunkedArray):
        col = col.combine_chunks()
    large = pa.types.is_large_string(col.type) or pa.types.is_large_binary(col.type)
    if col.null_count:
        col = col.fill_null("" if pa.types.is_string(col.type) or pa.types.is_large_string(col.type) else b"")
    _, off, data = col.buffers()
    if len(col) == 0 or off is None:
        return np.empty(0, np.uint8), np.zeros(len(col) + 1, np.int64)
    offs = np.frombuffer(off, np.int64 if large else np.int32)[col.offset : col.offset + len(col) + 1].astype(np.int64)
    raw = np.frombuffer(data, np.uint8)[offs[0] : offs[-1]] if data is not None else np.empty(0, np.uint8)
    return raw, offs - offs[0]


def _segments(raw: np.ndarray, offs: np.ndarray) -> list[int]:
    """Cut points at most SEG apart, each at a row start or just after a non-word byte."""
    cuts, at, n = [0], 0, len(raw)
    while n - at > SEG:
        k = int(np.searchsorted(offs, at + SEG, "right")) - 1
        cut = int(offs[k])
        if cut <= at:
            gaps = np.flatnonzero(~_WORD[raw[at : at + SEG]])
            if len(gaps):
                cut = at + int(gaps[-1]) + 1
            else:
                end = int(offs[k + 1])
                far = at + SEG
                while far < end and _WORD[raw[far]]:
                    far += 1
                cut = far
        cuts.append(cut)
        at = cut
    if cuts[-1] != n:
        cuts.append(n)
    return cuts


def words(col: pa.Array) -> Words:
    """All words of a string column."""
    raw, offs = buffers(col)
    hashes, at = [], []
    cuts = _segments(raw, offs)
    for lo, hi in zip(cuts, cuts[1:]):
        b = raw[lo:hi]
        n = len(b)
        power, inverse = _power_tables(max(SEG, n) + 1)
        low = _LOWER[b]
        c3 = np.flatnonzero(b[:-1] == 0xC3)
        if len(c3):
            c3 = c3[(b[c3 + 1] >= 0x80) & (b[c3 + 1] <= 0x9E) & (b[c3 + 1] != 0x97)] + 1
            low[c3] += 32
        word = _WORD[b]
        fresh = np.zeros(n + 1, bool)
        inner = offs[np.searchsorted(offs, lo, "left") : np.searchsorted(offs, hi, "right")] - lo
        fresh[inner] = True
        fresh[0] = fresh[n] = True
        start = word.copy()
        start[1:] &= ~word[:-1] | fresh[1:n]
        end = word.copy()
        end[:-1] &= ~word[1:] | fresh[1:n]
        s, e = np.flatnonzero(start), np.flatnonzero(end) + 1
        total = np.zeros(n + 1, np.uint64)
        np.cumsum((low.astype(np.uint64) + np.uint64(1)) * power[:n], out=total[1:])
        hashes.append(mix((total[e] - total[s]) * inverse[s] + (e - s).astype(np.uint64)))
        at.append(s + lo)
    h = np.concatenate(hashes) if hashes else np.empty(0, np.uint64)
    p = np.concatenate(at) if at else np.empty(0, np.int64)
    bounds = np.searchsorted(p, offs, "left")
    rows = np.repeat(np.arange(len(offs) - 1), np.diff(bounds))
    return Words(h, bounds, rows)


def hash_word(text: str) -> int:
    """Hash of one word by the definition, for tests and small vocabularies."""
    h, n = 0, 0
    for n, b in enumerate(text.lower().encode(), 1):
        h = (h + (b + 1) * pow(_BASE, n - 1, _MOD)) % _MOD
    return int(mix(np.array([(h + n) % _MOD], np.uint64))[0])


class HashTable:
    """Open-addressed uint64 -> row lookup, built and probed with numpy."""

    def __init__(self, keys: np.ndarray):
        keys = np.ascontiguousarray(keys, np.uint64)
        self.bits = max(4, int(np.ceil(np.log2(max(1, len(keys)) * 2 + 1))))
        size = 1 << self.bits
        self.keys, self.rows = np.zeros(size, np.uint64), np.full(size, -1, np.int32)
        todo = np.arange(len(keys), dtype=np.int32)
        slot = (keys >> np.uint64(64 - self.bits)).astype(np.int64)
        while len(todo):
            free = self.rows[slot] < 0
            here = slot[free]
            self.rows[here] = todo[free]
            done = self.rows[slot] == todo
            self.keys[slot[done]] = keys[todo[done]]
            todo, slot = todo[~done], (slot[~done] + 1) & (size - 1)

    def find(self, keys: np.ndarray) -> np.ndarray:
        """Row of each key, -1 where absent."""
        slot = (keys >> np.uint64(64 - self.bits)).astype(np.int64)
        row = self.rows[slot]
        todo = np.flatnonzero((row >= 0) & (self.keys[slot] != keys))
        at = slot[todo]
        while len(todo):
            at = (at + 1) & (len(self.rows) - 1)
            row[todo] = self.rows[at]
            go = (row[todo] >= 0) & (self.keys[at] != keys[todo])
            todo, at = todo[go], at[go]
        return row
