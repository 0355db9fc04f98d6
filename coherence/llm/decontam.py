"""Benchmark decontamination by SimHash windows and weighted shingles.

Texts and items are words (see :mod:`vectext`); a shingle is a word pair,
weighted by its rarity among the items, ln(1 + items / items that hold it); a
pair that no item holds weighs as one that a single item holds.  Around every
position a window as long as each item is a candidate for that item.

1. The window's SimHash: the sign, per bit, of the weighted sum of its
   shingles' hash bits, from prefix sums over the text.
2. Multi-index: fingerprints are cut into BLOCKS blocks of 16 bits.  Two
   fingerprints within RADIUS agree in some block up to RADIUS // BLOCKS bits
   (pigeonhole), so each item is filed, with the items of its length, under
   every block value that close; four look-ups give all items within the
   radius, none missed, and nothing else names a candidate.
3. Candidates within the radius are verified by the exact weighted Jaccard
   similarity of window and item, counted with multiplicity.

Windows that cannot pass step 3 with any item are not fingerprinted: the weight
of a window's shingles that some item holds, against the lightest item of its
length, bounds every similarity from above.  This drops no result.

Result: one row per (document, item) that passes: the best similarity, its
Hamming distance and the first word of the best window (the earliest, on
ties).  Texts shorter than an item are compared whole.  Items of fewer than
two words are not searched (``benchmark_items`` lists them as such); null
texts, ids and empty texts give no row.  Rows that share a doc_id are merged
by the best similarity.  Columns beside id and text are ignored.  Texts of any
length are searched whole, PIECE windows at a time; empty tables give no row.
"""

from __future__ import annotations

from collections import Counter
from functools import lru_cache
from itertools import combinations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import common, vectext

THRESHOLD, RADIUS, BLOCKS = 0.5, 19, 4


@lru_cache
def _ball(radius: int) -> np.ndarray:
    """All 16-bit masks of at most ``radius`` set bits."""
    return np.array([sum(1 << i for i in c) for k in range(radius + 1) for c in combinations(range(16), k)], np.uint16)


def _signs(h: np.ndarray) -> np.ndarray:
    """Bits of hashes as -1/+1, one row a hash."""
    bits = np.unpackbits(h.astype("<u8").view(np.uint8).reshape(-1, 8), axis=1, bitorder="little")
    return bits.astype(np.float32) * 2 - 1


def _pack(sums: np.ndarray) -> np.ndarray:
    return np.packbits(sums > 0, axis=1, bitorder="little").view("<u8").ravel()


class Index:
    """Fingerprints, weights and multi-index blocks of a slice of the benchmark.

    ``whole`` has the items, and the sorted pairs of two holders or more with their holders, of the whole
    benchmark; without it the slice is the benchmark.  A pair that is not listed weighs as one of one holder.
    """

    def __init__(self, ids: list, texts: list, radius: int = RADIUS, threshold: float = THRESHOLD, whole: tuple[int, np.ndarray, np.ndarray] | None = None):
        w = vectext.words(pa.array(texts, pa.string()))
        self.threshold, self.radius = threshold, radius
        size = np.diff(w.bounds)
        keep = np.flatnonzero(size >= 2)
        g, rows = w.ngrams(2)
        lists = [g[np.searchsorted(rows, r) : np.searchsorted(rows, r, "right")] for r in keep]
        self.ids = np.array([ids[r] for r in keep], np.int64)
        self.words = size[keep]
        vocabulary, holders = np.unique(np.concatenate([np.unique(x) for x in lists]) if lists else np.empty(0, np.uint64), return_counts=True)
        n_items, mine = len(lists), vocabulary
        if whole is not None:
            n_items, repeated, known_holders = whole
            vocabulary = np.union1d(mine, repeated)
            holders = np.ones(len(vocabulary), np.int64)
            holders[np.searchsorted(vocabulary, repeated)] = known_holders
        #: Pairs that items of this slice hold.
        self.held = np.isin(vocabulary, mine)
        self.table = vectext.HashTable(vocabulary)
        self.weight = np.log1p(n_items / holders).astype(np.float64)
        self.other = float(np.log1p(n_items))
        self.counts, self.total, prints = [], np.zeros(len(lists)), np.zeros(len(lists), np.uint64)
        for i, x in enumerate(lists):
            at = np.searchsorted(vocabulary, x)
            self.counts.append(Counter(at.tolist()))
            self.total[i] = self.weight[at].sum()
            prints[i] = _pack((_signs(x) * self.weight[at, None].astype(np.float32)).sum(0, keepdims=True))[0]
        self.prints = prints
        # Items by window length: a window serves all items of its length.
        self.lengths = sorted(set(self.words.tolist()))
        self.lightest = {n: float(self.total[self.words == n].min()) for n in self.lengths}
        self.least = {n: threshold * x for n, x in self.lightest.items()}
        #: Per length and block, the filed values in order and the items filed under them.
        self.blocks = {}
        near = _ball(radius // BLOCKS)
        for n in self.lengths:
            own = np.flatnonzero(self.words == n).astype(np.int32)
            for k in range(BLOCKS):
                block = ((prints[own] >> np.uint64(16 * k)) & np.uint64(0xFFFF)).astype(np.uint16)
                value = (block[:, None] ^ near[None, :]).ravel()
                order = np.argsort(value, kind="stable")
                self.blocks[n, k] = value[order], np.repeat(own, len(near))[order]

    def candidates(self, prints: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray]:
        """(fingerprint, item) index pairs within the radius, items of n words only."""
        found = []
        for k in range(BLOCKS):
            values, items = self.blocks[n, k]
            block = ((prints >> np.uint64(16 * k)) & np.uint64(0xFFFF)).astype(np.uint16)
            lo, hi = np.searchsorted(values, block, "left"), np.searchsorted(values, block, "right")
            who = np.repeat(np.arange(len(prints)), hi - lo)
            item = items[np.arange(len(who)) - np.repeat(np.cumsum(hi - lo) - (hi - lo), hi - lo) + lo[who]]
            ok = np.bitwise_count(prints[who] ^ self.prints[item]) <= self.radius
            found.append(who[ok].astype(np.int64) * len(self.ids) + item[ok])
        pair = np.unique(np.concatenate(found))
        return pair // max(1, len(self.ids)), pair % max(1, len(self.ids))

    def similarity(self, known: np.ndarray, item: int) -> float:
        """Weighted Jaccard of a window (vocabulary rows, -1 for none) and an item."""
        have = Counter(known.tolist())
        unknown = have.pop(-1, 0)
        window = sum(self.weight[s] * c for s, c in have.items()) + unknown * self.other
        own = self.counts[item]
        both = sum(self.weight[s] * min(c, own[s]) for s, c in have.items() if s in own)
        # Rounded, so that the order of the sums, which slices change, decides nothing.
        return round(both / (window + self.total[item] - both), 12)

    def worth(self, known: np.ndarray, rows: np.ndarray) -> np.ndarray:
        """Rows of a batch with a window that could pass, given vocabulary rows of its word pairs."""
        mass = np.zeros(len(known) + 1)
        mass[1:] = np.cumsum(np.where((known >= 0) & self.held[known], self.weight[known], 0.0))
        found = []
        for n in self.lengths:
            m = n - 1
            at = np.flatnonzero(mass[m:] - mass[: max(0, len(mass) - m)] >= self.least[n] - 1e-6)
            found.append(rows[at][rows[at] == rows[at + m - 1]])
        # Texts shorter than the longest item are compared whole with the items they are shorter than.
        owner, first, size = np.unique(rows, return_index=True, return_counts=True)
        short = (size < self.lengths[-1] - 1) & (mass[first + size] - mass[first] >= min(self.least.values()) - 1e-6)
        return np.unique(np.concatenate([*found, owner[short]]))

    def search(self, g: np.ndarray):
        """(item, similarity, distance, start) of the windows of one text, given its word-pair hashes."""
        known = self.table.find(g)
        weight = np.where(known >= 0, self.weight[known], self.other)
        total = np.concatenate([[0.0], np.cumsum(weight)])
        held = np.concatenate([[0.0], np.cumsum(np.where((known >= 0) & self.held[known], weight, 0.0))])
        for n in self.lengths:
            m = min(n - 1, len(g))
            both, window = held[m:] - held[: len(held) - m], total[m:] - total[: len(total) - m]
            # An item shares at most the held weight, and its own; the rest of window and item is apart.
            starts = np.flatnonzero(both * (1 + self.threshold) >= self.threshold * (window + self.lightest[n]) - 1e-6)
            for piece in np.split(starts, np.flatnonzero(np.diff(starts) > m) + 1):
                for at in range(0, len(piece), PIECE):
                    own = piece[at : at + PIECE]
                    lo, hi = own[0], own[-1] + m
                    sums = np.zeros((hi - lo + 1, 64))
                    np.cumsum(_signs(g[lo:hi]) * weight[lo:hi, None], axis=0, out=sums[1:])
                    prints = _pack(np.round(sums[own - lo + m] - sums[own - lo], 3))
                    for a, i in zip(*(x.tolist() for x in self.candidates(prints, n))):
                        s = self.similarity(known[own[a] : own[a] + m], i)
                        if s >= self.threshold:
                            yield i, s, int(np.bitwise_count(prints[a] ^ self.prints[i])), int(own[a])


#: Windows fingerprinted at a time, which bounds the prefix sums of a very long text.
PIECE = 4096


def _scan(shared):
    schema = pa.schema([("doc_id", pa.int64()), ("item_id", pa.int64()), ("similarity", pa.float64()), ("distance", pa.int32()), ("start_word", pa.int32())])

    def run(batches):
        index = shared.value
        for b in batches:
            for lo in range(0, b.num_rows, 1000):
                c = b.slice(lo, 1000)
                g, rows = vectext.words(c["text"]).ngrams(2)
                out = []
                if not len(index.ids) or not len(g):
                    continue
                some = index.worth(index.table.find(g), rows)
                first, last = np.searchsorted(rows, some), np.searchsorted(rows, some, "right")
                for r, x, y in zip(some.tolist(), first.tolist(), last.tolist()):
                    best = {}
                    for i, s, dist, start in index.search(g[x:y]):
                        if (s, -start) > best.get(i, (0, 0, 0))[:2]:
                            best[i] = (s, -start, dist)
                    doc = c["d"][r].as_py()
                    out += [(doc, int(index.ids[i]), s, dist, -start) for i, (s, start, dist) in best.items()]
                if out:
                    yield pa.RecordBatch.from_arrays([pa.array(x, f.type) for x, f in zip(zip(*out), schema)], schema=schema)

    return run


def _pairs(batches):
    """The distinct word pairs of every item, and one null an item that has any."""
    for b in batches:
        g, rows = vectext.words(b["x"]).ngrams(2)
        order = np.lexsort((g, rows))
        g, rows = g[order], rows[order]
        first = np.ones(len(g), bool)
        first[1:] = (g[1:] != g[:-1]) | (rows[1:] != rows[:-1])
        yield pa.record_batch([pa.concat_arrays([pa.array(g[first].view(np.int64)), pa.nulls(len(np.unique(rows)), pa.int64())])], names=["g"])


def _whole(items: DataFrame) -> tuple[int, np.ndarray, np.ndarray]:
    """Items of the whole benchmark that have word pairs, and the pairs of two holders or more, sorted, with their holders."""
    counts = items.distinct().select("x").mapInArrow(common.lean(_pairs), "g long").groupBy("g").agg(F.count("*").alias("n")).where("n > 1 or g is null").toArrow()
    pair = counts["g"].is_valid().to_numpy(zero_copy_only=False) if counts.num_rows else np.empty(0, bool)
    g, n = counts["g"].fill_null(0).to_numpy().view(np.uint64), counts["n"].to_numpy()
    order = np.argsort(g[pair])
    return int(n[~pair].sum()), g[pair][order], n[pair][order]


#: Bytes of benchmark text in one index; a larger benchmark is searched slice by slice.
INDEX_BYTES = 8 << 20


def matches(docs: DataFrame, benchmark: DataFrame, doc_id: str = "doc_id", text: str = "text", item_id: str = "item_id", item_text: str = "text",
            threshold: float = THRESHOLD, radius: int = RADIUS) -> DataFrame:
    """(doc_id, item_id, similarity, distance, start_word) of every contaminated document and item.

    The index is broadcast in slices of at most INDEX_BYTES of item text, cut by
    hash of the item; each slice is one pass over the texts.  Weights are those
    of the whole benchmark in every slice, so slicing changes no result; for that,
    every slice also holds all word pairs that two items or more hold.
    """
    spark = docs.sparkSession
    items = benchmark.select(F.col(item_id).cast("long").alias("i"), F.col(item_text).alias("x")).where("i is not null and x is not null")
    slices = max(1, -(-common.text_bytes(items, "x") // INDEX_BYTES))
    base = docs.select(F.col(doc_id).cast("long").alias("d"), F.col(text).alias("text")).where("d is not null and text is not null")
    whole, out = _whole(items), None
    for k in range(slices):
        rows = sorted((r.i, r.x) for r in items.where(F.pmod(F.xxhash64("i"), F.lit(slices)) == k).distinct().toLocalIterator())
        index = spark.sparkContext.broadcast(Index([r[0] for r in rows], [r[1] for r in rows], radius, threshold, whole))
        found = base.mapInArrow(common.lean(_scan(index)), "doc_id long, item_id long, similarity double, distance int, start_word int")
        out = found if out is None else out.unionByName(found)
    best = F.max(F.struct("similarity", F.negative("start_word").alias("s"), F.negative("distance").alias("h")))
    return out.groupBy("doc_id", "item_id").agg(best.alias("b")).select(
        "doc_id", "item_id", F.col("b.similarity").alias("similarity"), (-F.col("b.h")).alias("distance"), (-F.col("b.s")).alias("start_word")
    )


def drop_contaminated(docs: DataFrame, benchmark: DataFrame, doc_id: str = "doc_id", text: str = "text", **how) -> DataFrame:
    """``docs`` without those in which a benchmark item was found; null ids stay."""
    d = common.free(docs, "d")
    bad = common.table(matches(docs, benchmark, doc_id, text, **how).select(F.col("doc_id").alias(d)).distinct(), "contaminated")
    return docs.join(common.small(bad), docs[doc_id] == F.col(d), "left_anti")


def query(spark, sf_dir):
    return matches(common.load(spark, sf_dir, "documents"), common.load(spark, sf_dir, "benchmark"))
