"""LM scoring by cross-entropy difference.

Two word-bigram models of equal build, one of target documents (labelled of
high quality) and one of the whole corpus, share one vocabulary: the words of
at least MIN_COUNT corpus occurrences, all others being one unknown word.  A
document's score is the mean over its words of target loss minus background
loss (in nats); low scores are near the target.

All words and bigrams of all documents are counted by key, so the models grow
with the corpus.  A key is a 64-bit hash; even among 10**9 bigrams about one
in 10**10 shares its key.

1. Documents are written as chunks of about CHUNK words: their words as places
   in the chunk's sorted vocabulary.
2. A chunk sends its distinct words and bigrams with their counts to the part
   that owns the key's leading bits, about PART keys a part; a part sums the
   counts of all chunks.  The sums of the keys that a chunk asked for are
   written as a table, with the totals of the part.
3. A chunk meets its sums again, joined by chunk, and its texts are scored.

No step holds more than one chunk or one part, and nothing that grows with the
corpus is collected or broadcast, but for at most TARGET_IDS target ids.

P(w|v) = (c(vw) + K P(w)) / (c(v) + K), P(w) = (c(w) + A / V) / (N + A).

Edge cases: null texts and texts without words have 0 words and null scores;
null doc_ids are scored and count for the background only; repeated rows are
counted and scored each; without target documents the target model is uniform.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import common, vectext

CHUNK, PART = 1 << 20, 1 << 21
K, A, MIN_COUNT = 8.0, 1.0, 2
#: Ids of target documents that are broadcast as one sorted array; beyond it they are joined.
TARGET_IDS = 4_000_000
#: Texts hashed at a time, and texts of a chunk at most.
STEP, CHUNK_TEXTS = 200, 100_000

_CHUNK = pa.schema([("chunk", pa.int64()), ("words", pa.int64()), *[(c, pa.binary()) for c in ("ids", "valid", "target", "sizes", "places", "vocabulary")]])
_SENT = pa.schema([("part", pa.int32()), ("chunk", pa.int64()), ("asks", pa.bool_()), ("keys", pa.binary()), ("b", pa.binary()), ("t", pa.binary())])
_STATS = ["total_b", "total_t", "rare_b", "rare_t", "known"]
_SUMS = pa.schema([("part", pa.int32()), ("chunk", pa.int64()), ("b", pa.binary()), ("t", pa.binary()), *[(c, pa.int64()) for c in _STATS]])


def _sql(schema: pa.Schema) -> str:
    names = {pa.int64(): "long", pa.int32(): "int", pa.bool_(): "boolean", pa.binary(): "binary"}
    return ", ".join(f"{f.name} {names[f.type]}" for f in schema)


def _pack(x: np.ndarray) -> bytes:
    """Counts in the narrowest type that holds them, byte plane by byte plane, after a byte that names its width."""
    x = x.astype(np.min_scalar_type(int(x.max())) if len(x) else np.uint8)
    return bytes([x.itemsize]) + x.view(np.uint8).reshape(-1, x.itemsize).T.tobytes()


def _unpack(data: bytes, kind: type = np.int64) -> np.ndarray:
    width = data[0]
    planes = np.frombuffer(data, np.uint8, offset=1).reshape(width, -1)
    return np.ascontiguousarray(planes.T).view(f"<u{width}").ravel().astype(kind)


def _distinct(x: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The distinct values in order and the place of each element among them, in 4 bytes a place."""
    order = np.argsort(x)
    x = x[order]
    new = np.ones(len(x), bool)
    np.not_equal(x[1:], x[:-1], out=new[1:])
    places = np.empty(len(x), np.int32)
    places[order] = np.cumsum(new, dtype=np.int32) - 1
    return x[new], places


def _rows(batches):
    """Rows one at a time: a batch holds many chunks or parts of chunks, and only one is copied out of it."""
    for batch in batches:
        for i in range(batch.num_rows):
            yield batch.slice(i, 1).to_pylist()[0]


def _chunks(size: int, wanted=None):
    """Texts (d, text), or (d, target, text), as chunks of ``size`` words; a text is never cut.

    ``wanted``, a broadcast sorted array, has the target ids; without it the column ``target`` tells.
    """

    def targets(c):
        if wanted is None:
            return c["target"].to_numpy(zero_copy_only=False)
        return np.isin(c["d"].fill_null(0).to_numpy(), wanted.value) & c["d"].is_valid().to_numpy(zero_copy_only=False)

    def one(k, held):
        from pyspark import TaskContext

        ids, valid, target, sizes, hashes = (np.concatenate(x) for x in zip(*held))
        vocabulary, places = _distinct(hashes)
        row = (TaskContext.get().partitionId() << 32) + k, len(hashes), ids.tobytes(), valid.tobytes(), target.tobytes(), _pack(sizes), _pack(places), vocabulary.tobytes()
        return pa.RecordBatch.from_arrays([pa.array([x], f.type) for x, f in zip(row, _CHUNK)], schema=_CHUNK)

    def run(batches):
        k, held, n, texts = 0, [], 0, 0
        for b in batches:
            for lo in range(0, b.num_rows, STEP):
                c = b.slice(lo, STEP)
                w = vectext.words(c["text"])
                d = c["d"]
                held.append((d.fill_null(0).to_numpy(), d.is_valid().to_numpy(zero_copy_only=False), targets(c), np.diff(w.bounds), w.hashes))
                n, texts = n + len(w.hashes), texts + c.num_rows
                if n >= size or texts >= CHUNK_TEXTS:
                    yield one(k, held)
                    k, held, n, texts = k + 1, [], 0, 0
        if held:
            yield one(k, held)

    return run


class _Chunk:
    """A chunk's texts, words and distinct bigrams."""

    def __init__(self, row: dict):
        self.ids, self.valid = np.frombuffer(row["ids"], np.int64), np.frombuffer(row["valid"], bool)
        self.target, self.sizes = np.frombuffer(row["target"], bool), _unpack(row["sizes"])
        self.places, self.vocabulary = _unpack(row["places"], np.int32), np.frombuffer(row["vocabulary"], np.uint64)
        self.rows = np.repeat(np.arange(len(self.sizes), dtype=np.int32), self.sizes)
        #: Words that are not the first of their text.
        self.later = np.flatnonzero(self.rows[1:] == self.rows[:-1]).astype(np.int32) + np.int32(1)
        h = self.vocabulary[self.places[self.later - 1]]
        h *= np.uint64(0xD6E8FEB86659FD93)
        h += self.vocabulary[self.places[self.later]]
        self.pairs, self.pair_places = _distinct(vectext.mix(h))


def _send(pair_bits: int, word_bits: int):
    """A chunk's keys and counts, by part: those of bigrams first, then those of words."""

    def run(batches):
        for row in _rows(batches):
            c, out = _Chunk(row), []
            mine = c.target[c.rows]
            for first, bits, keys, at, own in ((0, pair_bits, c.pairs, c.pair_places, mine[c.later]), (1 << pair_bits, word_bits, c.vocabulary, c.places, mine)):
                b, t = np.bincount(at, minlength=len(keys)), np.bincount(at[own], minlength=len(keys))
                cut = np.searchsorted(keys >> np.uint64(64 - bits), np.arange((1 << bits) + 1, dtype=np.uint64))
                for k in np.flatnonzero(np.diff(cut)).tolist():
                    s = slice(cut[k], cut[k + 1])
                    out.append((first + k, row["chunk"], row["asks"], keys[s].tobytes(), *((_pack(b[s]), _pack(t[s])) if row["counts"] else (None, None))))
            del c, row, mine, keys, at, own, b, t
            if out:
                yield pa.RecordBatch.from_arrays([pa.array(x, f.type) for x, f in zip(zip(*out), _SENT)], schema=_SENT)

    return run


def _sum(words_from: int, min_count: int):
    """The sums of one part's keys: a row a chunk that asked, and a row of the part's totals (of words only)."""

    def run(batches):
        rows, sent, part = [], [], None
        for r in _rows(batches):
            part = r["part"]
            rows.append((r["chunk"], r["asks"], len(r["keys"]) // 8, r["b"], r["t"]))
            sent.append(r["keys"])
        if not rows:
            return
        keys = np.frombuffer(b"".join(sent), np.uint64)
        sent.clear()
        keys, at = _distinct(keys)
        b, t = np.zeros((2, len(keys)), np.int64)
        lo = 0
        for _, _, n, rb, rt in rows:
            # A chunk sends a key once.
            if rb is not None:
                b[at[lo : lo + n]] += _unpack(rb)
                t[at[lo : lo + n]] += _unpack(rt)
            lo += n
        if part >= words_from:
            rare = b < min_count
            out = [(part, None, None, None, int(b.sum()), int(t.sum()), int(b[rare].sum()), int(t[rare].sum()), int((~rare).sum()))]
        else:
            out = []
        lo = 0
        for chunk, asks, n, _, _ in rows:
            here = at[lo : lo + n]
            lo += n
            if asks:
                out.append((part, chunk, _pack(b[here]), _pack(t[here]), None, None, None, None, None))
        if out:
            yield pa.RecordBatch.from_arrays([pa.array(x, f.type) for x, f in zip(zip(*out), _SUMS)], schema=_SUMS)

    return run


def _losses(c: _Chunk, counts: list, words_from: int, stats: dict, min_count: int, k: float, a: float) -> list[np.ndarray]:
    """Background loss and target loss (sums) of a chunk's texts, given its sums in order of parts."""
    known, out = None, []
    for m in ("b", "t"):
        c1, c2 = (np.concatenate([np.empty(0, np.int64)] + [_unpack(x[m]) for x in counts if (x["part"] >= words_from) == words]) for words in (True, False))
        if known is None:
            known = c1 >= min_count
            both = known[c.places[c.later]] & known[c.places[c.later - 1]]
            later, pair = c.later[both], c.pair_places[both]
        c1 = np.where(known, c1, stats[f"rare_{m}"])
        p = ((c1 + a / (stats["known"] + 1)) / (stats[f"total_{m}"] + a))[c.places]
        before = c1[c.places[later - 1]]
        p[later] = (c2[pair] + k * p[later]) / (before + k)
        out.append(np.bincount(c.rows, weights=-np.log(p), minlength=len(c.sizes)))
    return out


def _score(words_from: int, stats: dict, min_count: int, k: float, a: float):
    """Scores of chunks, from rows sorted by (chunk, part): the chunk itself has part -1."""

    def one(body, counts):
        c = _Chunk(body)
        back, target = _losses(c, counts, words_from, stats, min_count, k, a)
        none, n = c.sizes == 0, np.maximum(c.sizes, 1)
        back, target = back / n, target / n
        return pa.record_batch([pa.array(c.ids, mask=~c.valid), pa.array(c.sizes.astype(np.int32)), pa.array(target, mask=none), pa.array(back, mask=none), pa.array(target - back, mask=none)],
                               names=["doc_id", "n_words", "target_loss", "background_loss", "score"])

    def run(batches):
        body, counts = None, []
        for r in _rows(batches):
            if r["part"] >= 0:
                counts.append(r)
                continue
            if body is not None:
                yield one(body, counts)
            body, counts = r, []
        if body is not None:
            yield one(body, counts)

    return run


@dataclass
class Models:
    """Both models: the chunks of the texts that are counted.  Sums are made when texts are scored, for the keys of those texts."""

    docs: DataFrame
    columns: tuple[str, str]
    chunks: DataFrame
    min_count: int = MIN_COUNT
    k: float = K
    a: float = A


def _table(texts: DataFrame, size: int, wanted=None) -> DataFrame:
    return common.table(texts.mapInArrow(common.lean(_chunks(size, wanted)), _sql(_CHUNK)), "lm-chunks")


def train(docs: DataFrame, target_ids: DataFrame, doc_id: str = "doc_id", text: str = "text", bits: int | None = None, unigram_bits: int | None = None, chunk: int = CHUNK) -> Models:
    """Both models over all of ``docs``; ``target_ids`` has one column of ids.

    ``bits`` and ``unigram_bits``, once the numbers of hashed cells, are taken and have no effect: counts are exact.
    """
    spark = docs.sparkSession
    ids = target_ids.select(F.col(target_ids.columns[0]).cast("long").alias("d")).where("d is not null").distinct()
    base = docs.select(F.col(doc_id).cast("long").alias("d"), F.col(text).alias("text"))
    if ids.count() <= TARGET_IDS:
        wanted = spark.sparkContext.broadcast(np.sort(ids.toArrow()["d"].to_numpy()))
        return Models(docs, (doc_id, text), _table(base, chunk, wanted))
    flagged = base.join(ids.withColumn("target", F.lit(True)), "d", "left").select("d", F.coalesce("target", F.lit(False)).alias("target"), "text")
    return Models(docs, (doc_id, text), _table(flagged, chunk))


def score(docs: DataFrame, models: Models, doc_id: str = "doc_id", text: str = "text", chunk: int = CHUNK, part: int = PART) -> DataFrame:
    """(doc_id, n_words, target_loss, background_loss, score) of every row."""
    if docs is models.docs and (doc_id, text) == models.columns:
        asking, chunks = models.chunks, models.chunks.withColumns({"counts": F.lit(True), "asks": F.lit(True)})
    else:
        asking = _table(docs.select(F.col(doc_id).cast("long").alias("d"), F.lit(False).alias("target"), F.col(text).alias("text")), chunk)
        # Ids of these chunks are negative, so that they differ from those of the models.
        asking = asking.withColumn("chunk", -1 - F.col("chunk"))
        chunks = models.chunks.withColumns({"counts": F.lit(True), "asks": F.lit(False)}).unionByName(asking.withColumns({"counts": F.lit(False), "asks": F.lit(True)}))
    words = chunks.agg(F.coalesce(F.sum("words"), F.lit(0))).first()[0]
    pair_bits = max(3, (-(-words // part) - 1).bit_length())
    word_bits = max(2, pair_bits - 2)
    words_from, parts = 1 << pair_bits, (1 << pair_bits) + (1 << word_bits)
    sent = chunks.select("chunk", "counts", "asks", "ids", "valid", "target", "sizes", "places", "vocabulary").mapInArrow(common.lean(_send(pair_bits, word_bits)), _sql(_SENT))
    sums = common.table(sent.repartitionById(parts, F.col("part")).mapInArrow(common.lean(_sum(words_from, models.min_count)), _sql(_SUMS)), "lm-sums")
    total = sums.where("chunk is null").agg(*[F.coalesce(F.sum(c), F.lit(0)).alias(c) for c in _STATS]).first().asDict()
    body = asking.drop("words").withColumns({"part": F.lit(-1), "b": F.lit(None).cast("binary"), "t": F.lit(None).cast("binary")})
    found = sums.where("chunk is not null").select("chunk", "part", "b", "t")
    both = body.unionByName(found, allowMissingColumns=True).repartition(max(1, asking.count()), "chunk").sortWithinPartitions("chunk", "part")
    scored = common.lean(_score(words_from, total, models.min_count, models.k, models.a))
    return both.mapInArrow(scored, "doc_id long, n_words int, target_loss double, background_loss double, score double")


def query(spark, sf_dir):
    docs = common.load(spark, sf_dir, "documents")
    good = common.load(spark, sf_dir, "labels").where("quality = 1").select("doc_id")
    return score(docs, train(docs, good))
