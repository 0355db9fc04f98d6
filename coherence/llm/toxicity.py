"""Toxicity by class-conditional Kneser-Ney models over the bytes of words.

Two models of order ORDER, one of toxic and one of ordinary labelled texts,
give each byte of a word its probability after the ORDER - 1 bytes before it
(padded at the word's start).  Only the highest order is counted per class,
with absolute discount D; below it both models back off to the same
continuation counts, taken over both classes, so an expression that is rare in
either class gets the same lower-order probability in both and little weight.

A passage is any ``window`` words in a row (a text of fewer words is one
passage).  Its score compares its two log-likelihoods, each divided by its
length in bytes: log P_toxic / bytes - log P_ordinary / bytes.  A document's
score is that of its highest passage, so an insult counts the same in a short
and in a long text; ``mean_score`` is the same over the whole text.  The
threshold is the one of highest F1 on labelled texts held out of training (the
middle of the gap below the last accepted score).

Training reads at most LABELLED labelled documents, those of the smallest hash
of doc_id; the bound is a parameter.  Scoring covers every text in full.

Edge cases: null texts and texts without words have null scores and are not
toxic; labels that are null or name no document are ignored; a document with
labels of both kinds counts as toxic; without labels of both kinds no document
is toxic.  Rows are scored one by one, so ties and repeated rows agree; texts of
any length are scored whole, an empty table gives an empty result, and columns
other than id, text and label are ignored.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import common, vectext

ORDER, DISCOUNT, WINDOW, LABELLED, HELD_OUT = 6, 0.75, 3, 20_000, 4
_PAD = 32


def word_grams(col: pa.Array):
    """Yield (grams, word of each gram, row of each word) per segment: each gram packs a byte of a word and ORDER - 1 before it."""
    raw, offs = vectext.buffers(col)
    cuts = vectext._segments(raw, offs)
    for lo, hi in zip(cuts, cuts[1:]):
        b = raw[lo:hi]
        low = vectext._LOWER[b]
        inside = vectext._WORD[b]
        fresh = np.zeros(len(b), bool)
        inner = offs[np.searchsorted(offs, lo, "left") : np.searchsorted(offs, hi, "left")] - lo
        fresh[inner] = True
        start = inside.copy()
        start[1:] &= ~inside[:-1] | fresh[1:]
        at = np.flatnonzero(inside)
        word = (np.cumsum(start) - 1)[at]
        begins = np.flatnonzero(start)
        pos = at - begins[word]
        value = low[at]
        g = value.astype(np.uint64)
        for j in range(1, ORDER):
            before = np.full(len(at), _PAD, np.uint64)
            before[j:] = value[:-j]
            before[pos < j] = _PAD
            g |= before << np.uint64(8 * j)
        rows = np.searchsorted(offs, begins + lo, "right") - 1
        yield g, word, rows


def _shared(keys: np.ndarray, n: int, longer: np.ndarray) -> np.ndarray:
    """Kneser-Ney probability of the last byte of n-byte keys, from the distinct (n + 1)-byte keys ``longer``."""
    if n == 0:
        return np.full(len(keys), 1 / 256)
    mask = np.uint64((1 << (8 * n)) - 1)
    k, c = np.unique(longer & mask, return_counts=True)
    context, first = np.unique(k >> np.uint64(8), return_index=True)
    total, types = np.add.reduceat(c, first), np.diff(np.append(first, len(k)))
    at = np.minimum(np.searchsorted(k, keys), len(k) - 1)
    count = np.where(k[at] == keys, c[at], 0)
    own = keys >> np.uint64(8)
    a = np.minimum(np.searchsorted(context, own), len(context) - 1)
    below = _shared(keys & np.uint64((1 << (8 * (n - 1))) - 1), n - 1, k)
    return np.where(context[a] == own, (np.maximum(count - DISCOUNT, 0) + DISCOUNT * types[a] * below) / total[a], below)


class Model:
    """Log-likelihood difference of the classes for every counted gram and context."""

    def __init__(self, grams: np.ndarray, toxic: np.ndarray, ordinary: np.ndarray):
        order = np.argsort(grams)
        grams, counts = grams[order], (toxic[order].astype(float), ordinary[order].astype(float))
        back = _shared(grams & np.uint64((1 << (8 * (ORDER - 1))) - 1), ORDER - 1, grams)
        context, at = np.unique(grams >> np.uint64(8), return_inverse=True)
        logp, loglam = [], []
        for c in counts:
            total = np.bincount(at, weights=c, minlength=len(context))
            types = np.bincount(at, weights=c > 0, minlength=len(context))
            seen = np.maximum(total, 1)
            lam = np.where(total > 0, DISCOUNT * types / seen, 1.0)
            logp.append(np.log(np.where(total[at] > 0, np.maximum(c - DISCOUNT, 0) / seen[at], 0) + lam[at] * back))
            loglam.append(np.log(lam))
        self.gram = (logp[0] - logp[1]).astype(np.float32)
        self.context = (loglam[0] - loglam[1]).astype(np.float32)
        self.grams, self.contexts = vectext.HashTable(vectext.mix(grams.copy())), vectext.HashTable(vectext.mix(context.copy()))
        self.threshold = np.inf

    def evidence(self, g: np.ndarray) -> np.ndarray:
        at = self.grams.find(vectext.mix(g.copy()))
        out = self.gram[at]
        new = np.flatnonzero(at < 0)
        c = self.contexts.find(vectext.mix(g[new] >> np.uint64(8)))
        out[new] = np.where(c >= 0, self.context[c], 0)
        return out

    def scores(self, col: pa.Array, window: int = WINDOW) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(best passage, whole text, number of words) per text, scores per byte; NaN where there is no word."""
        n = len(col)
        sums, sizes, rows = [np.empty(0)], [np.empty(0, np.int64)], [np.empty(0, np.int64)]
        for g, word, r in word_grams(col):
            sums.append(np.bincount(word, weights=self.evidence(g), minlength=len(r)))
            sizes.append(np.bincount(word, minlength=len(r)))
            rows.append(r)
        s, size, rows = (np.concatenate(x) for x in (sums, sizes, rows))
        count = np.bincount(rows, minlength=n)
        with np.errstate(invalid="ignore", divide="ignore"):
            mean = np.bincount(rows, weights=s, minlength=n) / np.bincount(rows, weights=size, minlength=n)
        total, length = np.concatenate([[0.0], np.cumsum(s)]), np.concatenate([[0], np.cumsum(size)])
        best = np.where((count > 0) & (count < window), mean, -np.inf)
        if len(s) >= window:
            value = (total[window:] - total[:-window]) / (length[window:] - length[:-window])
            ok = rows[: len(value)] == rows[window - 1 :]
            np.maximum.at(best, rows[: len(value)][ok], value[ok])
        return np.where(count > 0, best, np.nan), mean, count


def _count(batches):
    """Grams of labelled texts with their counts by class, summed per batch."""
    for b in batches:
        toxic = b["toxic"].to_numpy()
        for lo in range(0, b.num_rows, 500):
            part, kinds = b["text"].slice(lo, 500), toxic[lo : lo + 500]
            keys = [(g, kinds[rows[word]]) for g, word, rows in word_grams(part)]
            if keys:
                g, kind = np.concatenate([k[0] for k in keys]), np.concatenate([k[1] for k in keys])
                u, at = np.unique(g, return_inverse=True)
                t = np.bincount(at, weights=kind, minlength=len(u)).astype(np.int64)
                yield pa.record_batch([pa.array(u.view(np.int64)), pa.array(t), pa.array(np.bincount(at, minlength=len(u)) - t)], names=["g", "t", "o"])


def _score(shared, window):
    def run(batches):
        model = shared.value
        for b in batches:
            for lo in range(0, b.num_rows, 500):
                c = b.slice(lo, 500)
                best, mean, n = model.scores(c["text"], window)
                gone = np.isnan(best)
                rest = [c.column(i) for i in range(c.num_columns - 1)]
                yield pa.record_batch(
                    [*rest, pa.array(best, mask=gone), pa.array(mean, mask=gone), pa.array(n.astype(np.int32)), pa.array(np.nan_to_num(best, nan=-np.inf) >= model.threshold)],
                    names=[*c.schema.names[:-1], "score", "mean_score", "n_words", "toxic"],
                )

    return run


def train(docs: DataFrame, labels: DataFrame, doc_id: str = "doc_id", text: str = "text", label: str = "toxic", labelled: int = LABELLED, window: int = WINDOW) -> Model | None:
    """Fit both models on at most ``labelled`` labelled documents; None without labels of both kinds."""
    spark = docs.sparkSession
    chosen = (
        labels.where(F.col(label).isNotNull() & F.col(doc_id).isNotNull()).groupBy(F.col(doc_id).cast("long").alias("d")).agg(F.max(label).cast("int").alias("toxic"))
        .orderBy(F.xxhash64("d"), "d").limit(labelled)
    )
    base = docs.select(F.col(doc_id).cast("long").alias("d"), F.col(text).alias("text")).where("text is not null")
    rows = common.table(base.join(F.broadcast(chosen), "d").select("d", "toxic", "text"), "toxicity-labelled")
    held = F.pmod(F.xxhash64(F.lit(3), F.col("d")), F.lit(HELD_OUT)) == 0
    counts = rows.where(~held).select("toxic", "text").mapInArrow(common.lean(_count), "g long, t long, o long").groupBy("g").agg(F.sum("t").alias("t"), F.sum("o").alias("o")).toArrow()
    t, o = counts["t"].to_numpy(), counts["o"].to_numpy()
    if not t.sum() or not o.sum():
        return None
    model = Model(counts["g"].to_numpy().view(np.uint64), t, o)
    probe = spark.sparkContext.broadcast(model)
    tuned = rows.where(held).select("toxic", "text").withColumnRenamed("toxic", "y").mapInArrow(
        common.lean(_score(probe, window)), "y int, score double, mean_score double, n_words int, toxic boolean").select("y", "score").where("score is not null").toArrow()
    model.threshold = best_threshold(tuned["score"].to_numpy(), tuned["y"].to_numpy())
    return model


def best_threshold(score: np.ndarray, toxic: np.ndarray) -> float:
    """Threshold of highest F1, in the middle of the gap below the last accepted score; infinite without toxic texts."""
    if not toxic.sum():
        return np.inf
    order = np.argsort(-score, kind="stable")
    s, hit = score[order], np.cumsum(toxic[order])
    f1 = 2 * hit / (np.arange(1, len(s) + 1) + toxic.sum())
    f1[:-1][s[1:] == s[:-1]] = -1
    k = int(f1.argmax())
    return float((s[k] + s[k + 1]) / 2) if k + 1 < len(s) else float(s[k])


def score(docs: DataFrame, model: Model | None, doc_id: str = "doc_id", text: str = "text", window: int = WINDOW) -> DataFrame:
    """(doc_id, score, mean_score, n_words, toxic) of every row."""
    base = docs.select(F.col(doc_id).cast("long").alias("doc_id"), F.col(text).alias("text"))
    if model is None:
        return base.selectExpr("doc_id", "cast(null as double) score", "cast(null as double) mean_score", "cast(null as int) n_words", "false toxic")
    shared = docs.sparkSession.sparkContext.broadcast(model)
    return base.mapInArrow(common.lean(_score(shared, window)), "doc_id long, score double, mean_score double, n_words int, toxic boolean")


def drop_toxic(docs: DataFrame, corpus: DataFrame, labels: DataFrame, doc_id: str = "doc_id", text: str = "text", **how) -> DataFrame:
    """``docs`` without toxic documents; models are trained on labelled documents of ``corpus``."""
    model = train(corpus, labels, doc_id, text, **how)
    if model is None:
        return docs
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches):
        for b in batches:
            for lo in range(0, b.num_rows, 500):
                c = b.slice(lo, 500)
                best, _, _ = shared.value.scores(c[text])
                yield c.filter(pa.array(~(np.nan_to_num(best, nan=-np.inf) >= shared.value.threshold)))

    return docs.mapInArrow(common.lean(run), docs.schema)


def query(spark, sf_dir):
    docs, labels = common.load(spark, sf_dir, "documents"), common.load(spark, sf_dir, "labels")
    return score(docs, train(docs, labels))
