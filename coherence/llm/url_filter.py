"""URL filter: logistic regression on hashed character n-grams of host and path.

The features of a URL are the 3-, 4- and 5-byte n-grams of ``^host$`` and of
``^path$`` (lower-cased, each with its own salt, so the same letters in host
and path differ), hashed into 2**BITS columns and scaled to unit length.
Scheme, ``www.``, port, query and fragment are no features.  The model is
trained on a small labelled table of URLs by full-batch gradient descent with
an L2 penalty: at most LABELLED rows, those of the smallest URL hash (the bound
is a parameter).  Classes are weighted to equal mass and the intercept is then
set to the base rate, so scores are probabilities.  Every URL is scored.

Edge cases: null and empty URLs have a null score and are not rejected;
labels that are null are ignored; a URL with different labels counts with
each; with labels of one kind only, every URL gets the base rate, and without
any the even odds.  Repeated rows agree, URLs of any length are read whole, an
empty table gives an empty result, and other columns are ignored.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import pyarrow.compute
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import common, vectext

BITS, SIZES, LABELLED, STEPS, L2 = 18, (3, 4, 5), 20_000, 300, 1e-4


def parts(url):
    """(host, path) of a URL column; a URL without scheme is taken to begin with its host."""
    rest = F.lower(F.regexp_replace(url, r"^[A-Za-z][A-Za-z0-9+.-]*://", ""))
    host = F.regexp_replace(F.regexp_extract(rest, r"^([^/?#]*)", 1), r"^(?:.*@)?(?:www\.)?([^:]*)(?::\d+)?$", "$1")
    return host, F.regexp_extract(rest, r"^[^/?#]*([^?#]*)", 1)


def features(host: pa.Array, path: pa.Array, bits: int = BITS) -> tuple[np.ndarray, np.ndarray]:
    """(row, column) of every n-gram, rows ascending within host and within path."""
    rows, columns = [np.empty(0, np.int64)], [np.empty(0, np.int64)]
    for salt, col in ((1, host), (2, path)):
        raw, offs = vectext.buffers(col)
        n = len(offs) - 1
        size = np.diff(offs)
        wide = offs + 2 * np.arange(n + 1)
        data = np.zeros(int(wide[-1]), np.uint8)
        data[wide[:-1]], data[wide[1:] - 1] = 94, 36
        owner = np.repeat(np.arange(n), size)
        data[np.arange(len(raw)) + 2 * owner + 1] = raw
        owner = np.repeat(np.arange(n), size + 2)
        for k in SIZES:
            m = len(data) - k + 1
            if m <= 0:
                continue
            g = np.full(m, salt * 8 + k, np.uint64)
            for j in range(k):
                g = g << np.uint64(8) | data[j : j + m]
            ok = owner[:m] == owner[k - 1 :]
            rows.append(owner[:m][ok])
            columns.append((vectext.mix(g[ok]) >> np.uint64(64 - bits)).astype(np.int64))
    return np.concatenate(rows), np.concatenate(columns)


def _sigmoid(z: np.ndarray) -> np.ndarray:
    return 1 / (1 + np.exp(-np.clip(z, -60, 60)))


class Model:
    def __init__(self, weights: np.ndarray, bias: float):
        self.weights, self.bias = weights.astype(np.float32), float(bias)

    def scores(self, host: pa.Array, path: pa.Array) -> np.ndarray:
        rows, columns = features(host, path, len(self.weights).bit_length() - 1)
        n = len(host)
        size = np.maximum(np.bincount(rows, minlength=n), 1)
        z = np.bincount(rows, weights=self.weights[columns], minlength=n) / np.sqrt(size) + self.bias
        return _sigmoid(z)


def fit(host: pa.Array, path: pa.Array, y: np.ndarray, bits: int = BITS, steps: int = STEPS, l2: float = L2) -> Model:
    """Gradient descent with momentum on the class-balanced log loss."""
    base = (y.sum() + 1) / (len(y) + 2)
    prior = float(np.log(base / (1 - base)))
    if not 0 < y.sum() < len(y):
        return Model(np.zeros(1 << bits), prior)
    rows, columns = features(host, path, bits)
    used, at = np.unique(columns, return_inverse=True)
    norm = 1 / np.sqrt(np.maximum(np.bincount(rows, minlength=len(y)), 1))
    mass = np.where(y == 1, 0.5 / y.mean(), 0.5 / (1 - y.mean())) / len(y)
    w, v, b, vb = np.zeros(len(used)), np.zeros(len(used)), 0.0, 0.0
    for _ in range(steps):
        z = np.bincount(rows, weights=w[at], minlength=len(y)) * norm + b
        r = (_sigmoid(z) - y) * mass
        grad = np.bincount(at, weights=(r * norm)[rows], minlength=len(used)) + l2 * w
        v, vb = 0.9 * v - 4.0 * grad, 0.9 * vb - 4.0 * r.sum()
        w, b = w + v, b + vb
    weights = np.zeros(1 << bits)
    weights[used] = w
    return Model(weights, b + prior)


def train(labelled: DataFrame, url: str = "url", label: str = "label", bound: int = LABELLED, **how) -> Model:
    """Fit on at most ``bound`` rows of a labelled URL table."""
    host, path = parts(F.col(url))
    rows = (
        labelled.where(F.col(url).isNotNull() & F.col(label).isNotNull()).orderBy(F.xxhash64(url), url, label).limit(bound)
        .select(host.alias("host"), path.alias("path"), F.col(label).cast("int").alias("y")).toArrow()
    )
    return fit(rows["host"].combine_chunks(), rows["path"].combine_chunks(), rows["y"].to_numpy().astype(float), **how)


def score(urls: DataFrame, model: Model, key: str = "page_id", url: str = "url", cut: float = 0.5) -> DataFrame:
    """(key, url, score, rejected) of every row."""
    shared = urls.sparkSession.sparkContext.broadcast(model)
    host, path = parts(F.col(url))

    def run(batches):
        for b in batches:
            for lo in range(0, b.num_rows, 5000):
                c = b.slice(lo, 5000)
                s = shared.value.scores(c["host"], c["path"])
                none = np.array(pa.compute.equal(pa.compute.coalesce(c["url"], ""), ""))
                yield pa.record_batch([c["key"], c["url"], pa.array(s, mask=none), pa.array((s >= cut) & ~none)], names=["key", "url", "score", "rejected"])

    base = urls.select(F.col(key).alias("key"), F.col(url).alias("url"), F.coalesce(host, F.lit("")).alias("host"), F.coalesce(path, F.lit("")).alias("path"))
    kind = urls.select(key).schema[0].dataType.simpleString()
    return base.mapInArrow(common.lean(run), f"key {kind}, url string, score double, rejected boolean").withColumnRenamed("key", key)


def labelled_urls(pages: DataFrame, docs: DataFrame, labels: DataFrame) -> DataFrame:
    """Labelled URLs of the given tables: pages whose URL carries the id of a labelled document, label 1 where that is not English.

    The tables label documents, not URLs; quality and toxicity say nothing
    about a URL's letters, so the language, which a crawl filter also wants
    and which paths do carry, is what is learnt.
    """
    number = F.regexp_extract("url", r"^[^/]*//[^/]+/\D*(\d{1,18})", 1)
    want = labels.select("doc_id").join(docs.select("doc_id", "lang"), "doc_id").select("doc_id", (F.col("lang") != "en").cast("int").alias("label")).distinct()
    return pages.select("url", F.when(number != "", number).cast("long").alias("doc_id")).join(want, "doc_id").select("url", "label")


def query(spark, sf_dir):
    pages = common.load(spark, sf_dir, "pages")
    table = labelled_urls(pages, common.load(spark, sf_dir, "documents"), common.load(spark, sf_dir, "labels"))
    return score(pages, train(table))
