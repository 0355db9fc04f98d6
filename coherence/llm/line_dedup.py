"""Line dedup: keep a line only where it first occurs in the corpus.

Lines of a text are what ``\\n`` separates; two lines are the same when they
agree after blanks, tabs and carriage returns at their ends are taken off.
The order of occurrences is (doc_id, position), null doc_ids last.  Lines
that are empty after trimming are always kept: they carry layout, not content.

Plan: explode lines to 128-bit hashes (JVM) -> range partitioning on (hash,
document, position) with that sort inside -> a streaming kernel that compares
neighbours and lets only repeats through -> shuffle by document -> a streaming
kernel that packs each document's decisions into a compressed bitmap.  The
range key holds the position too, so a line repeated a billion times is cut
over many partitions; the one row per partition whose group may have begun
earlier is settled against the last hashes of the partitions before it.

Bitmap: run lengths as LEB128 varints, kept and dropped runs in turn, the
first run kept (possibly 0 long).  A text without repeats costs 1-3 bytes.

Defined edge cases: null text has 0 lines and an empty bitmap; empty text has
one kept line.  Rows that agree in doc_id and text are one document.  Other
columns are ignored, whatever their names.  Texts of any length and number of
lines are cut whole; an empty table gives an empty result.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from . import common

_MARK = 2


def _hashed_lines(docs: DataFrame, doc_id: str, text: str) -> DataFrame:
    base = docs.select(F.col(doc_id).cast("long").alias("d"), F.xxhash64(text).alias("t"), F.col(text).alias("x"))
    lines = F.coalesce(F.array_append(F.split("x", "\n", -1), F.lit(None).cast("string")), F.array(F.lit(None).cast("string")))
    key = common.trim_key(F.col("line"))
    return (
        base.select("d", "t", F.posexplode(lines).alias("p", "line"))
        .where(F.col("line").isNull() | (key != ""))
        .select(
            F.when(F.col("line").isNotNull(), F.xxhash64(key)).otherwise(F.xxhash64("d", "t")).alias("h"),
            F.when(F.col("line").isNotNull(), F.xxhash64(F.lit(7), key)).alias("g"),
            F.col("d").isNull().alias("n"), F.coalesce("d", F.lit(0)).alias("d"), "t", "p",
        )
    )


def _repeats(batches):
    """Neighbour comparison over rows sorted by (h, g, n, d, t, p).

    Passes on end-of-document rows (kind 0) and repeats (kind 1).  A partition's
    first group may go on from an earlier partition: its first row leaves as
    kind 3, and the group that ends the partition is named by a kind 2 row.
    """
    from pyspark import TaskContext

    part = TaskContext.get().partitionId()
    last = None
    for b in batches:
        if not b.num_rows:
            continue
        end = b["g"].is_null().to_numpy(zero_copy_only=False)
        h = b["h"].to_numpy()
        g = b["g"].fill_null(0).to_numpy()
        real = np.flatnonzero(~end)
        kind = np.zeros(len(h), np.int8)
        if len(real):
            hr, gr = h[real], g[real]
            same = np.empty(len(real), bool)
            same[1:] = (hr[1:] == hr[:-1]) & (gr[1:] == gr[:-1])
            same[0] = last is not None and (hr[0], gr[0]) == last
            kind[real] = np.where(same, 1, -1)
            if last is None:
                kind[real[0]] = 3
            last = (hr[-1], gr[-1])
        keep = np.flatnonzero(kind >= 0)
        out = b.take(pa.array(keep))
        yield pa.record_batch(
            [out["h"], out["g"], out["n"], out["d"], out["t"], out["p"], pa.array(kind[keep]), pa.array(np.full(len(keep), part, np.int32))],
            names=["h", "g", "n", "d", "t", "p", "kind", "part"],
        )
    if last is not None:
        yield pa.RecordBatch.from_pydict(
            {"h": [last[0]], "g": [last[1]], "n": [False], "d": [0], "t": [0], "p": [0], "kind": [_MARK], "part": [part]},
            schema=pa.schema([("h", pa.int64()), ("g", pa.int64()), ("n", pa.bool_()), ("d", pa.int64()), ("t", pa.int64()), ("p", pa.int32()), ("kind", pa.int8()), ("part", pa.int32())]),
        )


def varints(values: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """LEB128 bytes of non-negative ints, and the byte count of each."""
    v = values.astype(np.uint64)
    sizes = np.ones(len(v), np.int64)
    for k in range(1, 10):
        sizes += v >= np.uint64(1) << np.uint64(7 * k)
    at = np.cumsum(sizes) - sizes
    out = np.zeros(int(sizes.sum()), np.uint8)
    for k in range(int(sizes.max(initial=0))):
        m = sizes > k
        out[at[m] + k] = ((v[m] >> np.uint64(7 * k)) & np.uint64(127)) | (np.where(sizes[m] > k + 1, 128, 0).astype(np.uint64))
    return out, sizes


def unpack(bitmap: bytes) -> np.ndarray:
    """The keep flags that a bitmap stands for."""
    runs, value, shift = [], 0, 0
    for b in bitmap:
        value |= (b & 127) << shift
        shift += 7
        if b < 128:
            runs.append(value)
            value = shift = 0
    return np.repeat(np.arange(len(runs)) % 2 == 0, runs)


def _bitmaps(batches):
    """Pack rows sorted by (n, d, t, p) of repeats and one end row a document, which comes last (p = number of lines)."""
    schema = pa.schema([("doc_id", pa.int64()), ("t", pa.int64()), ("n_lines", pa.int32()), ("n_kept", pa.int32()), ("keep_bitmap", pa.binary())])
    rest = None
    for b in batches:
        cols = [b["n"].to_numpy(zero_copy_only=False), b["d"].to_numpy(), b["t"].to_numpy(), b["p"].to_numpy(), b["kind"].to_numpy()]
        if rest is not None:
            cols = [np.concatenate(x) for x in zip(rest, cols)]
        n, d, t, p, kind = cols
        ends = np.flatnonzero(kind == 0)
        if not len(ends):
            rest = cols
            continue
        cut = int(ends[-1]) + 1
        rest = [x[cut:] for x in cols]
        n, d, t, p, kind = (x[:cut] for x in cols)
        doc = np.concatenate([[0], np.cumsum(kind == 0)[:-1]])
        drop = kind == 1
        dp, dd = p[drop].astype(np.int64), doc[drop]
        fresh = np.ones(len(dp), bool)
        fresh[1:] = (dp[1:] != dp[:-1] + 1) | (dd[1:] != dd[:-1])
        start = np.flatnonzero(fresh)
        stop = np.append(start[1:], len(dp))[: len(start)] - 1
        lo, hi, owner = dp[start], dp[stop] + 1, dd[start]
        before = np.zeros(len(lo), np.int64)
        before[1:] = np.where(owner[1:] == owner[:-1], hi[:-1], 0)
        lines = p[ends].astype(np.int64)
        count = np.bincount(owner, minlength=len(ends))
        tail = lines.copy()
        has = count > 0
        tail[has] -= hi[np.cumsum(count)[has] - 1]
        slots = np.where(lines > 0, 2 * count + (tail > 0), 0)
        at = np.cumsum(slots) - slots
        runs = np.zeros(int(slots.sum()), np.int64)
        inner = np.arange(len(lo)) - np.repeat(np.cumsum(count) - count, count)
        runs[at[owner] + 2 * inner] = lo - before
        runs[at[owner] + 2 * inner + 1] = hi - lo
        runs[(at + slots - 1)[tail > 0]] = tail[tail > 0]
        data, sizes = varints(runs)
        offs = np.concatenate([[0], np.cumsum(sizes)])[np.concatenate([at, [len(runs)]])].astype(np.int32)
        bits = pa.Array.from_buffers(pa.binary(), len(ends), [None, pa.py_buffer(offs), pa.py_buffer(data)])
        ids = pa.array(d[ends], mask=n[ends])
        gone = np.bincount(owner, weights=hi - lo, minlength=len(ends)).astype(np.int64)
        yield pa.record_batch([ids, pa.array(t[ends]), pa.array(lines.astype(np.int32)), pa.array((lines - gone).astype(np.int32)), bits], schema=schema)


def keep_bitmaps(docs: DataFrame, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """One row per document: doc_id, t (hash of its text), n_lines, n_kept, keep_bitmap."""
    spark = docs.sparkSession
    order = ["h", "g", "n", "d", "t", "p"]
    parts = int(spark.conf.get("spark.sql.shuffle.partitions"))
    # Range bounds are sampled: from a table, so that texts are hashed once.
    lines = common.table(_hashed_lines(docs, doc_id, text), "line-hashes")
    flagged = common.table(
        lines.repartitionByRange(parts, *order).sortWithinPartitions(*order)
        .mapInArrow(common.lean(_repeats), "h long, g long, n boolean, d long, t long, p int, kind byte, part int"),
        "line-repeats",
    )
    common.release(lines)
    # A doubtful first row is a repeat exactly where the nearest earlier partition that has lines ends with its hash.
    # There is one mark and one such row a partition, so this join is as small as the list of partitions.
    marks = flagged.where(F.col("kind") == _MARK).select(F.col("h").alias("mh"), F.col("g").alias("mg"), F.col("part").alias("mp"))
    doubtful = flagged.where(F.col("kind") == 3)
    settled = doubtful.join(
        marks.groupBy("mh", "mg").agg(F.min("mp").alias("mp")),
        (F.col("h") == F.col("mh")) & (F.col("g") == F.col("mg")) & (F.col("mp") < F.col("part")), "left_semi",
    ).withColumn("kind", F.lit(1).cast("byte"))
    rows = flagged.where("kind in (0, 1)").union(settled).select("n", "d", "t", "p", "kind")
    # Rows repeated in full give equal decision rows; one of each stays, and a line is dropped only where no copy of the document may keep it.
    whole = (
        rows.repartition(parts, "n", "d", "t").sortWithinPartitions("n", "d", "t", "p", F.desc("kind"))
        .mapInArrow(common.lean(_packed), "doc_id long, t long, n_lines int, n_kept int, keep_bitmap binary")
    )
    return whole


def _one_copy(batches):
    """Merge the rows of repeated documents.

    With k copies of a document, each has an end row, and a line that goes
    everywhere has k repeat rows; a line first met in this document has k - 1
    and stays.  Groups are small (lines of one document), so a group is held
    whole and batches are cut at its end.
    """
    rest = None
    for b in batches:
        cols = [b["n"].to_numpy(zero_copy_only=False), b["d"].to_numpy(), b["t"].to_numpy(), b["p"].to_numpy(), b["kind"].to_numpy()]
        if rest is not None:
            cols = [np.concatenate(x) for x in zip(rest, cols)]
        n, d, t, p, kind = cols
        new = np.ones(len(d), bool)
        new[1:] = (n[1:] != n[:-1]) | (d[1:] != d[:-1]) | (t[1:] != t[:-1])
        cut = int(np.flatnonzero(new)[-1]) if len(d) else 0
        rest = [x[cut:] for x in cols]
        if cut:
            yield _merged(*(x[:cut] for x in cols), new[:cut])
    if rest is not None and len(rest[0]):
        n, d, t, p, kind = rest
        new = np.zeros(len(d), bool)
        new[0] = True
        yield _merged(n, d, t, p, kind, new)


def _packed(batches):
    return _bitmaps(_one_copy(batches))


def _merged(n, d, t, p, kind, new):
    group = np.cumsum(new) - 1
    copies = np.bincount(group[kind == 0], minlength=group[-1] + 1)
    first = new.copy()
    first[1:] |= (p[1:] != p[:-1]) | (kind[1:] != kind[:-1])
    at = np.flatnonzero(first)
    times = np.diff(np.append(at, len(p)))
    keep = at[(kind[at] == 0) | (times >= copies[group[at]])]
    return pa.record_batch([pa.array(x[keep]) for x in (n, d, t, p, kind)], names=["n", "d", "t", "p", "kind"])


@F.pandas_udf(T.StringType())
def _apply(text, bitmap):
    import pandas as pd

    def one(x, m):
        if x is None or m is None:
            return x
        keep = unpack(bytes(m))
        if keep.all():
            return x
        return "\n".join(line for line, k in zip(x.split("\n"), keep) if k)

    return pd.Series([one(x, m) for x, m in zip(text, bitmap)], dtype=object)


def drop_repeats(docs: DataFrame, doc_id: str = "doc_id", text: str = "text", drop_emptied: bool = False) -> DataFrame:
    """``docs`` with repeated lines cut from ``text``; all columns stay.

    A document of which no line is left but blank ones keeps those (often an empty text), or goes with
    ``drop_emptied``; one that was blank before stays either way.  Only bitmaps that drop something are joined back.
    """
    maps = common.table(keep_bitmaps(docs, doc_id, text).where("n_kept < n_lines"), "line-bitmaps")
    d, t, m, k = (common.free(docs, c) for c in "dtmk")
    maps = common.small(maps).select(F.col("doc_id").alias(d), F.col("t").alias(t), F.col("keep_bitmap").alias(m), (F.col("n_lines") - F.col("n_kept")).alias(k))
    joined = docs.join(maps, docs[doc_id].eqNullSafe(F.col(d)) & (F.xxhash64(docs[text]) == F.col(t)), "left")
    if drop_emptied:
        filled = F.size(F.filter(F.split(docs[text], "\n", -1), lambda line: common.trim_key(line) != ""))
        joined = joined.where(F.col(m).isNull() | (F.col(k) < F.when(F.col(m).isNotNull(), filled)))
    cut = F.when(F.col(m).isNull(), docs[text]).otherwise(_apply(docs[text], F.col(m)))
    return joined.select(*[cut.alias(c) if c == text else docs[c] for c in docs.columns])


SQL = """
WITH lines AS (
  SELECT doc_id, unnest(string_split(text, chr(10))) AS line, generate_subscripts(string_split(text, chr(10)), 1) - 1 AS p
  FROM documents WHERE text IS NOT NULL
), keyed AS (SELECT doc_id, p, trim(line, ' ' || chr(9) || chr(13)) AS k FROM lines
), ranked AS (
  SELECT doc_id, p, k = '' OR row_number() OVER (PARTITION BY k ORDER BY doc_id, p) = 1 AS keep FROM keyed
), islands AS (
  SELECT *, p - row_number() OVER (PARTITION BY doc_id, keep ORDER BY p) AS island FROM ranked
), runs AS (SELECT doc_id, keep, min(p) AS lo, count(*) AS n FROM islands GROUP BY doc_id, keep, island
), coded AS (
  SELECT *, CASE WHEN n < 128 THEN printf('%02X', n) WHEN n < 16384 THEN printf('%02X%02X', 128 + n % 128, n // 128)
    ELSE printf('%02X%02X%02X', 128 + n % 128, 128 + (n // 128) % 128, n // 16384) END AS code FROM runs
), packed AS (
  SELECT doc_id, sum(n)::INT AS n_lines, coalesce(sum(n) FILTER (keep), 0)::INT AS n_kept,
    CASE WHEN arg_min(keep, lo) THEN '' ELSE '00' END || string_agg(code, '' ORDER BY lo) AS keep_bitmap FROM coded GROUP BY doc_id
)
SELECT d.doc_id, coalesce(n_lines, 0)::INT AS n_lines, coalesce(n_kept, 0)::INT AS n_kept, coalesce(keep_bitmap, '') AS keep_bitmap
FROM documents d LEFT JOIN packed USING (doc_id)
"""


def query(spark, sf_dir):
    return keep_bitmaps(common.load(spark, sf_dir, "documents")).select("doc_id", "n_lines", "n_kept", F.hex("keep_bitmap").alias("keep_bitmap"))
