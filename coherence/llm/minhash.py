"""MinHash near-dedup with sequential Bayesian verification.

1. One pass over the texts gives each document ``HASHES`` minhashes of its
   distinct word 3-grams (a text of fewer words is one shingle of all of them)
   and one key a band of ``ROWS`` minhashes.
2. Documents that share a band key form a bucket; of buckets with the same
   members one stays.  A bucket is only ever rows (key, doc), never an array.
   Round A tests each member against one pivot, the smallest doc_id of its
   buckets; round B tests every pair of bucket members that round A left in
   different components: the members outside the bucket's largest component
   meet all members, so that no more than twice the pairs to be tested are
   looked at.  Small buckets are joined to pairs; in a large one the signatures
   meet, cut into slices of the members outside.  So all banded candidates are
   decided - by test, or because both are in one group already - and a bucket
   of thousands of copies costs one test a member.
3. A test compares signatures in batches of ``BATCH``; with m of n equal, the
   posterior of the Jaccard similarity under a uniform prior is
   Beta(m+1, n-m+1), and a pair falls once P(similarity >= threshold) < miss.
4. Survivors are decided by the exact Jaccard similarity of their shingle sets.
5. Groups are the connected components of the verified pairs.

Edge cases: null doc_ids and null texts take part in no group (``near_groups``
gives them no row, ``one_of_each`` keeps them).  A text without words (empty,
blank or punctuation) is one shingle, the whole trimmed text, so its exact
copies form a group.  Rows that share a doc_id are one node, near to another if
any of their texts is; ``one_of_each`` keeps one row of a repeated doc_id, the
one with the least text, nulls last.  Of a group the smallest doc_id stays.
Texts of any length are signed whole; an empty table has no groups.
"""

from __future__ import annotations

import hashlib
from math import comb

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import common, vectext

HASHES, ROWS, BATCH, SHINGLE = 96, 3, 16, 3
THRESHOLD, MISS = 0.5, 0.001

_r = np.random.default_rng(20240229)
_MUL = (_r.integers(1 << 31, size=HASHES, dtype=np.uint32) << np.uint32(1)) | np.uint32(1)
_XOR = _r.integers(1 << 32, size=HASHES, dtype=np.uint64).astype(np.uint32)


def shingles(col: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Shingle hashes and their rows, in row order; a short text gives one, and so does a text without words (none where it is null)."""
    w = vectext.words(col)
    g, rows = w.ngrams(SHINGLE)
    n = np.diff(w.bounds)
    bare = [r for r in np.flatnonzero(n == 0).tolist() if col[r].is_valid]
    if bare:
        h = [int.from_bytes(hashlib.blake2b(col[r].as_py().strip().encode(), digest_size=8).digest(), "little") for r in bare]
        g, rows = np.concatenate([g, np.array(h, np.uint64)]), np.concatenate([rows, np.array(bare)])
        order = np.argsort(rows, kind="stable")
        g, rows = g[order], rows[order]
    short = np.flatnonzero((n > 0) & (n < SHINGLE))
    if len(short):
        h = w.hashes[w.bounds[short]].copy()
        two = n[short] == 2
        h[two] = h[two] * np.uint64(0xD6E8FEB86659FD93) + w.hashes[w.bounds[short[two]] + 1]
        g, rows = np.concatenate([g, vectext.mix(h + n[short].astype(np.uint64))]), np.concatenate([rows, short])
        order = np.argsort(rows, kind="stable")
        g, rows = g[order], rows[order]
    return g, rows


def signatures(g: np.ndarray, rows: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Rows that have shingles, and their minhashes (rows x HASHES, uint32)."""
    owners, at = np.unique(rows, return_index=True)
    sig = np.empty((len(owners), HASHES), np.uint32)
    h = (g >> np.uint64(32)).astype(np.uint32)
    step = 1 << 16
    # Blocks of whole rows keep the scratch arrays in cache.
    edges = [0]
    while edges[-1] < len(owners):
        edges.append(max(edges[-1] + 1, int(np.searchsorted(at, at[edges[-1]] + step))))
    for lo, hi in zip(edges, edges[1:]):
        a, b = at[lo], at[hi] if hi < len(at) else len(h)
        x, cuts = h[a:b], at[lo:hi] - a
        for k in range(HASHES):
            sig[lo:hi, k] = np.minimum.reduceat((x ^ _XOR[k]) * _MUL[k], cuts)
    return owners, sig


def band_keys(sig: np.ndarray) -> np.ndarray:
    bands = HASHES // ROWS
    s = sig.astype(np.uint64).reshape(len(sig), bands, ROWS)
    key = np.broadcast_to(np.arange(1, bands + 1, dtype=np.uint64), (len(sig), bands)).copy()
    for r in range(ROWS):
        key = vectext.mix(key * np.uint64(0x9E3779B97F4A7C15) + s[:, :, r])
    return key.view(np.int64)


#: Bytes of text that are hashed at a time, but for a longer single text.
STEP_BYTES = 8 << 20


def _steps(b: pa.RecordBatch, rows: int):
    """Slices of at most ``rows`` rows and STEP_BYTES of text."""
    _, ends = vectext.buffers(b["text"])
    lo = 0
    while lo < b.num_rows:
        hi = max(lo + 1, min(lo + rows, int(np.searchsorted(ends, ends[lo] + STEP_BYTES, "right")) - 1))
        yield b.slice(lo, hi - lo)
        lo = hi


def _sign(batches):
    for b in batches:
        for c in _steps(b, 2000):
            owners, sig = signatures(*shingles(c["text"]))
            if not len(owners):
                continue
            keys = band_keys(sig)
            offs = pa.py_buffer((np.arange(len(owners) + 1) * HASHES // ROWS).astype(np.int32))
            lists = pa.ListArray.from_buffers(pa.list_(pa.int64()), len(owners), [None, offs], children=[pa.array(keys.ravel())])
            yield pa.record_batch([c["d"].take(pa.array(owners)), _binary(sig), lists], names=["d", "sig", "keys"])


def _binary(sig: np.ndarray) -> pa.Array:
    offs = (np.arange(len(sig) + 1) * HASHES * 4).astype(np.int32)
    return pa.Array.from_buffers(pa.binary(), len(sig), [None, pa.py_buffer(offs), pa.py_buffer(np.ascontiguousarray(sig))])


def least_matches(n: int, threshold: float, miss: float) -> int:
    """Fewest equal hashes of n at which P(similarity >= threshold | equal, n) >= miss.

    With a uniform prior that posterior is P(Binomial(n + 1, threshold) <= equal).
    """
    total = 0.0
    for m in range(n + 1):
        total += comb(n + 1, m) * threshold**m * (1 - threshold) ** (n + 1 - m)
        if total >= miss:
            return m
    return n + 1


def sequential(a: np.ndarray, b: np.ndarray, threshold: float, miss: float) -> np.ndarray:
    """Indices of the signature pairs that no batch could rule out."""
    live, equal = np.arange(len(a)), np.zeros(len(a), np.int32)
    for lo in range(0, HASHES, BATCH):
        equal[live] += (a[live, lo : lo + BATCH] == b[live, lo : lo + BATCH]).sum(1, dtype=np.int32)
        live = live[equal[live] >= least_matches(min(lo + BATCH, HASHES), threshold, miss)]
    return live


def _matrix(col: pa.Array) -> np.ndarray:
    raw, _ = vectext.buffers(col)
    return raw.view(np.uint32).reshape(len(col), HASHES)


def _prune(threshold, miss):
    def run(batches):
        for b in batches:
            if b.num_rows:
                live = sequential(_matrix(b["sa"]), _matrix(b["sb"]), threshold, miss)
                yield pa.record_batch([b["a"].take(pa.array(live)), b["b"].take(pa.array(live))], names=["a", "b"])

    return run


#: Pairs of signatures that meet at a time.
BLOCK = 1 << 18


def _meet(threshold, miss):
    """Pairs (a < b) of different roots that no batch of hashes rules out: rows sorted by key, slice and side, those of side 0 meet those of side 1.

    A pair is taken once: from side 0 with a member of the bucket's main root, or from its smaller document.
    """
    bounds = [(lo, least_matches(min(lo + BATCH, HASHES), threshold, miss)) for lo in range(0, HASHES, BATCH)]

    def pairs(x, y, main):
        (dx, rx, sx), (dy, ry, sy) = x, y
        live = (rx[:, None] != ry) & ((ry == main) | (dx[:, None] < dy))
        equal = np.zeros(live.shape, np.uint8)
        for lo, least in bounds:
            if np.count_nonzero(live) < live.size // 16:
                break
            for h in range(lo, min(lo + BATCH, HASHES)):
                equal += sx[:, h, None] == sy[:, h]
            live &= equal >= least
        i, j = np.nonzero(live)
        for lo in range(0, len(i), BLOCK // 16):
            a, b = i[lo : lo + BLOCK // 16], j[lo : lo + BLOCK // 16]
            ok = sequential(sx[a], sy[b], threshold, miss)
            a, b = dx[a[ok]], dy[b[ok]]
            if len(a):
                yield pa.record_batch([pa.array(np.minimum(a, b)), pa.array(np.maximum(a, b))], names=["a", "b"])

    def run(batches):
        group, held, x = None, [], None
        for batch in batches:
            if not batch.num_rows:
                continue
            key, piece, side, d, root, main = (batch[c].to_numpy() for c in ("key", "slice", "side", "d", "root", "main"))
            sig = _matrix(batch["sig"])
            edges = [0, *(np.flatnonzero((key[1:] != key[:-1]) | (piece[1:] != piece[:-1])) + 1).tolist(), len(key)]
            for lo, hi in zip(edges, edges[1:]):
                if (key[lo], piece[lo]) != group:
                    group, held = (key[lo], piece[lo]), []
                mid = lo + int(np.searchsorted(side[lo:hi], 1))
                if mid > lo:
                    held.append((d[lo:mid].copy(), root[lo:mid].copy(), sig[lo:mid].copy()))
                    x = None
                if mid < hi and held:
                    x = x or tuple(np.concatenate(c) for c in zip(*held))
                    step = max(1, BLOCK // len(x[0]))
                    for at in range(mid, hi, step):
                        own = slice(at, min(at + step, hi))
                        yield from pairs(x, (d[own], root[own], sig[own]), main[lo])

    return run


def _exact(threshold):
    """Jaccard of each member against its pivot: rows sorted by pivot and piece, the pivot's own texts first."""

    def run(batches):
        pivot, sets = None, []
        for b in batches:
            for c in _steps(b, 500):
                g, rows = shingles(c["text"])
                cut = np.searchsorted(rows, np.arange(c.num_rows + 1))
                found = []
                for i, (a, piece, m) in enumerate(zip(c["a"].to_pylist(), c["piece"].to_pylist(), c["m"].to_pylist())):
                    own = np.unique(g[cut[i] : cut[i + 1]])
                    if (a, piece) != pivot:
                        pivot, sets = (a, piece), []
                    if m is None:
                        sets.append(own)
                        continue
                    best = 0.0
                    for s in sets:
                        both = np.intersect1d(s, own, assume_unique=True).size
                        best = max(best, both / max(1, len(s) + len(own) - both))
                    if best >= threshold:
                        found.append((a, m, best))
                if found:
                    yield pa.record_batch([pa.array(x) for x in zip(*found)], names=["a", "b", "similarity"])

    return run


#: Members that one task compares with a pivot in a row; larger groups are cut into such pieces.
PIECE = 2000


def _verified(pairs: DataFrame, sigs: DataFrame, docs: DataFrame, threshold: float, miss: float, name: str, met: DataFrame | None = None) -> DataFrame:
    """(a, b, similarity) of the pairs that pass the Bayesian and the exact test; the pairs ``met`` have passed the Bayesian test."""
    sa, sb = sigs.select(F.col("d").alias("a"), F.col("sig").alias("sa")), sigs.select(F.col("d").alias("b"), F.col("sig").alias("sb"))
    passed = pairs.join(sa, "a").join(sb, "b").select("a", "b", "sa", "sb").mapInArrow(common.lean(_prune(threshold, miss)), "a long, b long")
    live = common.table((passed if met is None else passed.unionByName(met)).distinct(), f"{name}-live")
    sizes = live.groupBy("a").agg(F.ceil(F.count("*") / PIECE).cast("int").alias("pieces"))
    spread = live.join(sizes, "a").withColumn("piece", F.pmod(F.xxhash64("b"), F.col("pieces")).cast("int"))
    want = spread.select(F.col("b").alias("d"), "a", "piece", F.col("b").alias("m")).unionByName(
        sizes.select(F.col("a").alias("d"), "a", F.explode(F.sequence(F.lit(0), F.col("pieces") - 1)).alias("piece"), F.lit(None).cast("long").alias("m"))
    )
    if live.count() <= common.BROADCAST_ROWS // 2:
        want = F.broadcast(want)  # then only the texts of candidates are shuffled
    texts = want.join(docs.where("text is not null"), "d").select("a", "piece", "m", "text")
    out = texts.repartition("a", "piece").sortWithinPartitions("a", "piece", F.asc_nulls_first("m")).mapInArrow(common.lean(_exact(threshold)), "a long, b long, similarity double")
    return common.table(out, f"{name}-edges")


def components(edges: DataFrame, name: str = "groups") -> DataFrame:
    """(d, root) with root the smallest node connected to d: alternate large-star and small-star steps until no edge changes."""
    e = common.table(edges.select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).where("u <> v").distinct(), name)
    state = None
    while True:
        both = e.unionByName(e.select(F.col("v").alias("u"), F.col("u").alias("v")))
        low = both.groupBy("u").agg(F.min("v").alias("m")).withColumn("m", F.least("m", "u"))
        large = both.where("v > u").join(low, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).distinct()
        down = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(down, "u").select(F.when(F.col("v") == F.col("m"), F.col("u")).otherwise(F.col("v")).alias("u"), F.col("m").alias("v")).where("u <> v").distinct()
        after = common.table(small, name)
        now = after.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
        common.release(e)
        e = after
        if tuple(now) == state:
            break
        state = tuple(now)
    return e.select(F.col("u").alias("d"), F.col("v").alias("root")).unionByName(e.select(F.col("v").alias("d"), F.col("v").alias("root")).distinct())


#: Members outside a bucket's largest root that one slice of round B holds; each slice meets all members.
SLICE = 4000
#: Pairs that a bucket of round B may look at in a join; in larger ones signatures meet in blocks.
JOINED = 10_000


def _buckets(keys: DataFrame) -> DataFrame:
    """``(key, d, lo)`` of all buckets of two documents or more, lo being the smallest; of buckets with equal members only one.

    Members are compared by count, smallest, largest, and sum and exclusive or of their hashes.
    """
    # One exchange for the statistics and the members: both read the same filtered rows.
    keys = keys.where("key is not null").repartition("key")
    h = F.xxhash64("d")
    stats = keys.groupBy("key").agg(F.min("d").alias("lo"), F.max("d").alias("hi"), F.count("*").alias("n"), F.sum(h.cast("decimal(20,0)")).alias("s"), F.bit_xor(h).alias("x"))
    one = stats.where("lo < hi").groupBy("lo", "hi", "n", "s", "x").agg(F.min("key").alias("key")).select("key", "lo")
    return keys.join(one, "key").select("key", "d", "lo")


def _shares(rows: DataFrame) -> DataFrame:
    """``(key, main, slices, large)`` of buckets (key, d, root): the root of most members, and how the others are to meet all members."""
    of = rows.groupBy("key", "root").agg(F.count("*").alias("n")).groupBy("key").agg(F.max(F.struct("n", "root")).alias("top"), F.sum("n").alias("n"))
    rest = F.col("n") - F.col("top.n")
    return of.select("key", F.col("top.root").alias("main"), F.ceil(rest / SLICE).cast("int").alias("slices"), (rest * F.col("n") > JOINED).alias("large")).where("slices > 0")


def _open_pairs(members: DataFrame, roots: DataFrame, sigs: DataFrame, threshold: float, miss: float) -> tuple[DataFrame, DataFrame, list[DataFrame]]:
    """``(a, b)`` with a < b of one bucket and different roots: those of small buckets, and those of large ones that pass the Bayesian test; and the tables they read."""
    placed = members.select("key", "d").join(roots, "d", "left").select("key", "d", F.coalesce("root", "d").alias("root"))
    split = placed.groupBy("key").agg(F.min("root").alias("lo"), F.max("root").alias("hi")).where("lo < hi").select("key")
    plain = common.table(placed.join(split, "key"), "minhash-open")
    rows = common.table(plain.join(_shares(plain), "key"), "minhash-open")
    x = rows.where("root <> main").withColumn("slice", F.pmod(F.xxhash64("d"), F.col("slices")).cast("int"))
    every = F.explode(F.sequence(F.lit(0), F.col("slices") - 1)).alias("slice")
    few = x.where("not large").select("key", "slice", "main", F.col("d").alias("a"), F.col("root").alias("ra"))
    all_of = rows.where("not large").select("key", every, F.col("d").alias("b"), F.col("root").alias("rb"))
    pairs = few.join(all_of, ["key", "slice"]).where("ra <> rb and (rb = main or a < b)").select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct()
    columns = ["key", "slice", "side", "d", "root", "main", "sig"]
    outside = x.where("large").join(sigs, "d").withColumn("side", F.lit(0)).select(*columns)
    inside = rows.where("large").join(sigs, "d").select("*", every).withColumn("side", F.lit(1)).select(*columns)
    meeting = outside.unionByName(inside).repartition("key", "slice").sortWithinPartitions("key", "slice", "side")
    return pairs, meeting.mapInArrow(common.lean(_meet(threshold, miss)), "a long, b long").distinct(), [plain, rows]


def near_groups(docs: DataFrame, doc_id: str = "doc_id", text: str = "text", threshold: float = THRESHOLD, miss: float = MISS) -> DataFrame:
    """(doc_id, group_id) of every document that has a near duplicate; group_id is the group's smallest doc_id."""
    base = docs.select(F.col(doc_id).cast("long").alias("d"), F.col(text).alias("text")).where("d is not null and text is not null")
    signed = common.table(base.mapInArrow(common.lean(_sign), "d long, sig binary, keys array<long>"), "minhash-signatures")
    sigs = signed.select("d", "sig")
    members = common.table(_buckets(signed.select("d", F.explode("keys").alias("key"))), "minhash-buckets")
    first = members.groupBy(F.col("d").alias("b")).agg(F.min("lo").alias("a")).where("a <> b").select("a", "b")
    edges = _verified(first, sigs, base, threshold, miss, "minhash-a")
    roots = common.table(components(edges), "minhash-roots")
    pairs, met, rows = _open_pairs(members, roots, sigs, threshold, miss)
    pairs, met = (x.join(first, ["a", "b"], "left_anti") for x in (pairs, met))
    more = _verified(pairs, sigs, base, threshold, miss, "minhash-b", met)
    out = components(edges.unionByName(more)).select(F.col("d").alias("doc_id"), F.col("root").alias("group_id"))
    for spent in (signed, members, edges, roots, *rows, more):
        common.release(spent)
    return out


def one_of_each(docs: DataFrame, doc_id: str = "doc_id", text: str = "text", threshold: float = THRESHOLD, miss: float = MISS, also: DataFrame | None = None) -> DataFrame:
    """``docs`` with one document of each near-duplicate group; columns as they come.

    ``also(doc_id, text)`` has further texts of these documents, such as those before lines were cut: a document is near
    to another if any of its texts is.
    """
    from pyspark.sql import Window

    texts = docs.select(doc_id, text)
    if also is not None:
        texts = texts.unionByName(also.select(doc_id, text))
    d, n = common.free(docs, "d"), common.free(docs, "n")
    gone = common.table(near_groups(texts, doc_id, text, threshold, miss).where("doc_id <> group_id").select(F.col("doc_id").alias(d)), "minhash-gone")
    kept = docs.join(common.small(gone), docs[doc_id] == F.col(d), "left_anti")
    again = docs.groupBy(F.col(doc_id).alias(d)).agg(F.count("*").alias(n)).where((F.col(n) > 1) & F.col(d).isNotNull()).select(d)
    if again.isEmpty():
        return kept
    rank = F.row_number().over(Window.partitionBy(doc_id).orderBy(F.asc_nulls_last(text)))
    single = kept.join(again, kept[doc_id] == F.col(d), "left_semi").withColumn(n, rank).where(F.col(n) == 1).drop(n)
    return kept.join(again, kept[doc_id] == F.col(d), "left_anti").unionByName(single)


def query(spark, sf_dir):
    return near_groups(common.load(spark, sf_dir, "documents"))
