"""Maximal runs of object pairs and of attribute pairs.

``window``: pair differences in a range-framed window of width tol; a row is
the left end of a maximal run when its right end grew over the row before.
``kernel``: pairs in blocks of rows (objects) or of columns (attributes), sorted
and slid in numpy; no difference is ever shuffled.
``sharded``: as ``window``, with each pair's differences cut into value ranges
that overlap by tol, so no task holds all rows of a pair.
``auto``: the kernel, or for object runs of more objects than KERNEL_OBJS the shards.
"""

from __future__ import annotations

import functools

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .. import store
from ..matrix import CellMatrix
from ..params import MineParams
from . import kernels

ATTR_RUNS = "x long, y long, run int, lo long, hi long, attrs array<int>"
#: Rows per block of the pair kernel.
BLOCK = 256
#: Objects up to which a task may hold whole columns; and cells of a block of columns.
KERNEL_OBJS, COLUMN_CELLS = 500_000, 2_000_000
OBJ_SETS = "a int, b int, run int, lo long, hi long, n long, objs array<long>"


def diffs_of_attrs(cells: DataFrame) -> DataFrame:
    """``(a, b, obj, s)``: value under a minus value under b, a < b."""
    left = cells.select("obj", F.col("attr").alias("a"), F.col("v").alias("va"))
    right = cells.select("obj", F.col("attr").alias("b"), F.col("v").alias("vb"))
    return left.join(right, "obj").where("a < b").select("a", "b", "obj", (F.col("va") - F.col("vb")).alias("s"))


def diffs_of_objs(cells: DataFrame, pairs: DataFrame | None = None) -> DataFrame:
    """``(x, y, attr, s)``: value of x minus value of y, x < y; ``pairs(x, y)`` restricts the pairs."""
    left = cells.select("attr", F.col("obj").alias("x"), F.col("v").alias("vx"))
    right = cells.select("attr", F.col("obj").alias("y"), F.col("v").alias("vy"))
    if pairs is not None:
        both = pairs.join(left, "x").join(right, ["y", "attr"])
    else:
        both = left.join(right, "attr").where("x < y")
    return both.select("x", "y", "attr", (F.col("vx") - F.col("vy")).alias("s"))


def window_runs(diffs: DataFrame, keys: list[str], tol: int, least: int) -> DataFrame:
    """``keys, run, lo, hi, n`` of the maximal runs of each key."""
    frame = Window.partitionBy(*keys).orderBy("s").rangeBetween(0, tol)
    ends = diffs.select(*keys, F.col("s").alias("lo"), F.max("s").over(frame).alias("hi"), F.count("*").over(frame).alias("n")).distinct()
    order = Window.partitionBy(*keys).orderBy("lo")
    grown = ends.withColumn("before", F.lag("hi").over(order)).where(F.col("before").isNull() | (F.col("hi") > F.col("before")))
    return grown.where(F.col("n") >= least).select(*keys, F.row_number().over(order).alias("run"), "lo", "hi", "n")


def sharded_runs(diffs: DataFrame, keys: list[str], tol: int, least: int, width: int | None = None) -> DataFrame:
    """:func:`window_runs` over value shards: a shard holds its own values, the tol after them, and the one value before them."""
    width = max(1, width or 64 * (tol + 1))
    counts = diffs.groupBy(*keys, "s").agg(F.count("*").alias("c"))
    own = F.floor(F.col("s") / width)
    # A row also serves the shards below it whose reach of tol it lies in.
    placed = counts.select(*keys, "s", "c", F.explode(F.sequence(F.floor((F.col("s") - tol) / width), own)).alias("shard"))
    frame = Window.partitionBy(*keys, "shard").orderBy("s").rangeBetween(0, tol)
    ends = placed.select(*keys, "shard", F.col("s").alias("lo"), F.max("s").over(frame).alias("hi"), F.sum("c").over(frame).alias("n"))
    ends = ends.where(F.floor(F.col("lo") / width) == F.col("shard"))
    # Whether a right end grew depends on the value just before, which the shard before may hold: one row a shard settles it.
    last = ends.groupBy(*keys, "shard").agg(F.max("hi").alias("top"))
    prior = last.withColumn("prior", F.max("top").over(Window.partitionBy(*keys).orderBy("shard").rowsBetween(Window.unboundedPreceding, -1))).drop("top")
    order = Window.partitionBy(*keys, "shard").orderBy("lo")
    grown = ends.withColumn("before", F.lag("hi").over(order)).join(prior, [*keys, "shard"]).withColumn("before", F.coalesce("before", "prior"))
    kept = grown.where((F.col("before").isNull() | (F.col("hi") > F.col("before"))) & (F.col("n") >= least))
    return kept.select(*keys, F.row_number().over(Window.partitionBy(*keys).orderBy("lo")).alias("run"), "lo", "hi", "n")


def live_diffs(diffs: DataFrame, keys: list[str], tol: int, least: int) -> DataFrame:
    """Differences that may lie in a run: a window of width tol meets at most two neighbouring buckets of that width, so a
    bucket lives only if its count plus one neighbour's reaches ``least``.  The counts are summed before the shuffle."""
    width = max(1, tol)
    rows = diffs.withColumn("bucket", F.floor(F.col("s") / width))
    counts = rows.groupBy(*keys, "bucket").agg(F.count("*").alias("c"))
    near = counts.select(*keys, F.explode(F.array(*[F.struct((F.col("bucket") + d).alias("bucket"), F.col("c"), F.lit(d).alias("d")) for d in (-1, 0, 1)])).alias("e"))
    total = near.select(*keys, "e.*").groupBy(*keys, "bucket").agg(
        F.sum(F.when(F.col("d") == 0, F.col("c"))).alias("own"), F.coalesce(F.max(F.when(F.col("d") != 0, F.col("c"))), F.lit(0)).alias("side"))
    live = total.where(F.col("own") + F.col("side") >= least).select(*keys, "bucket")
    return rows.join(live, [*keys, "bucket"], "left_semi").drop("bucket")


def _by_kernel(matrix: CellMatrix, params: MineParams, method: str | None) -> bool:
    how = method or params.run_method
    return how == "kernel" or (how == "auto" and matrix.shape[0] <= KERNEL_OBJS)


def obj_runs(matrix: CellMatrix, params: MineParams, method: str | None = None, prefilter: bool = True) -> DataFrame:
    """``(a, b, run, lo, hi, n)`` of all attribute pairs."""
    if _by_kernel(matrix, params, method):
        return obj_sets(matrix, params).drop("objs")
    diffs = diffs_of_attrs(matrix.cells)
    if prefilter:
        diffs = live_diffs(diffs, ["a", "b"], params.tol, params.min_objs)
    found = window_runs if (method or params.run_method) == "window" else sharded_runs
    return found(diffs, ["a", "b"], params.tol, params.min_objs)


def in_runs(diffs: DataFrame, runs: DataFrame, keys: list[str], tol: int) -> DataFrame:
    """Differences with the runs of their pair that hold them: joined on the pair and a bucket of width tol + 1, of which a run meets two at most."""
    width = F.lit(tol + 1)
    spread = runs.withColumn("bucket", F.explode(F.array_distinct(F.array(F.floor(F.col("lo") / width), F.floor(F.col("hi") / width)))))
    return diffs.withColumn("bucket", F.floor(F.col("s") / width)).join(spread, [*keys, "bucket"]).where("s between lo and hi").drop("bucket")


def obj_members(matrix: CellMatrix, runs: DataFrame, tol: int | None = None) -> DataFrame:
    """``(a, b, run, obj)``: the objects of runs that are given."""
    if tol is None:
        tol = runs.agg(F.coalesce(F.max(F.col("hi") - F.col("lo")), F.lit(0))).first()[0]
    found = in_runs(diffs_of_attrs(matrix.cells), runs.select("a", "b", "run", "lo", "hi"), ["a", "b"], tol)
    return found.select("a", "b", "run", "obj")


def run_members(matrix: CellMatrix, params: MineParams, method: str | None = None) -> DataFrame:
    """``(a, b, run, obj)`` of all object runs."""
    if _by_kernel(matrix, params, method):
        return obj_sets(matrix, params).select("a", "b", "run", F.explode("objs").alias("obj"))
    return obj_members(matrix, obj_runs(matrix, params, method), params.tol)


def obj_sets(matrix: CellMatrix, params: MineParams) -> DataFrame:
    """``(a, b, run, lo, hi, n, objs)`` by the column kernel: attributes are packed into blocks, every pair of blocks is one input row."""
    n, m, _ = matrix.shape
    size = max(1, min(BLOCK, COLUMN_CELLS // max(1, n)))
    ids = matrix.cells.groupBy("attr").agg(F.array_sort(F.collect_list(F.struct("obj", "v"))).alias("col"))
    packed = ids.groupBy((F.col("attr") / size).cast("int").alias("block")).agg(F.array_sort(F.collect_list(F.struct("attr", "col.obj", "col.v"))).alias("cols"))
    left = packed.select(F.col("block").alias("i"), F.col("cols").alias("p"))
    right = packed.select(F.col("block").alias("j"), F.col("cols").alias("q"))
    tol, least = params.tol, params.min_objs

    def columns(cell):
        fields = cell.values.flatten()
        obj, v = fields[1], fields[2]
        return [(a, obj[k].values.to_numpy(), v[k].values.to_numpy()) for k, a in enumerate(fields[0].to_pylist())]

    def run(batches):
        for batch in batches:
            for r in range(batch.num_rows):
                p, q = columns(batch["p"][r]), columns(batch["q"][r])
                out, members, held = [], [], 0
                for a, oa, va in p:
                    for b, ob, vb in q:
                        if a >= b:
                            continue
                        if len(oa) == len(ob) and np.array_equal(oa, ob):
                            objs, s = oa, va - vb
                        else:
                            objs, at, bt = np.intersect1d(oa, ob, assume_unique=True, return_indices=True)
                            s = va[at] - vb[bt]
                        order = np.argsort(s, kind="stable")
                        t = s[order]
                        hi = np.searchsorted(t, t + tol, "right")
                        grown = np.ones(len(t), bool)
                        grown[1:] = hi[1:] > hi[:-1]
                        for k, at in enumerate(np.flatnonzero(grown & (hi - np.arange(len(t)) >= least)).tolist(), 1):
                            out.append((a, b, k, int(t[at]), int(t[hi[at] - 1]), int(hi[at] - at)))
                            members.append(np.sort(objs[order[at : hi[at]]]))
                            held += len(members[-1])
                            if held > COLUMN_CELLS:
                                yield _sets(out, members)
                                out, members, held = [], [], 0
                if out:
                    yield _sets(out, members)

    spark = matrix.cells.sparkSession
    many = -(-m // size)
    parts = max(1, min(many * (many + 1) // 2, 4 * int(spark.conf.get("spark.sql.shuffle.partitions"))))
    return left.crossJoin(right).where("i <= j").repartition(parts).mapInArrow(run, OBJ_SETS)


def _sets(rows, members):
    a, b, run, lo, hi, n = (np.array(x) for x in zip(*rows))
    offs = np.concatenate([[0], np.cumsum(n)]).astype(np.int32)
    lists = pa.ListArray.from_arrays(pa.array(offs), pa.array(np.concatenate(members)))
    return pa.record_batch([pa.array(a.astype(np.int32)), pa.array(b.astype(np.int32)), pa.array(run.astype(np.int32)), pa.array(lo), pa.array(hi), pa.array(n), lists], names=["a", "b", "run", "lo", "hi", "n", "objs"])


def candidate_pairs(members: DataFrame, params: MineParams) -> DataFrame:
    """``(x, y)`` that share an object run of at least C(min_attrs, 2) attribute pairs: all others share no attribute run that survives."""
    x, y = members.withColumnRenamed("obj", "x"), members.withColumnRenamed("obj", "y")
    shared = x.join(y, ["a", "b", "run"]).where("x < y").select("x", "y", "a", "b").distinct()
    need = params.min_attrs * (params.min_attrs - 1) // 2
    return shared.groupBy("x", "y").count().where(F.col("count") >= need).select("x", "y")


def attr_runs(matrix: CellMatrix, params: MineParams, pairs: DataFrame | None = None, method: str | None = None) -> DataFrame:
    """``(x, y, run, lo, hi, attrs)`` of all object pairs, or of ``pairs``."""
    method = method or params.run_method
    if method in ("auto", "kernel"):
        return _kernel_pairs(matrix, params, pairs) if pairs is not None else _kernel_blocks(matrix, params)
    diffs = diffs_of_objs(matrix.cells, pairs)
    found = (sharded_runs if method == "sharded" else window_runs)(diffs, ["x", "y"], params.tol, params.min_attrs)
    return with_attrs(diffs, found, params.tol)


def attr_runs_once(matrix: CellMatrix, params: MineParams, form=lambda attrs: attrs) -> DataFrame:
    """:func:`attr_runs` of all pairs, ``attrs`` put through ``form``; objects equal but for a constant are compared once.

    The runs of two such rows hold for all their objects, moved by the difference of their constants; where the ids come in the
    other order the differences change sign, and runs count from the other end.
    """
    n, m, _ = matrix.shape
    first = F.filter("vals", lambda v: v.isNotNull())
    rows = store.cut(matrix.wide(m).select("obj", first[0].alias("base"), F.size(first).alias("k"), F.transform("vals", lambda v: v - first[0]).alias("vals")), "rows")
    once = store.cut(rows.groupBy("vals").agg(F.min("obj").alias("rep"), F.min("k").alias("k"), F.array_sort(F.collect_list(F.struct("obj", "base"))).alias("objs")), "rows-once")
    many = once.count()
    if 2 * many > n:
        return attr_runs(matrix, params, method="kernel").withColumn("attrs", form(F.col("attrs")))
    cells = once.select(F.col("rep").alias("obj"), F.posexplode("vals").alias("attr", "v")).where("v is not null")
    parts = 4 * int(matrix.cells.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    found = store.cut(attr_runs(CellMatrix(cells), params, method="kernel").withColumn("attrs", form(F.col("attrs"))), "runs-once")
    found = found.withColumn("runs", F.count("*").over(Window.partitionBy("x", "y")).cast("int")).repartition(parts)
    members = once.select("rep", F.explode("objs").alias("o")).select("rep", "o.obj", "o.base")
    if n <= params.guards.broadcast_rows:
        members = F.broadcast(members)
    px, py = (members.select(F.col("rep").alias(c), F.col("obj").alias(f"o{c}"), F.col("base").alias(f"b{c}")) for c in "xy")
    both = found.join(py, "y").join(px, "x").withColumn("moved", F.col("bx") - F.col("by"))
    ahead = F.col("ox") < F.col("oy")
    turn = lambda a, b: F.when(ahead, a).otherwise(b)
    apart = both.select(
        F.least("ox", "oy").alias("x"), F.greatest("ox", "oy").alias("y"), turn(F.col("run"), F.col("runs") + 1 - F.col("run")).alias("run"),
        turn(F.col("lo") + F.col("moved"), -F.col("hi") - F.col("moved")).alias("lo"), turn(F.col("hi") + F.col("moved"), -F.col("lo") - F.col("moved")).alias("hi"), "attrs")
    own = once.where(F.col("k") >= params.min_attrs).select("objs", form(F.filter(F.transform("vals", lambda v, i: F.when(v.isNotNull(), i)), lambda i: i.isNotNull())).alias("attrs"))
    pairs = own.repartition(parts).select(F.explode("objs").alias("p"), "objs", "attrs").select("p", F.explode("objs").alias("q"), "attrs").where("p.obj < q.obj")
    s = (F.col("p.base") - F.col("q.base"))
    return apart.unionByName(pairs.select(F.col("p.obj").alias("x"), F.col("q.obj").alias("y"), F.lit(1).alias("run"), s.alias("lo"), s.alias("hi"), "attrs"))


def with_attrs(diffs: DataFrame, found: DataFrame, tol: int) -> DataFrame:
    inside = in_runs(diffs, found, ["x", "y"], tol)
    return inside.groupBy("x", "y", "run").agg(F.min("lo").alias("lo"), F.max("hi").alias("hi"), F.array_sort(F.collect_list("attr")).alias("attrs"))


def one_pair(matrix: CellMatrix, first: int, second: int, tol: int, least: int, axis: str = "objects") -> DataFrame:
    """``(run, lo, hi, members)`` of one pair of objects or attributes."""
    m = matrix if axis == "objects" else matrix.transpose()
    cells = m.cells.where(F.col("obj").isin(first, second))
    left, right = cells.where(F.col("obj") == first), cells.where(F.col("obj") == second)
    diffs = left.select("attr", F.col("v").alias("p")).join(right.select("attr", F.col("v").alias("q")), "attr").select(
        F.lit(first).cast("long").alias("x"), F.lit(second).cast("long").alias("y"), "attr", (F.col("p") - F.col("q")).alias("s"))
    return with_attrs(diffs, window_runs(diffs, ["x", "y"], tol, least), tol).select("run", "lo", "hi", F.col("attrs").alias("members"))


def pair_spread(matrix: CellMatrix, x: int, y: int, attrs) -> DataFrame:
    """``(x, y, n, spread)``: the pair agrees on attrs iff all are present and spread <= tol."""
    cells = matrix.cells.where(F.col("attr").isin(list(attrs)))
    p = cells.where(F.col("obj") == x).select("attr", F.col("v").alias("p"))
    q = cells.where(F.col("obj") == y).select("attr", F.col("v").alias("q"))
    s = F.col("p") - F.col("q")
    return p.join(q, "attr").agg(F.count("*").alias("n"), (F.max(s) - F.min(s)).alias("spread")).select(F.lit(x).alias("x"), F.lit(y).alias("y"), "n", "spread")


def _dense(col) -> np.ndarray:
    """A list column of equal lengths as a matrix, nulls as MISSING."""
    flat = col.flatten() if hasattr(col, "flatten") else col
    return flat.fill_null(kernels.MISSING).to_numpy(zero_copy_only=False).reshape(len(col), -1)


@functools.cache
def _tokens(top: int) -> tuple[np.ndarray, np.ndarray]:
    """The numbers from 0 to ``top``, each with a comma, as rows of bytes filled up with 0; and their lengths."""
    words = [b"%d," % k for k in range(top + 1)]
    return np.array(words, f"S{len(words[-1])}").view(np.uint8).reshape(top + 1, -1), np.array([len(w) for w in words])


def joined(element: np.ndarray, offs: np.ndarray) -> pa.Array:
    """The elements of every run, of which none is empty, as text with commas between."""
    words, lengths = _tokens(int(element.max(initial=0)))
    text = words[element]
    last = offs[1:] - 1
    text[last, lengths[element[last]] - 1] = 0
    ends = np.cumsum(lengths[element])[last] - np.arange(1, len(offs))
    return pa.StringArray.from_buffers(len(last), pa.py_buffer(np.r_[0, ends].astype(np.int32)), pa.py_buffer(text[text != 0]))


def _emit(xs, ys, diff, params, text=False):
    row, lo, hi, element, offs = kernels.pair_runs(diff, params.tol, params.min_attrs)
    if not len(row):
        return None
    fresh = np.ones(len(row), bool)
    fresh[1:] = row[1:] != row[:-1]
    at = np.flatnonzero(fresh)
    run = np.arange(len(row)) - np.repeat(at, np.diff(np.append(at, len(row)))) + 1
    attrs = joined(element, offs) if text else pa.ListArray.from_arrays(pa.array(offs.astype(np.int32)), pa.array(element.astype(np.int32)))
    return pa.record_batch([pa.array(xs[row]), pa.array(ys[row]), pa.array(run.astype(np.int32)), pa.array(lo), pa.array(hi), attrs], names=["x", "y", "run", "lo", "hi", "attrs"])


def _kernel_pairs(matrix, params, pairs):
    wide = matrix.wide()

    def run(batches):
        for b in batches:
            for lo in range(0, b.num_rows, 20_000):
                c = b.slice(lo, 20_000)
                out = _emit(c["x"].to_numpy(), c["y"].to_numpy(), kernels.difference(_dense(c["p"]), _dense(c["q"])), params)
                if out is not None:
                    yield out

    rows = pairs.join(wide.select(F.col("obj").alias("x"), F.col("vals").alias("p")), "x").join(wide.select(F.col("obj").alias("y"), F.col("vals").alias("q")), "y")
    return rows.select("x", "y", "p", "q").mapInArrow(run, ATTR_RUNS)


def _kernel_blocks(matrix, params, text=False):
    """Attribute runs of all pairs."""

    def kernel(block):
        for i, j in block.near(params.tol, params.min_attrs):
            yield _emit(block.x[i], block.y[j], kernels.difference(block.xv[:, i].T, block.yv[:, j].T), params, text)

    return block_pairs(matrix, kernel, ATTR_RUNS.replace("array<int>", "string") if text else ATTR_RUNS, params.guards.max_pairs)


def attr_runs_as_text(matrix: CellMatrix, params: MineParams) -> DataFrame:
    """:func:`attr_runs` of all pairs, ``attrs`` being text with commas: it is written in the kernel, so no list of a run is made and sorted row by row."""
    return _kernel_blocks(matrix, params, True)


def attr_runs_touching(matrix: CellMatrix, params: MineParams, touched: DataFrame) -> DataFrame:
    """:func:`attr_runs` of the pairs of which one at least is in ``touched(obj)``: all pairs blockwise, and no row a pair."""
    m = matrix.shape[1]
    marks = matrix.cells.select("obj").distinct().join(touched, "obj", "left_semi").select("obj", F.lit(m).alias("attr"), F.lit(1).cast("long").alias("v"))

    def kernel(block):
        values = block.cut(m)
        if values is None:
            return
        x, y = block.xv[m] == 1, block.yv[m] == 1
        for i, j in values.near(params.tol, params.min_attrs):
            hit = x[i] | y[j]
            i, j = i[hit], j[hit]
            if len(i):
                yield _emit(values.x[i], values.y[j], kernels.difference(values.xv[:, i].T, values.yv[:, j].T), params)

    return block_pairs(CellMatrix(matrix.cells.select("obj", "attr", "v").unionByName(marks)), kernel, ATTR_RUNS)


def obj_spans(matrix: CellMatrix, params: MineParams) -> DataFrame:
    """``(a, b, obj, first, last)``: the object runs of an attribute pair that hold an object follow one another; their first and last number."""
    m = matrix.shape[1]
    packed = matrix.cells.groupBy("attr").agg(F.array_sort(F.collect_list(F.struct("obj", "v"))).alias("col")).select("attr", "col.obj", "col.v")
    left, right = (packed.select(*[F.col(c).alias(f"{side}_{c}") for c in ("attr", "obj", "v")]) for side in "pq")
    tol, least = params.tol, params.min_objs

    def run(batches):
        for batch in batches:
            for r in range(batch.num_rows):
                oa, va, ob, vb = (batch[c][r].values.to_numpy() for c in ("p_obj", "p_v", "q_obj", "q_v"))
                objs, at, bt = np.intersect1d(oa, ob, assume_unique=True, return_indices=True)
                s = va[at] - vb[bt]
                t = np.sort(s)
                hi = np.searchsorted(t, t + tol, "right")
                grown = np.ones(len(t), bool)
                grown[1:] = hi[1:] > hi[:-1]
                k = np.flatnonzero(grown & (hi - np.arange(len(t)) >= least))
                if not len(k):
                    continue
                first, last = np.searchsorted(t[hi[k] - 1], s, "left") + 1, np.searchsorted(t[k], s, "right")
                held = first <= last
                a, b = (np.full(held.sum(), batch[c][r].as_py(), np.int32) for c in ("p_attr", "q_attr"))
                yield pa.record_batch([pa.array(v) for v in (a, b, objs[held], first[held], last[held])], names=["a", "b", "obj", "first", "last"])

    parts = max(1, m * (m - 1) // 2)
    return left.crossJoin(right).where("p_attr < q_attr").repartition(parts).mapInArrow(run, "a int, b int, obj long, first long, last long")


def spanned(matrix: CellMatrix, params: MineParams) -> CellMatrix:
    """The matrix with the spans of :func:`obj_spans` as further attributes: from m on, two for every pair of attributes in order."""
    m = matrix.shape[1]
    pair = F.col("a") * m + F.col("b")
    ends = obj_spans(matrix, params).select("obj", F.explode(F.array(*[F.struct((m + 2 * pair + k).cast("int").alias("attr"), F.col(c).alias("v")) for k, c in enumerate(("first", "last"))])).alias("e"))
    return CellMatrix(matrix.cells.select("obj", "attr", "v").unionByName(ends.select("obj", "e.*")))


def supported_attr_runs(matrix: CellMatrix, params: MineParams) -> DataFrame:
    """``(x, y, run, attrs)``: one step of pruning attribute runs against all object runs of the matrix, neither of them written.

    An object run of (a, b) holds both objects where their spans of such runs meet, so a pair of blocks with its spans has all there is to know.
    """
    m, need = matrix.shape[1], params.min_attrs

    def kernel(block):
        values = block.cut(m)
        if values is None:
            return
        for i, j in values.near(params.tol, need):
            row, _, _, element, offs = kernels.pair_runs(kernels.difference(values.xv[:, i].T, values.yv[:, j].T), params.tol, need)
            if not len(row):
                continue
            at = np.flatnonzero(np.r_[True, row[1:] != row[:-1]])
            number = np.arange(len(row)) - np.repeat(at, np.diff(np.append(at, len(row)))) + 1
            have = np.zeros((len(row), m), bool)
            have[np.repeat(np.arange(len(row)), np.diff(offs)), element] = True
            p, q, count = i[row], j[row], np.zeros((len(row), m), np.int32)
            for a in range(m):
                for b in range(a + 1, m):
                    k = m + 2 * (a * m + b)
                    if k + 1 >= len(block.xv):
                        continue
                    f, g, h, e = block.xv[k][p], block.yv[k][q], block.xv[k + 1][p], block.yv[k + 1][q]
                    fact = have[:, a] & have[:, b] & (np.minimum(f, g) > 0) & (np.maximum(f, g) <= np.minimum(h, e))
                    count[:, a] += fact
                    count[:, b] += fact
            keep = have & (count >= need - 1)
            long = np.flatnonzero(keep.sum(1) >= need)
            keep = keep[long]
            attrs = pa.ListArray.from_arrays(pa.array(np.r_[0, np.cumsum(keep.sum(1))].astype(np.int32)), pa.array(np.nonzero(keep)[1].astype(np.int32)))
            yield pa.record_batch([pa.array(values.x[p[long]]), pa.array(values.y[q[long]]), pa.array(number[long].astype(np.int32)), attrs], names=["x", "y", "run", "attrs"])

    return block_pairs(spanned(matrix, params), kernel, "x long, y long, run int, attrs array<int>")


#: Runs that one task writes out together; places held before they are added up.
RUNS, EVENTS = 256, 4_000_000


def supported_obj_runs(matrix: CellMatrix, params: MineParams) -> DataFrame:
    """``(a, b, run, objs)``, the objects as text: one step of pruning object runs against all attribute runs, no member a row.

    Two objects support each other in all object runs where their spans meet.  A task compares a block of objects with all
    blocks, one after the other, and counts for each of its objects where such stretches of runs begin and end.
    """
    m, tol, need, least = matrix.shape[1], params.tol, params.min_attrs, params.min_objs
    packed = store.cut(packed_blocks(spanned(matrix, params))[0], "blocks")
    left = packed.select(F.col("block").alias("i"), F.col("rows.obj").alias("xo"), F.col("rows.vals").alias("xv"))
    right = packed.select(F.col("block").alias("j"), F.col("rows.obj").alias("yo"), F.col("rows.vals").alias("yv"))
    bits = 31

    def added(codes, counts):
        """Codes once each, with the sums of their counts."""
        codes, at = np.unique(np.concatenate(codes), return_inverse=True)
        return [codes], [np.bincount(at, np.concatenate(counts), len(codes)).astype(np.int64)]

    def stretches(block):
        values = block.cut(m)
        if values is None:
            return
        for i, j in values.near(tol, need):
            if block.diagonal:
                i, j = i[i != j], j[i != j]
            row, _, _, element, offs = kernels.pair_runs(kernels.difference(values.xv[:, i].T, values.yv[:, j].T), tol, need)
            if not len(row):
                continue
            at = np.flatnonzero(np.r_[True, row[1:] != row[:-1]])
            have = np.zeros((len(row), m), bool)
            have[np.repeat(np.arange(len(row)), np.diff(offs)), element] = True
            p, q = i[row[at]], j[row[at]]
            for a in range(m):
                for b in range(a + 1, m):
                    k = m + 2 * (a * m + b)
                    if k + 1 >= len(block.xv):
                        continue
                    f, g, h, e = block.xv[k][p], block.yv[k][q], block.xv[k + 1][p], block.yv[k + 1][q]
                    lo, hi = np.maximum(f, g).astype(np.int64), np.minimum(h, e).astype(np.int64)
                    fact = np.logical_or.reduceat(have[:, a] & have[:, b], at) & (np.minimum(f, g) > 0) & (lo <= hi)
                    base = (p[fact].astype(np.int64) * m * m + a * m + b) << bits
                    yield base | lo[fact], np.ones(fact.sum(), np.int64)
                    yield base | hi[fact] + 1, np.full(fact.sum(), -1, np.int64)

    def kept(objs, codes, counts):
        """Stretches of runs in which an object has its partners; counts of an object and attribute pair add up to 0."""
        if not codes:
            return
        (codes,), (counts,) = added(codes, counts)
        enough = np.cumsum(counts) >= least - 1
        starts, ends = np.flatnonzero(enough & ~np.r_[False, enough[:-1]]), np.flatnonzero(~enough & np.r_[False, enough[:-1]])
        head, mask = codes[starts] >> bits, (1 << bits) - 1
        pair = head % (m * m)
        columns = [(pair // m).astype(np.int32), (pair % m).astype(np.int32), objs[head // (m * m)], codes[starts] & mask, (codes[ends] & mask) - 1]
        yield pa.record_batch([pa.array(c) for c in columns], names=["a", "b", "obj", "first", "last"])

    def run(batches):
        now, objs, codes, counts, held = None, None, [], [], 0
        for t in batches:
            for r in range(t.num_rows):
                i = t["i"][r].as_py()
                if i != now:
                    yield from kept(objs, codes, counts)
                    now, codes, counts, held = i, [], [], 0
                (objs, xv), (y, yv) = unpacked(t["xo"][r], t["xv"][r]), unpacked(t["yo"][r], t["yv"][r])
                block = Pairs(objs, y, xv, yv, False)
                block.diagonal = i == t["j"][r].as_py()
                for code, count in stretches(block):
                    codes.append(code)
                    counts.append(count)
                    held += len(code)
                    if held > EVENTS:
                        codes, counts = added(codes, counts)
                        held = 0
        yield from kept(objs, codes, counts)

    rows = left.crossJoin(right).repartition("i").sortWithinPartitions("i", "j")
    spans = store.cut(rows.mapInArrow(run, "a int, b int, obj long, first long, last long"), "spans")

    def texts(key, table):
        a, b, part = (k.as_py() for k in key)
        table = table.sort_by([("obj", "ascending"), ("first", "ascending")])
        first, last = table["first"].to_numpy(), table["last"].to_numpy()
        names = np.array([str(o) for o in table["obj"].to_pylist()], object)
        out = []
        for k in range(part * RUNS, (part + 1) * RUNS):
            members = names[(first <= k) & (last >= k)]
            if len(members) >= least:
                out.append((k, ",".join(members)))
        return pa.table({"a": pa.array([a] * len(out), pa.int32()), "b": pa.array([b] * len(out), pa.int32()), "run": pa.array([k for k, _ in out], pa.int32()), "objs": pa.array([o for _, o in out], pa.string())})

    placed = spans.withColumn("part", F.explode(F.sequence((F.col("first") / RUNS).cast("long"), (F.col("last") / RUNS).cast("long"))))
    return placed.groupBy("a", "b", "part").applyInArrow(texts, "a int, b int, run int, objs string")


def count_attr_runs(matrix: CellMatrix, tols, least: int) -> DataFrame:
    """``(setting, runs)``: the number of attribute runs of all pairs at every tolerance, in one pass that makes no run a row."""
    tols = list(tols)

    def kernel(block):
        counts = np.zeros(len(tols), np.int64)
        for _, _, d, upper in block.tiles():
            s = kernels.in_order(d)
            near = kernels.within(s, max(tols), least)
            if upper is not None:
                near &= upper
            if near.any():
                s = [v[near] for v in s]
                counts += [kernels.count_runs(s, t, least) for t in tols]
        yield pa.record_batch([pa.array(range(len(tols)), pa.int32()), pa.array(counts)], names=["k", "runs"])

    found = block_pairs(matrix, kernel, "k int, runs long")
    sums = found.agg(*[F.coalesce(F.sum(F.when(F.col("k") == k, F.col("runs"))), F.lit(0)).alias(str(k)) for k in range(len(tols))])
    rows = F.array(*[F.struct(F.lit(t).alias("setting"), F.col(f"`{k}`").alias("runs")) for k, t in enumerate(tols)])
    return sums.select(F.explode(rows).alias("r")).select("r.*")


class Pairs:
    """All pairs of the objects ``x`` and ``y`` of two blocks, ``xv`` and ``yv`` being attributes x objects; the blocks may be the same."""

    def __init__(self, x, y, xv, yv, same: bool):
        self.x, self.y, self.xv, self.yv, self.same = x, y, xv, yv, same
        none = np.iinfo(xv.dtype).min
        self.far = xv.dtype.type(1 << (8 * xv.dtype.itemsize - 2))
        gx, gy = xv == none, yv == none
        self.gaps = [(gx[k], gy[k]) if gx[k].any() or gy[k].any() else None for k in range(len(xv))]

    def spots(self):
        """``(rows, columns, upper)`` of tiles; ``upper`` is the mask of pairs to be looked at, None for all."""
        p, q = len(self.x), len(self.y)
        step = max(1, TILE // max(1, q))
        for lo in range(0, p, step):
            rows, cols = slice(lo, min(p, lo + step)), slice(lo + 1 if self.same else 0, q)
            if cols.start < q:
                yield rows, cols, np.arange(cols.start, q) > np.arange(rows.start, rows.stop)[:, None] if self.same else None

    def tiles(self):
        """:meth:`spots` with the differences of every attribute, ``far`` or more where one side has no value."""
        for rows, cols, upper in self.spots():
            yield rows, cols, self.differences(rows, cols), upper

    def near(self, tol: int, least: int):
        """Places ``(i, j)`` of the pairs of which ``least`` differences lie within tol, about EMITTED at a time."""
        held, many = [], 0
        for rows, cols, d, upper in self.tiles():
            live = kernels.live(d, tol, least)
            i, j = np.nonzero(live if upper is None else live & upper)
            if len(i):
                held.append((i + rows.start, j + cols.start))
                many += len(i)
            if many > EMITTED:
                yield tuple(np.concatenate(v) for v in zip(*held))
                held, many = [], 0
        if held:
            yield tuple(np.concatenate(v) for v in zip(*held))

    def cut(self, m: int) -> "Pairs | None":
        """The same pairs over the first m attributes; None where there are no more."""
        return Pairs(self.x, self.y, self.xv[:m], self.yv[:m], self.same) if m < len(self.xv) else None

    def differences(self, rows, cols):
        d = [a[rows, None] - b[cols] for a, b in zip(self.xv, self.yv)]
        for k, g in enumerate(self.gaps):
            if g is not None:
                np.copyto(d[k], self.far, where=g[0][rows, None] | g[1][cols])
        return d


#: Most blocks of objects unless their cells are too many for one row, pairs looked at together, pairs that make one batch of output.
BLOCKS, TILE, EMITTED = 24, 32_768, 20_000


def packed_blocks(matrix: CellMatrix) -> tuple[DataFrame, int]:
    """``(block, rows(obj, vals))`` and the number of blocks: ranges of object ids, values in 32 bits where their differences fit."""
    n, m, _ = matrix.shape
    many = max(1, min(BLOCKS, -(-n // BLOCK)), -(-n * max(1, m) // COLUMN_CELLS))
    rows = store.cut(matrix.wide(m), "rows")
    low, high, edges = rows.agg(F.min(F.array_min("vals")), F.max(F.array_max("vals")), F.percentile_approx("obj", [k / many for k in range(1, many)] or [1.0], 100_000)).first()
    if low is not None and max(-low, high) < 1 << 28:
        rows = rows.select("obj", F.col("vals").cast("array<int>").alias("vals"))
    edges = sorted(set(edges or [])) if many > 1 else []
    block = F.size(F.filter(F.array(*[F.lit(e).cast("long") for e in edges]), lambda e: e < F.col("obj"))) if edges else F.lit(0)
    return rows.withColumn("block", block).groupBy("block").agg(F.array_sort(F.collect_list(F.struct("obj", "vals"))).alias("rows")), len(edges) + 1


def unpacked(objs, vals) -> tuple[np.ndarray, np.ndarray]:
    """Ids of a packed block, and its values as attributes x objects, the least value of their type for none."""
    x = objs.values.to_numpy()
    flat = vals.values.flatten()
    none = np.iinfo(flat.type.to_pandas_dtype()).min
    return x, np.ascontiguousarray(flat.fill_null(none).to_numpy(zero_copy_only=False).reshape(len(x), -1).T)


def block_pairs(matrix: CellMatrix, kernel, schema: str, most: int | None = None) -> DataFrame:
    """The record batches that ``kernel(Pairs)`` yields (or None) for every pair of blocks: all object pairs with x < y.

    Blocks are ranges of ids, and every pair of blocks is one input row; a kernel works on tiles of them, attribute by
    attribute.  ``most`` is a guard for pairs whose number is not wanted; without it any number is compared.
    """
    n = matrix.shape[0]
    if most is not None and n * n // 2 > most:
        raise ValueError(f"{n * n // 2} object pairs exceed guards.max_pairs; pass candidate pairs (runs.candidate_pairs) or use larger least sizes")
    packed, many = packed_blocks(matrix)
    packed = store.cut(packed, "blocks")
    left = packed.select(F.col("block").alias("i"), F.col("rows.obj").alias("xo"), F.col("rows.vals").alias("xv"))
    right = packed.select(F.col("block").alias("j"), F.col("rows.obj").alias("yo"), F.col("rows.vals").alias("yv"))

    def run(batches):
        for b in batches:
            for r in range(b.num_rows):
                (x, xv), (y, yv) = unpacked(b["xo"][r], b["xv"][r]), unpacked(b["yo"][r], b["yv"][r])
                for out in kernel(Pairs(x, y, xv, yv, b["i"][r].as_py() == b["j"][r].as_py())):
                    if out is not None and out.num_rows:
                        yield out

    spark = matrix.cells.sparkSession
    parts = max(1, min(many * (many + 1) // 2, 4 * int(spark.conf.get("spark.sql.shuffle.partitions"))))
    return left.crossJoin(right).where("i <= j").repartition(parts).mapInArrow(run, schema)
