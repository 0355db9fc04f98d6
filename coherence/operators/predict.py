"""Uses of blocks: filling missing cells and finding pattern neighbours."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..matrix import CellMatrix
from . import kernels, runs


def fill_from_blocks(cells: DataFrame, blocks: DataFrame, targets: DataFrame) -> DataFrame:
    """``(obj, attr, n, prediction)`` for ``targets(obj, attr)``: over the blocks that hold the object and its peers with a value
    there, the mean of a peer's value plus the mean shift between the two on the block's attributes."""
    spots = blocks.select("block_id", F.explode("objs").alias("obj"), "objs", "attrs").join(targets, "obj")
    peers = spots.select("block_id", "obj", "attr", "attrs", F.explode("objs").alias("peer")).where("peer <> obj")
    given = peers.join(cells.select(F.col("obj").alias("peer"), "attr", F.col("v").alias("there")), ["peer", "attr"])
    base = given.select("block_id", "obj", "attr", "peer", "there", F.explode("attrs").alias("t")).where("t <> attr")
    own = cells.select("obj", F.col("attr").alias("t"), F.col("v").alias("p"))
    other = cells.select(F.col("obj").alias("peer"), F.col("attr").alias("t"), F.col("v").alias("q"))
    shift = base.join(own, ["obj", "t"]).join(other, ["peer", "t"]).groupBy("block_id", "obj", "attr", "peer", "there").agg(F.avg(F.col("p") - F.col("q")).alias("shift"))
    return shift.groupBy("obj", "attr").agg(F.count("*").alias("n"), F.avg(F.col("there") + F.col("shift")).alias("prediction"))


def pattern_neighbours(matrix: CellMatrix, probe: int, k: int, tol: int, min_attrs: int) -> DataFrame:
    """``(obj, n, spread, rank)``: the k objects whose longest run with the probe is longest, then tightest, then of least id."""
    mine = matrix.cells.where(F.col("obj") == probe).select("attr", F.col("v").alias("p"))
    rest = matrix.cells.where(F.col("obj") != probe).select("attr", F.col("obj").alias("y"), F.col("v").alias("q"))
    diffs = rest.join(F.broadcast(mine), "attr").select(F.lit(probe).cast("long").alias("x"), "y", "attr", (F.col("p") - F.col("q")).alias("s"))
    found = runs.window_runs(diffs, ["x", "y"], tol, min_attrs).withColumn("spread", F.col("hi") - F.col("lo"))
    best = found.withColumn("r", F.row_number().over(Window.partitionBy("y").orderBy(F.desc("n"), "spread"))).where("r = 1")
    top = best.select(F.col("y").alias("obj"), "n", "spread").orderBy(F.desc("n"), "spread", "obj").limit(k)
    return top.withColumn("rank", F.row_number().over(Window.orderBy(F.desc("n"), "spread", "obj")))


def all_neighbours(matrix: CellMatrix, probes: DataFrame, k: int, tol: int, min_attrs: int) -> DataFrame:
    """``(probe, obj, n, spread, rank)``: :func:`pattern_neighbours` of every object in ``probes(probe)``."""
    mine = matrix.cells.join(probes.select(F.col("probe").alias("obj")).distinct(), "obj", "left_semi").select("attr", F.col("obj").alias("x"), F.col("v").alias("p"))
    rest = matrix.cells.select("attr", F.col("obj").alias("y"), F.col("v").alias("q"))
    diffs = rest.join(mine, "attr").where("x <> y").select("x", "y", "attr", (F.col("p") - F.col("q")).alias("s"))
    found = runs.window_runs(diffs, ["x", "y"], tol, min_attrs).withColumn("spread", F.col("hi") - F.col("lo"))
    best = found.groupBy("x", "y").agg(F.min(F.struct(F.negative("n").alias("less"), "n", "spread")).alias("b")).select(F.col("x").alias("probe"), F.col("y").alias("obj"), "b.n", "b.spread")
    order = Window.partitionBy("probe").orderBy(F.desc("n"), "spread", "obj")
    return best.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k)


def every_neighbours(matrix: CellMatrix, k: int, tol: int, min_attrs: int) -> DataFrame:
    """:func:`all_neighbours` with every object as a probe: pairs are compared blockwise, and of a pair of blocks only the k best of each object become rows."""
    m = matrix.shape[1]
    worst = m * (tol + 1)
    # The rank of a pair and the place of an object in its block share 64 bits.
    if worst >= 1 << 31:
        return all_neighbours(matrix, matrix.cells.select(F.col("obj").alias("probe")).distinct(), k, tol, min_attrs)

    def batch(probes, others, rank):
        """Rows of the k best per probe; ``rank`` ends in the place of the other object."""
        i, j = np.nonzero(rank >> 32 < worst)
        rank = rank[i, j]
        key = rank >> 32
        columns = [probes[i], others[rank & 0xFFFFFFFF], m - key // (tol + 1), key % (tol + 1)]
        return pa.record_batch([pa.array(c) for c in columns], names=["probe", "obj", "n", "spread"])

    def run(block):
        if not len(block.xv) or min_attrs > m:
            return
        q = np.arange(len(block.y))
        below = np.full((len(q), 0), 0, np.int64)
        step = max(1, runs.TILE // max(1, len(q)))
        for lo in range(0, len(block.x), step):
            rows = slice(lo, min(len(block.x), lo + step))
            place = np.arange(rows.start, rows.stop)
            key = kernels.closeness(kernels.in_order(block.differences(rows, slice(0, len(q)))), tol, min_attrs)
            if block.same:
                key[place - lo, place] = worst
            yield batch(block.x[rows], block.y, kernels.first_of_rows(key << 32 | q, k))
            if not block.same:
                below = np.concatenate([below, kernels.first_of_rows(key.T << 32 | place, k)], axis=1)
                if below.shape[1] > 8 * k:
                    below = kernels.first_of_rows(below, k)
        if not block.same:
            yield batch(block.y, block.x, kernels.first_of_rows(below, k))

    best = runs.block_pairs(matrix, run, "probe long, obj long, n long, spread long")
    order = Window.partitionBy("probe").orderBy(F.desc("n"), "spread", "obj")
    return best.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k)
