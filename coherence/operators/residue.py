"""Mean squared residue and greedy residue biclustering (baseline)."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .. import store
from ..functions.score import block_cells
from ..matrix import CellMatrix

SIGNED = "obj long, attr int, v long"


def residue(cells: DataFrame, blocks: DataFrame) -> DataFrame:
    """``(block_id, residue)``: mean of (cell - column mean - row mean + grand mean)**2 over the cells present."""
    c = block_cells(cells, blocks)
    mean = lambda *k: F.avg("v").over(Window.partitionBy("block_id", *k))
    d = F.col("v") - mean("attr") - mean("obj") + mean()
    return c.withColumn("r", d * d).groupBy("block_id").agg(F.avg("r").alias("residue"))


def scored(cells: DataFrame) -> DataFrame:
    """Cells with their squared residue within the whole matrix."""
    rows = cells.groupBy("obj").agg(F.avg("v").alias("mo"))
    cols = cells.groupBy("attr").agg(F.avg("v").alias("ma"))
    grand = cells.agg(F.avg("v").alias("mg"))
    d = F.col("v") - F.col("mo") - F.col("ma") + F.col("mg")
    return cells.join(rows, "obj").join(cols, "attr").crossJoin(F.broadcast(grand)).withColumn("r", d * d)


def _one(cells: DataFrame, h: float, alpha: float, bulk: int, least: int) -> DataFrame:
    """Cells of one bicluster: bulk deletion while an axis is long, then single deletions until the residue is at most h."""
    while True:
        s = store.cut(scored(cells), "residue")
        level, n, m = s.agg(F.avg("r"), F.count_distinct("obj"), F.count_distinct("attr")).first()
        if level is None or level <= h or (n <= least and m <= least):
            return s.select("obj", "attr", "v")
        rows, cols = s.groupBy("obj").agg(F.avg("r").alias("d")), s.groupBy("attr").agg(F.avg("r").alias("d"))
        if n > bulk:
            bad = rows.where(F.col("d") > alpha * level)
            if not bad.isEmpty():
                cells = s.select("obj", "attr", "v").join(bad, "obj", "left_anti")
                continue
        if m > bulk:
            bad = cols.where(F.col("d") > alpha * level)
            if not bad.isEmpty():
                cells = s.select("obj", "attr", "v").join(bad, "attr", "left_anti")
                continue
        r, c = rows.orderBy(F.desc("d"), "obj").first(), cols.orderBy(F.desc("d"), "attr").first()
        drop_row = (r["d"] >= c["d"] and n > least) or m <= least
        cells = s.select("obj", "attr", "v").where(F.col("obj") != r["obj"] if drop_row else F.col("attr") != c["attr"])


def _grow(all_cells: DataFrame, block: DataFrame) -> DataFrame:
    """Add columns, then rows, whose mean squared residue against the block is at most its own."""
    for axis, other in (("attr", "obj"), ("obj", "attr")):
        level = scored(block).agg(F.avg("r")).first()[0]
        keep = block.select(other).distinct()
        wide = all_cells.join(keep, other, "left_semi")
        means = block.groupBy(other).agg(F.avg("v").alias("mo"))
        grand = block.agg(F.avg("v")).first()[0]
        outside = wide.groupBy(axis).agg(F.avg("v").alias("mx"))
        d = F.col("v") - F.col("mo") - F.col("mx") + F.lit(grand)
        fit = wide.join(means, other).join(outside, axis).withColumn("r", d * d).groupBy(axis).agg(F.avg("r").alias("d"), F.count("*").alias("n"))
        ok = fit.where((F.col("d") <= level + 1e-9) & (F.col("n") == keep.count())).select(axis).unionByName(block.select(axis)).distinct()
        block = store.cut(wide.join(ok, axis, "left_semi"), "residue")
    return block


def find_biclusters(matrix: CellMatrix, h: float, n: int, alpha: float = 1.2, seed: int = 0, bulk: int = 100, least: int = 2) -> DataFrame:
    """``(block_id, objs, attrs, residue)`` of n biclusters found one after the other; cells of a found one are masked by hash-random values.

    Approximate and order-dependent by design: masking harms overlapping clusters.
    """
    spark = matrix.cells.sparkSession
    cells, out = store.cut(matrix.cells, "residue"), []
    low, high = cells.agg(F.min("v"), F.max("v")).first()
    for k in range(n):
        if low is None:
            break
        block = _grow(cells, _one(cells, h, alpha, bulk, least))
        level = scored(block).agg(F.avg("r")).first()[0]
        o, a = block.agg(F.array_sort(F.collect_set("obj")), F.array_sort(F.collect_set("attr"))).first()
        out.append((str(k), o, a, level))
        spots = block.select("obj", "attr").withColumn("hit", F.lit(True))
        noise = F.lit(low) + F.pmod(F.xxhash64(F.lit(seed), F.lit(k), "obj", "attr"), F.lit(high - low + 1))
        cells = store.cut(cells.join(spots, ["obj", "attr"], "left").select("obj", "attr", F.when(F.col("hit"), noise).otherwise(F.col("v")).alias("v")), "residue")
    return spark.createDataFrame(out, "block_id string, objs array<long>, attrs array<int>, residue double")
