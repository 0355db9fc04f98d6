"""Quad gaps, block spreads and the tests on blocks."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def quad_gap(dxa: Column, dxb: Column, dya: Column, dyb: Column) -> Column:
    """Disagreement of objects x, y over attributes a, b; the same for the transpose."""
    return F.abs((dxa - dxb) - (dya - dyb))


def tol_to_residue(tol: float) -> float:
    """The mean squared residue of a 2 x 2 matrix whose quad gap is ``tol``."""
    return (tol / 2) ** 2


def residue_to_tol(h: float) -> float:
    return 2 * h**0.5


def key(objs: str, attrs: str) -> Column:
    """Canonical text of a block."""
    return F.concat_ws("|", F.array_join(F.array_sort(objs), ","), F.array_join(F.array_sort(attrs), ","))


def block_id(objs: str, attrs: str) -> Column:
    return F.sha2(key(objs, attrs), 256)


def block_cells(cells: DataFrame, blocks: DataFrame) -> DataFrame:
    """``(block_id, obj, attr, v)`` of the cells that blocks cover."""
    spots = blocks.select("block_id", F.explode("objs").alias("obj"), "attrs").select("block_id", "obj", F.explode("attrs").alias("attr"))
    return spots.join(cells, ["obj", "attr"]).select("block_id", "obj", "attr", "v")


def block_spread(cells: DataFrame, blocks: DataFrame) -> DataFrame:
    """``(block_id, max_gap)``: over pairs of attributes, the widest range of within-object differences; blocks of one object or attribute have gap 0."""
    c = block_cells(cells, blocks)
    a, b = c.select("block_id", "obj", F.col("attr").alias("a"), F.col("v").alias("va")), c.select("block_id", "obj", F.col("attr").alias("b"), F.col("v").alias("vb"))
    s = F.col("va") - F.col("vb")
    ranges = a.join(b, ["block_id", "obj"]).where("a < b").groupBy("block_id", "a", "b").agg((F.max(s) - F.min(s)).alias("g"))
    return ranges.groupBy("block_id").agg(F.max("g").alias("max_gap"))


def is_block(cells: DataFrame, blocks: DataFrame, tol: int, min_attrs: int = 1, min_objs: int = 1) -> DataFrame:
    """``(block_id, ok, reason)``: reason is null, or the first of too few attributes, too few objects, missing cells, gap above tol."""
    have = block_cells(cells, blocks).groupBy("block_id").agg(F.count("*").alias("have"))
    b = blocks.select("block_id", "objs", "attrs").join(have, "block_id", "left").join(block_spread(cells, blocks), "block_id", "left")
    reason = (
        F.when(F.size("attrs") < min_attrs, "attributes").when(F.size("objs") < min_objs, "objects")
        .when(F.coalesce("have", F.lit(0)) < F.size("objs") * F.size("attrs"), "missing").when(F.coalesce("max_gap", F.lit(0)) > tol, "gap")
    )
    return b.select("block_id", reason.isNull().alias("ok"), reason.alias("reason"))


def shrink(blocks: DataFrame, objs, attrs) -> DataFrame:
    """Sub-blocks on the given objects and attributes; every one is coherent where its block is."""
    o, a = F.array(*[F.lit(int(x)).cast("long") for x in objs]), F.array(*[F.lit(int(x)) for x in attrs])
    return blocks.select("block_id", F.array_intersect("objs", o).alias("objs"), F.array_intersect("attrs", a).alias("attrs"))
