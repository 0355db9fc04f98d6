"""The whole miner."""

from __future__ import annotations

import time
from dataclasses import dataclass, replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import store
from .functions import score
from .matrix import CellMatrix
from .operators import anchor, direct, lattice, prune, runs
from .params import MineParams
from .plans import choose


@dataclass
class MineResult:
    """Blocks with their measures, the rounds of pruning, and seconds per step."""

    blocks: DataFrame
    rounds: DataFrame | None
    seconds: dict[str, float]
    attr_runs: DataFrame | None = None
    obj_members: DataFrame | None = None


def mine_blocks(matrix: CellMatrix, params: MineParams) -> MineResult:
    """All maximal coherent blocks of at least min_objs x min_attrs."""
    if choose.axis(matrix, params) == "attributes":
        out = mine_blocks(matrix.transpose(), params.swapped())
        back = out.blocks.select(F.col("attrs").cast("array<long>").alias("objs"), F.col("objs").cast("array<int>").alias("attrs"))
        return replace(out, blocks=report(back, matrix))
    seconds, began = {}, time.time()

    def lap(name):
        nonlocal began
        seconds[name], began = time.time() - began, time.time()

    matrix = CellMatrix(store.cut(matrix.cells, "cells"), matrix.scale)
    attr = obj = rounds = None
    if params.strategy == "exhaustive":
        found = lattice.by_exhaustion(matrix, params)
    else:
        members, pairs = None, None
        if params.prune:
            members = runs.run_members(matrix, params)
            if not choose.dense(matrix):
                members = store.cut(members, "obj-members")
                pairs = choose.pairs(members, params)
        attr = store.cut(runs.attr_runs(matrix, params, pairs), "attr-runs")
        if params.prune:
            obj = store.cut(prune.named_members(members, attr), "obj-members")
        lap("runs")
        if params.prune:
            attr, obj, rounds = prune.prune(attr, obj, params)
        lap("prune")
        how = {"anchor": anchor.by_anchor, "closure": lattice.by_closure, "lattice": lattice.by_levels}[params.strategy]
        found = how(attr, matrix, params)
    if not (params.strategy == "anchor" and params.maximal == "both"):
        found = lattice.drop_covered(found, params.maximal)  # an anchor's blocks are maximal already
    whole = store.cut(found, "blocks")
    lap("blocks")
    return MineResult(report(whole, matrix), rounds, seconds, attr, obj)


def only_blocks(matrix: CellMatrix, params: MineParams) -> DataFrame:
    """``(objs, attrs)`` of the blocks of :func:`mine_blocks`, without rounds and measures: by the direct search where the plain settings ask for no other."""
    found = direct.blocks(matrix, params) if choose.direct(params) else None
    return mine_blocks(matrix, params).blocks.select("objs", "attrs") if found is None else found


def report(blocks: DataFrame, matrix: CellMatrix) -> DataFrame:
    """``blocks(block_id, objs, attrs, n_objs, n_attrs, volume, max_gap)``; a block's id is the hash of its canonical key."""
    named = blocks.select(score.block_id("objs", "attrs").alias("block_id"), "objs", "attrs")
    gaps = score.block_spread(matrix.cells, named)
    return named.join(gaps, "block_id", "left").select(
        "block_id", "objs", "attrs", F.size("objs").alias("n_objs"), F.size("attrs").alias("n_attrs"),
        (F.size("objs").cast("long") * F.size("attrs")).alias("volume"), F.coalesce("max_gap", F.lit(0)).alias("max_gap"),
    )


def mine_sql(spark, view: str, tol: int, min_attrs: int, min_objs: int, **more) -> DataFrame:
    """Blocks of a temp view ``(obj, attr, v)``."""
    return mine_blocks(CellMatrix.of(spark.table(view)), MineParams(tol, min_attrs, min_objs, **more)).blocks
