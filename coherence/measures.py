"""Cost and accuracy measures."""

from __future__ import annotations

import math
import time
from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .matrix import CellMatrix
from .params import MineParams


def timed(make: Callable[[int], object], runs: int = 10) -> dict:
    """Mean seconds of ``make(i)`` over runs, each on its own generated data set."""
    each = []
    for i in range(runs):
        began = time.time()
        make(i)
        each.append(time.time() - began)
    return {"mean": sum(each) / len(each), "each": each}


def growth(sizes: list[float], seconds: list[float]) -> float:
    """Slope of log seconds on log size; above 1 is superlinear."""
    x, y = [math.log(s) for s in sizes], [math.log(max(t, 1e-9)) for t in seconds]
    mx, my = sum(x) / len(x), sum(y) / len(y)
    return sum((a - mx) * (b - my) for a, b in zip(x, y)) / sum((a - mx) ** 2 for a in x)


def counters(spark, make: Callable[[], object]) -> dict:
    """Tasks, failed tasks, bytes shuffled and bytes spilled by the stages that ``make()`` ran, from Spark's own status store."""
    sc = spark.sparkContext._jsc.sc()

    def stages():
        sc.listenerBus().waitUntilEmpty()
        none = spark.sparkContext._gateway.new_array(spark.sparkContext._jvm.double, 0)
        found = sc.statusStore().stageList(None, False, False, none, None)
        return {(s.stageId(), s.attemptId()): s for s in (found.apply(i) for i in range(found.size()))}

    before = set(stages())
    make()
    ran = [s for k, s in stages().items() if k not in before]
    return {
        "stages": len(ran), "tasks": sum(s.numCompleteTasks() for s in ran), "failed_tasks": sum(s.numFailedTasks() for s in ran),
        "shuffle_bytes": sum(s.shuffleWriteBytes() for s in ran), "spill_bytes": sum(s.diskBytesSpilled() for s in ran),
    }


def run_stats(runs: DataFrame, members: DataFrame) -> DataFrame:
    """``(side, pairs, runs, members)`` of attribute and object runs."""
    a = runs.agg(F.lit("attr").alias("side"), F.count_distinct("x", "y").alias("pairs"), F.count("*").alias("runs"), F.coalesce(F.sum(F.size("attrs")), F.lit(0)).alias("members"))
    per = members.groupBy("a", "b", "run").count()
    o = per.agg(F.lit("obj").alias("side"), F.count_distinct("a", "b").alias("pairs"), F.count("*").alias("runs"), F.coalesce(F.sum("count"), F.lit(0)).alias("members"))
    return a.unionByName(o)


def volumes(blocks: DataFrame) -> DataFrame:
    """Histogram of block shapes: ``(n_objs, n_attrs, volume, blocks)``."""
    return blocks.groupBy(F.size("objs").alias("n_objs"), F.size("attrs").alias("n_attrs")).agg(F.count("*").alias("blocks")).withColumn("volume", F.col("n_objs").cast("long") * F.col("n_attrs"))


def recovery(planted: DataFrame, found: DataFrame) -> DataFrame:
    """``(block_id, recovered)``: whether one found block contains the planted block."""
    f = found.select(F.col("objs").alias("fo"), F.col("attrs").alias("fa"))
    inside = (F.size(F.array_except("objs", "fo")) == 0) & (F.size(F.array_except("attrs", "fa")) == 0)
    # Only found blocks that hold the planted block's first object can contain it.
    spread = f.select("fo", "fa", F.explode("fo").alias("o"))
    hit = planted.withColumn("o", F.element_at("objs", 1)).join(spread, "o").where(inside).select("block_id").distinct().withColumn("recovered", F.lit(True))
    return planted.select("block_id").join(hit, "block_id", "left").select("block_id", F.coalesce("recovered", F.lit(False)).alias("recovered"))


def _covered(blocks: DataFrame) -> DataFrame:
    return blocks.select(F.explode("objs").alias("obj"), "attrs").select("obj", F.explode("attrs").alias("attr")).distinct()


def cell_scores(planted: DataFrame, found: DataFrame) -> DataFrame:
    """One row ``(precision, recall, f1, jaccard)`` over the cells that blocks cover; 0 where nothing is covered."""
    p, f = _covered(planted).withColumn("p", F.lit(1)), _covered(found).withColumn("f", F.lit(1))
    both = p.join(f, ["obj", "attr"], "full_outer").agg(F.coalesce(F.sum("p"), F.lit(0)).alias("p"), F.coalesce(F.sum("f"), F.lit(0)).alias("f"), F.coalesce(F.sum(F.col("p") * F.col("f")), F.lit(0)).alias("b"))
    safe = lambda a, b: F.coalesce(F.try_divide(a, b), F.lit(0.0))
    return both.select(safe(F.col("b"), F.col("f")).alias("precision"), safe(F.col("b"), F.col("p")).alias("recall"), safe(2 * F.col("b"), F.col("p") + F.col("f")).alias("f1"), safe(F.col("b"), F.col("p") + F.col("f") - F.col("b")).alias("jaccard"))


def purity(blocks: DataFrame, labels: DataFrame) -> DataFrame:
    """``(block_id, label, purity)`` for ``labels(obj, label)``: the commonest label of a block's labelled objects and its share."""
    counts = blocks.select("block_id", F.explode("objs").alias("obj")).join(labels, "obj").groupBy("block_id", "label").count()
    return counts.groupBy("block_id").agg(F.max_by("label", F.struct(F.col("count"), F.col("label"))).alias("label"), (F.max("count") / F.sum("count")).alias("purity"))


def holdout(matrix: CellMatrix, params: MineParams, fraction: float = 0.1, seed: int = 0) -> DataFrame:
    """One row ``(cells, predicted, mae, rmse)``: cells hidden by hash, blocks mined without them, and predicted from the blocks."""
    from .mine import mine_blocks
    from .operators.predict import fill_from_blocks

    hidden = F.pmod(F.xxhash64(F.lit(seed), "obj", "attr"), F.lit(10_000)) < int(fraction * 10_000)
    train, test = CellMatrix(matrix.cells.where(~hidden), matrix.scale), matrix.cells.where(hidden)
    blocks = mine_blocks(train, params).blocks
    # A hidden cell lies in no block: its attribute is predicted for objects that share a block with objects that have it.
    guess = fill_from_blocks(train.cells, blocks, test.select("obj", "attr"))
    e = F.col("v") - F.col("prediction")
    return test.join(guess, ["obj", "attr"], "left").agg(F.count("*").alias("cells"), F.count("prediction").alias("predicted"), F.avg(F.abs(e)).alias("mae"), F.sqrt(F.avg(e * e)).alias("rmse"))


def group_shift(matrix: CellMatrix, blocks: DataFrame, first, second) -> DataFrame:
    """``(block_id, shift)``: mean value under the first attributes minus that under the second, inside each block."""
    from .functions.score import block_cells

    c = block_cells(matrix.cells, blocks)
    mean = lambda attrs: F.avg(F.when(F.col("attr").isin(list(attrs)), F.col("v")))
    return c.groupBy("block_id").agg((mean(first) - mean(second)).alias("shift"))


def ablation(matrix: CellMatrix, params: MineParams) -> list[tuple[str, float, int]]:
    """(variant, seconds, blocks) with and without pruning."""
    from dataclasses import replace

    from .mine import mine_blocks

    out = []
    for name, prune in (("pruned", True), ("unpruned", False)):
        began = time.time()
        n = mine_blocks(matrix, replace(params, prune=prune)).blocks.count()
        out.append((name, time.time() - began, n))
    return out


def per_cluster(matrix: CellMatrix, params: MineParams, h: float) -> list[tuple[str, float, int]]:
    """(method, seconds per cluster, clusters): the miner for all blocks, the residue baseline for one."""
    from .mine import mine_blocks
    from .operators.residue import find_biclusters

    began = time.time()
    n = mine_blocks(matrix, params).blocks.count()
    mined = time.time() - began
    began = time.time()
    find_biclusters(matrix, h, 1).count()
    return [("blocks", mined / max(1, n), n), ("residue", time.time() - began, 1)]
