"""Block enumeration on the lattice of attribute sets, and maximality."""

from __future__ import annotations

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .. import store
from ..matrix import CellMatrix
from ..params import MineParams
from . import kernels

BLOCKS = "objs array<long>, attrs array<int>"


def seed_nodes(runs: DataFrame) -> DataFrame:
    """``(attrs, objs)``: one node per attribute set, holding the objects of all pairs with that run."""
    ends = runs.select(F.array_sort("attrs").alias("attrs"), F.explode(F.array("x", "y")).alias("obj"))
    return ends.groupBy("attrs").agg(F.array_sort(F.collect_set("obj")).alias("objs"))


def clean_nodes(nodes: DataFrame, wide: DataFrame, params: MineParams) -> DataFrame:
    """``(attrs, objs)``: the coherent object sets of every node (``split``), or the one set that filtering without a split leaves (``filter``)."""
    tol, least, cleaning = params.tol, params.min_objs, params.cleaning
    rows = nodes.select("attrs", F.explode("objs").alias("obj")).join(wide, "obj")
    rows = rows.select("attrs", "obj", F.transform("attrs", lambda a: F.col("vals")[a]).alias("v")).where(~F.exists("v", lambda e: e.isNull()))

    def run(key, table):
        table = table.sort_by("obj")
        objs = table["obj"].to_numpy()
        values = table["v"].combine_chunks().flatten().to_numpy().reshape(len(objs), -1)
        sets = kernels.split(values, tol, least) if cleaning == "split" else [s for s in [kernels.filtered(values, tol, least)] if len(s)]
        found = [sorted(objs[list(s)].tolist()) for s in sets]
        return pa.table({"objs": pa.array(found, pa.list_(pa.int64())), "attrs": pa.array([key[0].as_py()] * len(found), pa.list_(pa.int32()))})

    return rows.groupBy("attrs").applyInArrow(run, BLOCKS).select("attrs", "objs")


def hand_down(nodes: DataFrame) -> DataFrame:
    """Every node's objects under each set of one attribute less."""
    less = F.transform("attrs", lambda a: F.array_remove("attrs", a))
    down = nodes.select(F.explode(less).alias("attrs"), F.explode("objs").alias("obj"))
    return down.groupBy("attrs").agg(F.array_sort(F.collect_set("obj")).alias("objs"))


def merge_nodes(a: DataFrame, b: DataFrame) -> DataFrame:
    rows = a.unionByName(b).select("attrs", F.explode("objs").alias("obj"))
    return rows.groupBy("attrs").agg(F.array_sort(F.collect_set("obj")).alias("objs"))


def by_levels(runs: DataFrame, matrix: CellMatrix, params: MineParams) -> DataFrame:
    """Widest attribute sets first: clean, emit, hand down, one level a time down to min_attrs."""
    wide = store.cut(matrix.wide(), "wide")
    seeds = store.cut(seed_nodes(runs), "nodes")
    top = seeds.agg(F.max(F.size("attrs"))).first()[0]
    found, above = None, None
    for k in range(top or 0, params.min_attrs - 1, -1):
        level = seeds.where(F.size("attrs") == k)
        if above is not None:
            level = merge_nodes(level, hand_down(above))
        level = store.cut(level, "nodes")
        n = level.count()
        if n > params.guards.max_nodes:
            raise ValueError(f"{n} nodes at {k} attributes exceed guards.max_nodes; use a smaller tolerance, larger least sizes or strategy 'anchor'")
        cleaned = store.cut(clean_nodes(level, wide, params), "cleaned")
        found = cleaned if found is None else found.unionByName(cleaned)
        above = level if params.carry == "original" else merge_nodes(cleaned.limit(0), cleaned)
    if found is None:
        return runs.sparkSession.createDataFrame([], BLOCKS)
    return found.select("objs", "attrs")


def closure(runs: DataFrame, params: MineParams) -> DataFrame:
    """``(attrs)``: all intersections of attribute runs with at least min_attrs elements; the sets of maximal blocks are among them."""
    base = store.cut(runs.select(F.array_sort("attrs").alias("attrs")).distinct(), "closure")
    family = front = base
    while True:
        met = front.alias("f").crossJoin(F.broadcast(base.withColumnRenamed("attrs", "other")) if base.count() <= params.guards.broadcast_rows else base.withColumnRenamed("attrs", "other"))
        fresh = met.select(F.array_sort(F.array_intersect("attrs", "other")).alias("attrs")).where(F.size("attrs") >= params.min_attrs).distinct()
        fresh = store.cut(fresh.join(family, "attrs", "left_anti"), "closure")
        if fresh.isEmpty():
            return family
        family = store.cut(family.unionByName(fresh), "closure")
        if family.count() > params.guards.max_nodes:
            raise ValueError("attribute sets exceed guards.max_nodes; use a smaller tolerance, larger least sizes or strategy 'anchor'")
        front = fresh


def by_closure(runs: DataFrame, matrix: CellMatrix, params: MineParams) -> DataFrame:
    """One exact split per set of the closed family, whose node holds the objects of all pairs with a run over it."""
    family = closure(runs, params)
    sets = runs.select(F.array_sort("attrs").alias("r"), "x", "y")
    # A set is sought among the runs that hold its rarest attribute.
    spread = store.cut(sets.withColumn("e", F.explode("r")), "runs-by-attr")
    often = spread.groupBy("e").agg(F.count("*").alias("n"))
    rarest = family.withColumn("e", F.explode("attrs")).join(often, "e").groupBy("attrs").agg(F.min_by("e", F.struct("n", "e")).alias("e"))
    over = rarest.join(spread, "e").where(F.size(F.array_except("attrs", "r")) == 0)
    nodes = over.select("attrs", F.explode(F.array("x", "y")).alias("obj")).groupBy("attrs").agg(F.array_sort(F.collect_set("obj")).alias("objs")).where(F.size("objs") >= params.min_objs)
    return clean_nodes(nodes, matrix.wide(), params).select("objs", "attrs")


def by_exhaustion(matrix: CellMatrix, params: MineParams) -> DataFrame:
    """Every attribute subset with all objects: the ground truth, for few attributes only."""
    from itertools import combinations
    from math import comb

    spark = matrix.cells.sparkSession
    m = matrix.shape[1]
    many = sum(comb(m, k) for k in range(params.min_attrs, m + 1))
    if many > 200_000:
        raise ValueError(f"{many} attribute subsets; strategy 'exhaustive' is for few attributes")
    if not many:
        return spark.createDataFrame([], BLOCKS)
    subsets = spark.createDataFrame([(list(t),) for k in range(params.min_attrs, m + 1) for t in combinations(range(m), k)], "attrs array<int>")
    objs = matrix.cells.select("obj").distinct().agg(F.array_sort(F.collect_list("obj")).alias("objs"))
    return clean_nodes(subsets.crossJoin(F.broadcast(objs)), matrix.wide(m), params).select("objs", "attrs")


def drop_covered(blocks: DataFrame, how: str = "both") -> DataFrame:
    """Blocks that no other block contains (``both``), whose objects have no wider attribute set (``attrs``), or distinct blocks (``none``).

    A block is sought among those that hold the object of it that fewest blocks hold; blocks are filed under their
    objects by key alone, and only candidates meet with their arrays.
    """
    named = blocks.select(F.array_sort("objs").alias("objs"), F.array_sort("attrs").alias("attrs")).distinct()
    if how == "none":
        return named
    named = store.cut(named.withColumn("id", F.sha2(F.to_json(F.struct("objs", "attrs")), 256)), "blocks")
    filed = named.select("id", F.explode("objs").alias("o"))
    often = filed.groupBy("o").agg(F.count("*").alias("n"))
    rarest = filed.join(often, "o").groupBy("id").agg(F.min_by("o", F.struct("n", "o")).alias("o"))
    met = rarest.join(filed.withColumnRenamed("id", "other"), "o").where("id <> other").select("id", "other")
    both = met.join(named, "id").join(named.select(F.col("id").alias("other"), F.col("objs").alias("p"), F.col("attrs").alias("q")), "other")
    inside = (F.size(F.array_except("objs", "p")) == 0) & (F.size(F.array_except("attrs", "q")) == 0)
    larger = (F.size("p") > F.size("objs")) | (F.size("q") > F.size("attrs")) if how == "both" else (F.size("q") > F.size("attrs"))
    covered = both.where(inside & larger).select("id").distinct()
    return named.join(covered, "id", "left_anti").select("objs", "attrs")
