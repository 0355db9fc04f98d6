"""Difference columns, grid-density subspace clustering, and level-wise merging (baselines)."""

from __future__ import annotations

from itertools import count
from math import ceil

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .. import store
from ..matrix import CellMatrix
from ..params import MineParams
from . import lattice, runs


def pair_columns(matrix: CellMatrix) -> DataFrame:
    """``(obj, col, a, b, s)``: the column of a > b holds value under a minus value under b."""
    m = matrix.cells
    left, right = m.select("obj", F.col("attr").alias("a"), F.col("v").alias("p")), m.select("obj", F.col("attr").alias("b"), F.col("v").alias("q"))
    both = left.join(right, "obj").where("a > b")
    return both.select("obj", (F.expr("a * (a - 1) div 2") + F.col("b")).cast("int").alias("col"), "a", "b", (F.col("p") - F.col("q")).alias("s"))


def binned(columns: DataFrame, xi: int) -> DataFrame:
    """``(obj, col, bin)``: xi equal bins between a column's least and greatest value, the top edge in the last bin."""
    edge = columns.groupBy("col").agg(F.min("s").alias("lo"), F.max("s").alias("hi"))
    bin_ = F.least(F.expr(f"(s - lo) * {xi} div greatest(hi - lo, 1)"), F.lit(xi - 1)).cast("int")
    return columns.join(edge, "col").select("obj", "col", bin_.alias("bin"))


def dense_units(bins: DataFrame, tau: float, n: int, max_dim: int | None = None, guard: int = 1_000_000) -> tuple[DataFrame, bool]:
    """``(dim, unit, n)`` with unit a sorted array of (col, bin); and whether every level was finished.  Without max_dim, levels go on until none is left."""
    least = ceil(round(tau * n, 9))
    one = bins.groupBy("col", "bin").count().where(F.col("count") >= least)
    level = store.cut(one.select(F.array(F.struct("col", "bin")).alias("unit"), F.col("count").alias("n")), "units")
    posts = store.cut(bins.join(one.drop("count"), ["col", "bin"], "left_semi").select(F.array(F.struct("col", "bin")).alias("unit"), "obj"), "postings")
    out = level.select(F.lit(1).alias("dim"), "unit", "n")
    for k in count(2) if max_dim is None else range(2, max_dim + 1):
        head, tail = F.slice("unit", 1, k - 2), F.element_at("unit", -1)
        left = level.select(head.alias("h"), F.col("unit").alias("u"), tail.alias("p"))
        right = level.select(head.alias("h"), tail.alias("q"))
        grown = left.join(right, "h").where("p.col < q.col").select(F.concat("u", F.array("q")).alias("unit"))
        grown = store.cut(grown, "units")
        if grown.count() > guard:
            raise ValueError(f"more than {guard:,} candidate units of {k} columns; raise tau or use fewer bins")
        # All faces of a dense unit are dense.
        faces = grown.select("unit", F.explode(F.transform("unit", lambda c: F.filter("unit", lambda d: d["col"] != c["col"]))).alias("face"))
        ok = faces.join(level.select(F.col("unit").alias("face")), "face", "left_semi").groupBy("unit").count().where(F.col("count") == k).select("unit")
        last = F.element_at("unit", -1)
        rest = posts.select(F.col("unit").alias("head"), "obj")
        base = ok.select("unit", F.slice("unit", 1, k - 1).alias("head"), last["col"].alias("col"), last["bin"].alias("bin"))
        posts_k = base.join(rest, "head").join(bins, ["obj", "col", "bin"], "left_semi").select("unit", "obj")
        posts_k = store.cut(posts_k, "postings")
        level = store.cut(posts_k.groupBy("unit").agg(F.count("*").alias("n")).where(F.col("n") >= least), "units")
        if level.isEmpty():
            return out, True
        posts = posts_k.join(level.select("unit"), "unit", "left_semi")
        out = out.unionByName(level.select(F.lit(k).alias("dim"), "unit", "n"))
    return out, True


def connected(units: DataFrame) -> DataFrame:
    """``(dim, unit, n, cluster)``: units of one subspace joined when they differ by one bin in one column; the cluster is its least unit's text."""
    named = store.cut(units.select("dim", "unit", "n", F.transform("unit", lambda c: c["col"]).alias("space"), F.to_json("unit").alias("name")), "units")
    a, b = named.select("space", "unit", "name"), named.select("space", F.col("unit").alias("other"), F.col("name").alias("peer"))
    apart = F.aggregate(F.zip_with("unit", "other", lambda p, q: F.abs(p["bin"] - q["bin"])), F.lit(0), lambda s, d: s + d)
    links = store.cut(a.join(b, "space").where(apart == 1).select("name", "peer"), "links")
    label = named.select("name", F.col("name").alias("cluster"))
    while True:
        near = links.join(label.withColumnRenamed("name", "peer"), "peer").groupBy("name").agg(F.min("cluster").alias("c"))
        after = store.cut(label.join(near, "name", "left").select("name", F.least("cluster", F.coalesce("c", "cluster")).alias("cluster")), "labels")
        if after.join(label.withColumnRenamed("cluster", "was"), "name").where("cluster <> was").isEmpty():
            return named.join(after, "name").select("dim", "unit", "n", "cluster")
        label = after


def boxes(clusters: DataFrame) -> DataFrame:
    """``(cluster, lo, hi)``: the smallest box of each cluster, per column."""
    flat = clusters.select("cluster", F.explode("unit").alias("c")).groupBy("cluster", "c.col").agg(F.min("c.bin").alias("lo"), F.max("c.bin").alias("hi"))
    return flat.groupBy("cluster").agg(F.array_sort(F.collect_list(F.struct("col", "lo", "hi"))).alias("box"))


def to_blocks(units: DataFrame, bins: DataFrame, min_attrs: int, min_objs: int) -> DataFrame:
    """``(objs, attrs)``: units whose columns are exactly all pairs of at least min_attrs attributes, with the objects in them."""
    spark = units.sparkSession
    widest = units.agg(F.max("dim")).first()[0] or 0
    sizes = [k for k in range(min_attrs, widest + 2) if k * (k - 1) // 2 <= widest]
    if not sizes:
        return spark.createDataFrame([], "objs array<long>, attrs array<int>")
    a = F.floor((1 + F.sqrt(1 + 8 * F.col("c.col"))) / 2).cast("int")
    flat = units.where(F.col("dim").isin([k * (k - 1) // 2 for k in sizes])).select("unit", "dim", F.explode("unit").alias("c")).withColumn("a", a)
    flat = flat.withColumn("b", (F.col("c.col") - F.expr("a * (a - 1) div 2")).cast("int"))
    sets = flat.groupBy("unit", "dim").agg(F.array_sort(F.array_union(F.collect_set("a"), F.collect_set("b"))).alias("attrs"))
    whole = sets.where(F.expr("size(attrs) * (size(attrs) - 1) div 2") == F.col("dim"))
    spots = whole.select("unit", "attrs", F.explode("unit").alias("c")).select("unit", "attrs", "c.col", "c.bin").join(bins, ["col", "bin"])
    full = spots.groupBy("unit", "attrs", "obj").count().where(F.col("count") == F.size("unit"))
    return full.groupBy("unit", "attrs").agg(F.array_sort(F.collect_list("obj")).alias("objs")).where(F.size("objs") >= min_objs).select("objs", "attrs")


def levelwise(matrix: CellMatrix, params: MineParams) -> DataFrame:
    """``(objs, attrs)``: bottom-up merging from two attributes on; the same answer as the miner after dropping covered blocks, at the cost of every level below it."""
    wide = store.cut(matrix.wide(), "wide")
    members = runs.run_members(matrix, params)
    level = store.cut(members.groupBy("a", "b", "run").agg(F.array_sort(F.collect_list("obj")).alias("objs")).select(F.array("a", "b").alias("attrs"), "objs").distinct(), "level")
    found = level
    k = 2
    while not level.isEmpty():
        k += 1
        head = F.slice("attrs", 1, k - 2)
        left = level.select(head.alias("h"), F.col("attrs").alias("p"), F.element_at("attrs", -1).alias("i"), F.col("objs").alias("o"))
        right = level.select(head.alias("h"), F.element_at("attrs", -1).alias("j"), F.col("objs").alias("q"))
        met = left.join(right, "h").where("i < j").select(F.concat("p", F.array("j")).alias("attrs"), F.array_intersect("o", "q").alias("objs")).where(F.size("objs") >= params.min_objs).distinct()
        split = lattice.clean_nodes(store.cut(met.groupBy("attrs").agg(F.array_sort(F.array_distinct(F.flatten(F.collect_list("objs")))).alias("objs")), "level"), wide, params)
        level = store.cut(split.select("attrs", "objs").distinct(), "level")
        found = found.unionByName(level)
    return lattice.drop_covered(found.where(F.size("attrs") >= params.min_attrs).select("objs", "attrs"), params.maximal)


def cluster(matrix: CellMatrix, xi: int, tau: float, max_dim: int | None = None, min_attrs: int = 3, min_objs: int = 2):
    """The whole baseline: (units with clusters, blocks, finished)."""
    bins = store.cut(binned(pair_columns(matrix), xi), "bins")
    units, finished = dense_units(bins, tau, matrix.shape[0], max_dim)
    units = store.cut(units, "units")
    return connected(units), to_blocks(units, bins, min_attrs, min_objs), finished
