"""Block enumeration per anchor object: one shuffle, no loop over levels."""

from __future__ import annotations

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .. import store
from ..matrix import CellMatrix
from ..params import MineParams
from . import kernels


def by_anchor(runs: DataFrame, matrix: CellMatrix, params: MineParams) -> DataFrame:
    """``(objs, attrs)`` of all maximal blocks.

    The group of an anchor holds it and every object it shares a surviving run
    with, with their values; its kernel emits the maximal blocks whose smallest
    object is the anchor, using objects below it only to judge maximality.  A hub,
    an anchor with more than guards.hub partners, is split by the second smallest
    object of its blocks: the group of (hub, second) is what shares runs with both,
    and whatever could widen a block of that branch is in it.
    """
    tol, nc, nr = params.tol, params.min_attrs, params.min_objs
    wide = matrix.wide()
    pairs = store.cut(runs.select("x", "y").distinct(), "pairs")
    links = pairs.unionByName(pairs.select(F.col("y").alias("x"), F.col("x").alias("y"))).select(F.col("x").alias("anchor"), F.col("y").alias("obj"))
    sizes = links.groupBy("anchor").agg(F.count("*").alias("n")).where(F.col("n") >= nr - 1)
    widest = sizes.agg(F.max("n")).first()[0] or 0
    none = F.lit(None).cast("long")
    plain = sizes.where(F.col("n") <= params.guards.hub).select("anchor")
    members = links.join(plain, "anchor", "left_semi").unionByName(plain.select("anchor", F.col("anchor").alias("obj"))).select("anchor", none.alias("second"), "obj")
    if widest > params.guards.hub:
        hubs = sizes.where(F.col("n") > params.guards.hub).select("anchor")
        own = links.join(hubs, "anchor", "left_semi")
        seconds = own.where("obj > anchor").select("anchor", F.col("obj").alias("second"))
        met = seconds.join(links.select(F.col("anchor").alias("second"), "obj"), "second").join(own, ["anchor", "obj"], "left_semi").select("anchor", "second", "obj")
        branches = met.unionByName(seconds.select("anchor", "second", F.explode(F.array("anchor", "second")).alias("obj")))
        branches = store.cut(branches, "branches")
        widest = branches.groupBy("anchor", "second").count().agg(F.max("count")).first()[0] or 0
        members = members.unionByName(branches)
    if widest > params.guards.max_group:
        raise ValueError(f"a group of {widest} objects is above guards.max_group; use a smaller tolerance or larger least sizes")

    def run(key, table):
        table = table.sort_by("obj")
        objs = table["obj"].to_pylist()
        values = table["vals"].combine_chunks().flatten().fill_null(kernels.MISSING).to_numpy().reshape(len(objs), -1)
        found = kernels.anchored(key[0].as_py(), objs, values, tol, nc, nr, key[1].as_py())
        return pa.table({"objs": pa.array([b[0] for b in found], pa.list_(pa.int64())), "attrs": pa.array([b[1] for b in found], pa.list_(pa.int32()))})

    return members.join(wide, "obj").groupBy("anchor", "second").applyInArrow(run, "objs array<long>, attrs array<int>")
