"""Mutual pruning of attribute runs and object runs to their fixpoint."""

from __future__ import annotations

import time

import pyarrow as pa
from pyspark.sql import DataFrame, Observation, Window
from pyspark.sql import functions as F

from .. import store
from ..params import MineParams
from . import kernels


def facts(runs: DataFrame, members: DataFrame, kind: str = "attr") -> DataFrame:
    """Attribute pairs a < b inside attribute runs of (x, y) for which an object run of (a, b) holds both x and y.

    ``(x, y, run, a, b)`` for kind ``attr``, and ``(x, y, a, b, oruns)`` with those object runs for kind ``obj``.
    """
    keys = ["x", "y", "run"] if kind == "attr" else ["x", "y"]
    pairs = runs.select(*keys, F.explode("attrs").alias("a"), "attrs").select(*keys, "a", F.explode("attrs").alias("b")).where("a < b")
    if kind == "obj":
        pairs = pairs.distinct()
    held = members.groupBy("a", "b", "obj").agg(F.collect_set("run").alias("oruns"))
    px = held.select("a", "b", F.col("obj").alias("x"), F.col("oruns").alias("rx"))
    py = held.select("a", "b", F.col("obj").alias("y"), F.col("oruns").alias("ry"))
    both = pairs.join(px, ["a", "b", "x"]).join(py, ["a", "b", "y"])
    if kind == "attr":
        return both.where(F.arrays_overlap("rx", "ry")).select("x", "y", "run", "a", "b")
    return both.select("x", "y", "a", "b", F.array_intersect("rx", "ry").alias("oruns")).where(F.size("oruns") > 0)


def prune_attr_runs(runs: DataFrame, members: DataFrame, params: MineParams) -> DataFrame:
    """``(x, y, run, attrs)``: drop an attribute from a run without min_attrs - 1 partner attributes, then short runs (and nested ones, if asked)."""
    f = facts(runs, members)
    ends = f.select("x", "y", "run", F.explode(F.array(F.struct(F.col("a").alias("a"), F.col("b").alias("b")), F.struct(F.col("b").alias("a"), F.col("a").alias("b")))).alias("e")).select("x", "y", "run", "e.a", "e.b")
    need = params.min_attrs - 1
    if params.scope == "run":
        # A partner is one row per run and attribute.
        supported = ends.groupBy("x", "y", "run", "a").agg(F.count("*").alias("n")).where(F.col("n") >= need).drop("n")
    else:
        partners = ends.groupBy("x", "y", "a").agg(F.count_distinct("b").alias("n")).where(F.col("n") >= need).drop("n")
        supported = runs.select("x", "y", "run", F.explode("attrs").alias("a")).join(partners, ["x", "y", "a"], "left_semi")
    rebuilt = supported.groupBy("x", "y", "run").agg(F.array_sort(F.collect_list("a")).alias("attrs")).where(F.size("attrs") >= params.min_attrs)
    if params.nested == "drop":
        flat = without_nested(rebuilt.select("x", "y", "run", F.explode("attrs").alias("e")), ["x", "y"])
        rebuilt = flat.groupBy("x", "y", "run").agg(F.array_sort(F.collect_list("e")).alias("attrs"))
    return rebuilt


def without_nested(sets: DataFrame, key: list[str]) -> DataFrame:
    """``(key, run, e)``: of the sets of one key only those that no other holds; of equal ones the first run.

    A set lies in another where the two share as many elements as it has, so no set is ever an array.
    """
    sizes = sets.groupBy(*key, "run").agg(F.count("*").alias("n"), F.min("e").alias("e0"))
    mates = sets.select(*key, F.col("run").alias("q"), "e")
    # Only sets that hold its least element can hold a set.
    near = sizes.join(mates.withColumnRenamed("e", "e0"), [*key, "e0"]).where("q <> run").select(*key, "run", "q")
    shared = near.join(sets, [*key, "run"]).join(mates, [*key, "q", "e"]).groupBy(*key, "run", "q").agg(F.count("*").alias("c"))
    counted = shared.join(sizes.select(*key, "run", "n"), [*key, "run"]).join(sizes.select(*key, F.col("run").alias("q"), F.col("n").alias("k")), [*key, "q"])
    covered = counted.where("c = n and (k > n or q < run)").select(*key, "run").distinct()
    return sets.join(covered, [*key, "run"], "left_anti")


def prune_obj_runs(runs: DataFrame, members: DataFrame, params: MineParams) -> DataFrame:
    """``(a, b, run, obj)``: drop an object from a run of (a, b) without min_objs - 1 partners in it that it shares an attribute run over a and b with, then short runs (and nested ones, if asked)."""
    return _obj_rows(runs, members, params).select("a", "b", "run", "obj")


def _obj_rows(runs: DataFrame, members: DataFrame, params: MineParams) -> DataFrame:
    """``(a, b, run, obj, k)``, k numbering the objects of a run."""
    f = facts(runs, members, "obj").select("x", "y", "a", "b", F.explode("oruns").alias("run"))
    ends = f.select("a", "b", "run", F.explode(F.array("x", "y")).alias("obj"))
    # A partner is one row per run and object.
    supported = ends.groupBy("a", "b", "run", "obj").agg(F.count("*").alias("n")).where(F.col("n") >= params.min_objs - 1).select("a", "b", "run", "obj")
    if params.nested == "drop":
        supported = without_nested(supported.withColumnRenamed("obj", "e"), ["a", "b"]).withColumnRenamed("e", "obj")
    return _long_enough(supported, params.min_objs)


def _long_enough(members: DataFrame, least: int) -> DataFrame:
    run = Window.partitionBy("a", "b", "run")
    counted = members.select("a", "b", "run", "obj", F.count("*").over(run).alias("n"), F.row_number().over(run.orderBy("obj")).alias("k"))
    return counted.where(F.col("n") >= least).drop("n")


def named_members(members: DataFrame, runs: DataFrame) -> DataFrame:
    """Members of object runs of (a, b) that some attribute run over a and b has as an end: no other can support anything."""
    pairs = runs.select("x", "y", F.explode("attrs").alias("a"), "attrs").select("x", "y", "a", F.explode("attrs").alias("b")).where("a < b")
    live = pairs.select("a", "b", F.explode(F.array("x", "y")).alias("obj")).distinct()
    return members.join(live, ["a", "b", "obj"], "left_semi").select("a", "b", "run", "obj")


#: Attribute pairs in attribute runs, and object runs times objects summed over attribute pairs, up to which one task prunes in memory.
SMALL_FACTS, SMALL_BITS = 4_000_000, 200_000_000


def rounds_of(params: MineParams, size, step):
    """Drive ``step(side, see)`` until nothing changes; ``size(side)`` counts (runs, members).  Returns the log of rounds.

    ``see`` is ``old`` where the side sees the other as it was when the round began, else ``new``.
    """
    na, no = size("attr"), size("obj")
    log = [(0, "attr", *na, 0, 0.0), (0, "obj", *no, 0, 0.0)]
    sides = ["obj", "attr"] if params.start == "obj_pairs" else ["attr", "obj"]
    see = "old" if params.sync == "both" or params.start == "both" else "new"
    now, k = {"attr": na, "obj": no}, 0
    while params.max_rounds is None or k < params.max_rounds:
        k += 1
        before, settled = dict(now), False
        step("round", see)
        for side in sides:
            began, was = time.time(), now[side]
            step(side, see)
            now[side] = size(side)
            log.append((k, side, *now[side], was[1] - now[side][1], time.time() - began))
            # The other side saw these very runs already.
            settled = see == "new" and side == sides[0] and k > 1 and now[side] == was
            if settled:
                break
        step("end", see)
        if settled or now == before:
            break
    return log


LOG = "round int, side string, runs long, members long, removed long, seconds double"


def prune(runs: DataFrame, members: DataFrame, params: MineParams, small: bool | None = None):
    """Alternate both prunings until nothing changes.

    Returns (attribute runs, object members, rounds), rounds being rows
    (round, side, runs, members, removed, seconds) with round 0 before pruning.
    With ``nested='keep'`` the criterion alone prunes: runs that became equal or
    nested stay, which costs rows but changes neither the attributes and objects
    left nor the blocks.  Sides of a checked small size go through all rounds in
    one task (``small`` None), others are one written table a step; the results
    are the same.
    """
    seen = Observation()
    a = store.cut(runs.select("x", "y", "run", "attrs").observe(seen, F.count("*").alias("n"), F.coalesce(F.sum(F.size("attrs") * (F.size("attrs") - 1) / 2), F.lit(0)).alias("facts")), "attr-runs")
    first = seen.get
    if small is None and params.nested == "keep" and first["facts"] <= SMALL_FACTS:
        per = members.groupBy("a", "b").agg(F.max("run").alias("n"), F.count_distinct("obj").alias("objs"), F.count("*").alias("m"))
        sizes = per.agg(F.coalesce(F.sum(F.col("n").cast("long") * F.col("objs")), F.lit(0)).alias("bits"), F.coalesce(F.sum("m"), F.lit(0)).alias("m")).first()
        small = sizes["bits"] <= SMALL_BITS and sizes["m"] <= SMALL_FACTS
    if small:
        return _prune_small(a, members, params)
    return _prune_tables(a, members, params)


def _prune_small(runs: DataFrame, members: DataFrame, params: MineParams):
    spark = runs.sparkSession
    sets = members.groupBy("a", "b", "run").agg(F.array_sort(F.collect_list("obj")).alias("e"))
    both = runs.select(F.lit("attr").alias("side"), F.col("x").alias("p"), F.col("y").alias("q"), "run", F.col("attrs").cast("array<long>").alias("e")).unionByName(
        sets.select(F.lit("obj").alias("side"), F.col("a").cast("long").alias("p"), F.col("b").cast("long").alias("q"), "run", "e"))

    def run(batches):
        rows = {"attr": [], "obj": []}
        for b in batches:
            for side, p, q, r, e in zip(*(b[c].to_pylist() for c in ("side", "p", "q", "run", "e"))):
                rows[side].append((p, q, r, e))
        pruner = kernels.Pruner(rows["attr"], rows["obj"], params.min_attrs, params.min_objs, params.scope)
        old = None

        def step(side, see):
            nonlocal old
            if side == "round":
                old = pruner.state() if see == "old" else None
            elif side != "end":
                pruner.step(side, *(old or (pruner.have, pruner.bits)))

        log = rounds_of(params, pruner.size, step)
        left, kept = pruner.result()
        for side, found in (("attr", left), ("obj", kept)):
            for lo in range(0, len(found), 10_000):
                p, q, r, e = zip(*found[lo : lo + 10_000])
                yield _batch([side] * len(p), p, q, r, e, [None] * len(p))
        for k, side, n, m, gone, seconds in log:
            yield _batch(["log " + side], [n], [m], [k], [[gone]], [seconds])

    out = store.cut(both.coalesce(1).mapInArrow(run, "side string, p long, q long, run int, e array<long>, seconds double"), "pruned")
    a = out.where("side = 'attr'").select(F.col("p").alias("x"), F.col("q").alias("y"), "run", F.col("e").cast("array<int>").alias("attrs"))
    o = out.where("side = 'obj'").select(F.col("p").cast("int").alias("a"), F.col("q").cast("int").alias("b"), "run", F.explode("e").alias("obj"))
    log = out.where("side like 'log %'").select(F.col("run").alias("round"), F.substring("side", 5, 4).alias("side"), F.col("p").alias("runs"), F.col("q").alias("members"), F.col("e")[0].alias("removed"), "seconds")
    return a, o, spark.createDataFrame(log.collect(), LOG)


def _batch(side, p, q, run, e, seconds):
    return pa.record_batch([pa.array(side), pa.array(p, pa.int64()), pa.array(q, pa.int64()), pa.array(run, pa.int32()), pa.array(e, pa.list_(pa.int64())), pa.array(seconds, pa.float64())], names=["side", "p", "q", "run", "e", "seconds"])


def _prune_tables(runs: DataFrame, members: DataFrame, params: MineParams):
    """Every step is written to the shared folder, so lineage stays one step deep; the tables of the round before are deleted."""
    sizes = {}

    def keep(df, side, runs_of, members_of):
        """Written table, its runs and members counted while it is written."""
        seen = Observation()
        df = store.cut(df.observe(seen, F.coalesce(F.sum(runs_of), F.lit(0)).alias("n"), F.coalesce(F.sum(members_of), F.lit(0)).alias("m")), f"{side}-runs")
        sizes[side] = int(seen.get["n"]), int(seen.get["m"])
        return df

    attr = lambda df: keep(df, "attr", F.lit(1), F.size("attrs"))
    obj = lambda df: keep(df, "obj", (F.col("k") == 1).cast("long"), F.lit(1))
    now = {"attr": attr(runs), "obj": obj(_long_enough(members.select("a", "b", "run", "obj"), 1))}
    old = dict(now)

    def step(side, see):
        if side == "round":
            old.update(now)
        elif side == "end":
            for k in now:
                if old[k] is not now[k]:
                    store.drop(old[k])
        else:
            a, o = (old if see == "old" else now)["attr"], (old if see == "old" else now)["obj"]
            now[side] = attr(prune_attr_runs(a, o, params)) if side == "attr" else obj(_obj_rows(a, o, params))

    log = rounds_of(params, sizes.get, step)
    return now["attr"], now["obj"].drop("k"), runs.sparkSession.createDataFrame(log, LOG)
