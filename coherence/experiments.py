"""Experiments: planted data over rows, columns and settings, ablation, comparison, and measures of mined blocks."""

from __future__ import annotations

import time
from dataclasses import replace

from pyspark.sql import functions as F

from . import measures, store
from .catalog import _BLOCK_CELLS, _m, _mine_sql, _neighbours, _text, ORACLE_SQL as MINED, PARAMS, blocks_of, params
from .functions import score
from .mine import mine_blocks
from .operators import griddense, residue
from .params import MineParams
from .sources import workloads as W
from .sources.io import load
from .sources.planted import planted

#: The pruning study: (tol, min_attrs, min_objs) on 3,000 x 100 with 30 blocks of 30 x 15 at least.
EFFECT = {1: (3, 16, 50), 2: (3, 14, 40), 3: (4, 14, 35), 4: (4, 12, 30), 5: (5, 12, 30)}
#: Published runs for object pairs after rounds 1 to 5, seconds of those rounds, seconds in all, and blocks.
PUBLISHED = {
    1: ((8184, 2132, 102, 0, 0), (73, 16, 10, 0, 0), 99, 0), 2: ((46360, 19142, 10241, 5710, 3123), (73, 18, 14, 9, 3), 117, 1),
    3: ((78183, 41435, 26625, 16710, 9104), (75, 28, 18, 10, 4), 161, 8), 4: ((415031, 119342, 62231, 39101, 21176), (76, 49, 27, 19, 9), 222, 30),
    5: ((726145, 345432, 182127, 110452, 77352), (77, 63, 39, 23, 10), 253, 30),
}
ROWS, COLUMNS = (500, 1000, 2000, 3000), (20, 40, 60, 80, 100)


def mined(spark, made, p: MineParams) -> dict:
    """Seconds, runs and blocks of one search on planted data, and how many of the blocks left whole were found."""
    matrix, truth = made
    matrix = replace(matrix, cells=store.cut(matrix.cells, "planted"))
    began = time.time()
    out = mine_blocks(matrix, p)
    blocks = out.blocks.count()
    seconds = time.time() - began
    hit = measures.recovery(truth, out.blocks).join(truth.where("intact").select("block_id"), "block_id")
    intact, recovered = hit.agg(F.count("*"), F.count_if("recovered")).first()
    rounds = [] if out.rounds is None else [r.runs for r in out.rounds.where("side = 'attr'").orderBy("round").collect()]
    return {"seconds": seconds, "attr_runs": rounds, "blocks": blocks, "intact": intact, "recovered": recovered, "rounds": out.rounds}


def by_rows(spark, n: int, seed: int = 0, **more) -> dict:
    nr = max(2, n // 100)
    return mined(spark, planted(spark, n, 30, 30, nr, 6, seed=seed), MineParams(3, 5, nr, **more))


#: Least columns as a share of all; the published 0.02 is two columns or fewer at these sizes, where every object run is a block.
COLUMN_SHARE = 0.15


def by_columns(spark, c: int, seed: int = 0, **more) -> dict:
    nc = max(5, int(COLUMN_SHARE * c))
    return mined(spark, planted(spark, 3000, c, 30, 30, nc, seed=seed), MineParams(3, nc, 30, **more))


def _sweep(make, sizes, name):
    """Rows ``(name, seconds, runs_first, runs_last, rounds, blocks, intact, recovered, growth)``; growth is the slope of log seconds on log size."""

    def q(spark, sf):
        found = [(x, make(spark, x)) for x in sizes]
        slope = measures.growth([float(x) for x in sizes], [f["seconds"] for _, f in found]) if len(sizes) > 1 else None
        rows = [(x, f["seconds"], *((f["attr_runs"][0], f["attr_runs"][-1], len(f["attr_runs"]) - 1) if f["attr_runs"] else (None,) * 3), f["blocks"], f["intact"], f["recovered"], slope) for x, f in found]
        return spark.createDataFrame(rows, f"{name} long, seconds double, runs_first long, runs_last long, rounds int, blocks long, intact long, recovered long, growth double")

    return q


def _sensitivity(what):
    """3,000 x 30 with 30 blocks of 30 x 5: least objects at tolerance 3, or tolerance at 4 attributes."""

    def make(spark, x):
        p = MineParams(3, 4, x) if what == "nr" else MineParams(x, 4, 25)
        return mined(spark, planted(spark, 3000, 30, 30, 30, 5, seed=1), p)

    return _sweep(make, (20, 25, 30, 35) if what == "nr" else (1, 2, 3, 4), "min_objs" if what == "nr" else "tol")


def prune_effect(setting: int):
    """One setting of the pruning study: runs and seconds by round, in all, and blocks, with the published ones beside."""

    def q(spark, sf):
        f = mined(spark, planted(spark, 3000, 100, 30, 30, 15, seed=1), MineParams(*EFFECT[setting]))
        runs, seconds, total, blocks = PUBLISHED[setting]
        known = spark.createDataFrame([(k, runs[k - 1], float(seconds[k - 1])) for k in range(1, 6)], "round int, published_runs long, published_seconds double")
        per = f["rounds"].groupBy("round").agg(F.max(F.when(F.col("side") == "attr", F.col("runs"))).alias("attr_runs"), F.max(F.when(F.col("side") == "obj", F.col("runs"))).alias("obj_runs"), F.sum("seconds").alias("seconds"))
        more = {"total_seconds": f["seconds"], "published_total": float(total), "blocks": f["blocks"], "published_blocks": blocks, "intact": f["intact"], "recovered": f["recovered"]}
        return per.join(known, "round", "left").select("*", *[F.lit(v).alias(k) for k, v in more.items()])

    return q


def ablate_pruning(spark, sf):
    """The search over rows with and without pruning: ``(rows, pruned, seconds, blocks)``."""
    out = []
    for n in ROWS:
        for prune in (True, False):
            f = by_rows(spark, n, prune=prune)
            out.append((n, prune, f["seconds"], f["blocks"]))
    return spark.createDataFrame(out, "rows long, pruned boolean, seconds double, blocks long")


def bench_baseline(spark, sf):
    """The miner beside difference columns with grid density: ``(columns, method, seconds, blocks, precision, recall)`` over the cells of planted blocks."""
    out = []
    for c in (4, 5, 6):
        matrix, truth = planted(spark, 3000, c, 3, 60, 4, seed=2)
        matrix = replace(matrix, cells=store.cut(matrix.cells, "planted"))
        for method in ("blocks", "grid"):
            began = time.time()
            found = mine_blocks(matrix, MineParams(3, 4, 30)).blocks.select("objs", "attrs") if method == "blocks" else griddense.cluster(matrix, 60, 0.02, min_attrs=4, min_objs=30)[1]
            found = store.cut(found, "found")
            seconds = time.time() - began
            s = measures.cell_scores(truth.where("intact"), found).first()
            out.append((c, method, seconds, found.count(), s["precision"], s["recall"]))
    return spark.createDataFrame(out, "columns int, method string, seconds double, blocks long, precision double, recall double")


def array_mine(spark, sf):
    """The expression-shaped matrix: all blocks by the miner beside one bicluster by residue, ``(method, seconds_per_cluster, clusters)``."""
    found = measures.per_cluster(W.vector_dim(spark, sf), params("vector_dim"), score.tol_to_residue(PARAMS["vector_dim"][0]))
    return spark.createDataFrame(found, "method string, seconds_per_cluster double, clusters long")


def cost_counters(spark, sf):
    """Tasks, shuffled and spilled bytes of mining one matrix."""
    return spark.createDataFrame([measures.counters(spark, lambda: mine_blocks(W.nation_priority(spark, sf), params("nation_priority")).blocks.count())])


def holdout(spark, sf):
    """Prediction error on a tenth of the cells, held out by hash."""
    return measures.holdout(W.nation_priority(spark, sf), params("nation_priority"))


NP = "nation_priority"
TIGHT = 10000


def _two(spark, sf):
    """Blocks of one matrix at a tighter and at its own tolerance."""
    m = W.nation_priority(spark, sf)
    tight = mine_blocks(m, replace(params(NP), tol=TIGHT)).blocks
    return tight, mine_blocks(m, params(NP)).blocks


_TIGHT_SQL = _mine_sql(W.SQL[NP], TIGHT, *PARAMS[NP][1:], 5)
_LISTS = "string_split(objs, ',') AS o, string_split(attrs, ',') AS a"


def outer_recovery(spark, sf):
    """Blocks at the tighter tolerance, and whether one at the wider tolerance contains them."""
    tight, wide = _two(spark, sf)
    return tight.select("block_id", _text("objs").alias("objs"), _text("attrs").alias("attrs")).join(measures.recovery(tight, wide), "block_id").select("objs", "attrs", "recovered")


def cell_scores(spark, sf):
    """Precision, recall, F1 and Jaccard of the cells of the tighter blocks against those of the wider."""
    out = measures.cell_scores(*_two(spark, sf))
    return out.select(*[F.round(c, 9).alias(c) for c in out.columns])


def volume_cube(spark, sf):
    """Blocks and their volume by objects, attributes, both and overall."""
    v = measures.volumes(mine_blocks(W.nation_priority(spark, sf), params(NP)).blocks)
    return v.cube("n_objs", "n_attrs").agg(F.sum("blocks").alias("blocks"), F.sum(F.col("blocks") * F.col("volume")).alias("volume"))


def topk_blocks(spark, sf):
    """The ten largest blocks."""
    b = mine_blocks(W.nation_priority(spark, sf), params(NP)).blocks.select(_text("objs").alias("objs"), _text("attrs").alias("attrs"), "volume")
    return b.orderBy(F.desc("volume"), "objs", "attrs").limit(10)


def group_shift(spark, sf):
    """Inside blocks of neighbouring nations, the mean of the two urgent priorities less that of the other three."""
    m = W.nation_priority(spark, sf)
    return measures.group_shift(m, _neighbours(m), (0, 1), (2, 3, 4)).select("block_id", F.round("shift", 4).alias("shift"))


def quality_purity(spark, sf):
    """Purity of the quality labels of each source's documents."""
    docs = load(spark, sf, "documents").where("doc_id is not null and source is not null")
    blocks = docs.groupBy(F.col("source").alias("block_id")).agg(F.collect_set(F.col("doc_id").cast("long")).alias("objs"))
    labels = load(spark, sf, "labels").where("quality is not null").select(F.col("doc_id").cast("long").alias("obj"), F.col("quality").alias("label")).distinct()
    return measures.purity(blocks, labels).select("block_id", "label", F.round("purity", 6).alias("purity"))


QUERIES = {
    "bench_rows": _sweep(by_rows, ROWS, "rows"), "cost_counters": cost_counters, "holdout": holdout,
    "outer_recovery": outer_recovery, "cell_scores": cell_scores, "volume_cube": volume_cube, "topk_blocks": topk_blocks, "group_shift": group_shift, "quality_purity": quality_purity,
} | {f"prune_effect_{k}": prune_effect(k) for k in EFFECT}

#: Searches that take minutes or did not end in the time tried; to be called by name.
LONG = {
    "bench_cols": _sweep(by_columns, COLUMNS, "columns"), "sweep_planted_nr": _sensitivity("nr"), "sweep_planted_tol": _sensitivity("tol"),
    "ablate_pruning": ablate_pruning, "bench_baseline": bench_baseline, "array_mine": array_mine,
} | {k: blocks_of(n) for k, n in (("mine_vectors", "vector_dim"), ("mine_ratings", "customer_brand"), ("ratings_mine", "customer_part"))}

#: Planted data, times and Spark's own counters are not in SQL.
ORACLE_SQL = {
    "outer_recovery": f"""WITH RECURSIVE tight AS ({_TIGHT_SQL}), wide AS ({MINED['mine_' + NP]}), t AS (SELECT *, {_LISTS} FROM tight), w AS (SELECT {_LISTS} FROM wide)
      SELECT objs, attrs, EXISTS (SELECT 1 FROM w WHERE list_has_all(w.o, t.o) AND list_has_all(w.a, t.a)) AS recovered FROM t""",
    "cell_scores": f"""WITH tight AS ({_TIGHT_SQL}), wide AS ({MINED['mine_' + NP]}), p AS (SELECT DISTINCT unnest(o) AS o, a FROM (SELECT o, unnest(a) AS a FROM (SELECT {_LISTS} FROM tight))), f AS (SELECT DISTINCT unnest(o) AS o, a FROM (SELECT o, unnest(a) AS a FROM (SELECT {_LISTS} FROM wide))),
      n AS (SELECT (SELECT count(*) FROM p)::DOUBLE AS p, (SELECT count(*) FROM f)::DOUBLE AS f, (SELECT count(*) FROM p JOIN f USING (o, a))::DOUBLE AS b)
      SELECT round(coalesce(b / nullif(f, 0), 0), 9) AS precision, round(coalesce(b / nullif(p, 0), 0), 9) AS recall, round(coalesce(2 * b / nullif(p + f, 0), 0), 9) AS f1, round(coalesce(b / nullif(p + f - b, 0), 0), 9) AS jaccard FROM n""",
    "volume_cube": f"SELECT n_objs, n_attrs, count(*) AS blocks, CAST(sum(n_objs * n_attrs) AS BIGINT) AS volume FROM ({MINED["mine_" + NP]}) GROUP BY CUBE (n_objs, n_attrs) HAVING count(*) > 0",
    "topk_blocks": f"SELECT objs, attrs, CAST(n_objs * n_attrs AS BIGINT) AS volume FROM ({MINED['mine_' + NP]}) ORDER BY volume DESC, objs, attrs LIMIT 10",
    "group_shift": f"WITH {_m(NP)}, {_BLOCK_CELLS} SELECT CAST(block_id AS VARCHAR) AS block_id, round(avg(v) FILTER (attr IN (0, 1)) - avg(v) FILTER (attr IN (2, 3, 4)), 4) AS shift FROM c GROUP BY block_id",
    "quality_purity": """WITH n AS (SELECT source AS block_id, quality AS label, count(*) AS n FROM (SELECT DISTINCT doc_id, source FROM documents) JOIN (SELECT DISTINCT doc_id, quality FROM labels) USING (doc_id) WHERE quality IS NOT NULL AND source IS NOT NULL GROUP BY ALL)
      SELECT block_id, arg_max(label, (n, label)) AS label, round(max(n) / sum(n), 6) AS purity FROM n GROUP BY block_id""",
}
