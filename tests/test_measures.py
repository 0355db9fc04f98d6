"""Measures, baselines, experiments on small planted data, and streams of several files."""

import math

import numpy as np
import pytest
from pyspark.sql import functions as F

from coherence import experiments, measures, store
from coherence.matrix import CellMatrix
from coherence.operators import griddense, wholespace
from coherence.params import MineParams
from coherence.sources.planted import planted
from coherence.streaming import stream

BLOCK = "block_id string, objs array<long>, attrs array<int>"


def test_growth_and_timing():
    assert abs(measures.growth([1, 2, 4], [3, 12, 48]) - 2) < 1e-9
    made = []
    assert len(measures.timed(made.append, 3)["each"]) == 3 and made == [0, 1, 2]


def test_cell_scores_and_group_shift(spark):
    a = spark.createDataFrame([("a", [0, 1, 2], [0, 1])], BLOCK)
    b = spark.createDataFrame([("b", [1, 2, 3, 4], [0, 1]), ("c", [1], [1, 2])], BLOCK)
    s = measures.cell_scores(a, b).first()
    assert (s.precision, s.recall, s.f1, s.jaccard) == (4 / 9, 4 / 6, 8 / 15, 4 / 11)
    none = measures.cell_scores(a.limit(0), b.limit(0)).first()
    assert none.f1 == 0 == none.jaccard
    m = CellMatrix.from_rows(spark, [(3, 3, 4, 5), (1, 1, 2, 3)])
    assert measures.group_shift(m, spark.createDataFrame([("a", [0, 1], [0, 1, 2, 3])], BLOCK), (2, 3), (0, 1)).first().shift == 1.5


def test_holdout_of_an_exact_block(spark):
    m = CellMatrix.from_rows(spark, [[7 * j % 11 + 3 * i for j in range(8)] for i in range(8)])
    r = measures.holdout(m, MineParams(0, 3, 3), 0.1).first()
    assert r.cells > 0 and r.predicted > 0 and r.mae == 0 == r.rmse


def test_counters(spark):
    c = measures.counters(spark, lambda: spark.range(1000).groupBy(F.col("id") % 7).count().collect())
    assert c["tasks"] >= 2 and c["shuffle_bytes"] > 0 and c["failed_tasks"] == 0


def test_pair_baselines_with_missing_cells(spark):
    v = np.random.default_rng(8).integers(-5, 9, (12, 5)).astype(object)
    v[0][1] = v[4][4] = None
    v[7] = [2, 2, 2, 2, 2]
    m = CellMatrix.from_rows(spark, v.tolist())
    r = {(x.x, x.y): x for x in wholespace.pearson(m.cells).collect()}
    d = {(x.x, x.y): x for x in wholespace.distance(m.cells).collect()}
    for i in range(12):
        for j in range(i + 1, 12):
            both = [(a, b) for a, b in zip(v[i], v[j]) if a is not None and b is not None]
            p, q = (np.array(z, float) for z in zip(*both))
            assert r[i, j].n == len(both) == d[i, j].n and abs(d[i, j].euclidean - math.dist(p, q)) < 1e-9 and d[i, j].manhattan == abs(p - q).sum()
            assert r[i, j].r is None if 7 in (i, j) else abs(r[i, j].r - np.corrcoef(p, q)[0, 1]) < 1e-9


def test_grid_clusters_and_boxes(spark):
    rows = [(o, 0, b) for o, b in enumerate((0, 0, 1, 1, 3, 3))] + [(o, 1, 2) for o in range(6)]
    bins = spark.createDataFrame(rows, "obj long, col int, bin int")
    units, done = griddense.dense_units(bins, 0.3, 6)
    joined = griddense.connected(units)
    one = {tuple(c.bin for c in r.unit): r.cluster for r in joined.where("dim = 1 and unit[0].col = 0").collect()}
    assert done and set(one) == {(0,), (1,), (3,)} and one[0,] == one[1,] != one[3,]
    box = {tuple((c.col, c.lo, c.hi) for c in r.box) for r in griddense.boxes(joined).collect()}
    assert ((0, 0, 1), (1, 2, 2)) in box and ((0, 3, 3),) in box


def test_planted_experiment(spark):
    f = experiments.mined(spark, planted(spark, 150, 14, 3, 15, 6, seed=3), MineParams(3, 5, 10))
    assert f["recovered"] == f["intact"] > 0 and f["blocks"] >= f["intact"] and f["attr_runs"][0] >= f["attr_runs"][-1] > 0
    q = experiments._sweep(lambda s, n: experiments.by_rows(s, n), (60, 120), "rows")(spark, None)
    assert [r.rows for r in q.orderBy("rows").collect()] == [60, 120] and q.first().growth is not None


@pytest.fixture(scope="module")
def arrived(spark, sf):
    return stream.arrivals(spark.read.parquet(f"{sf}/events.parquet"), 3)


def test_updates_over_several_batches(spark, sf, arrived):
    """A key that the last batch leaves alone keeps its row."""
    events = spark.read.parquet(f"{sf}/events.parquet")
    means = stream.drained(stream.cell_means(stream.events(spark, arrived, glob="*.parquet", files=1)), "state", "update", ["obj", "event_type"])
    want = events.groupBy(F.col("user_id").alias("obj"), "event_type").agg(F.count("*").alias("n"), F.sum(F.round(F.col("value") * 100).cast("long")).alias("total"))
    assert means.count() == want.count() and want.exceptAll(means).isEmpty()
    whole = stream.drained(stream.sliding(stream.events(spark, arrived, glob="*.parquet", files=1)), "sliding", "complete")
    assert whole.agg(F.sum("n")).first()[0] == 2 * events.count()


def test_remined_stream_equals_batch(spark, arrived):
    from coherence.mine import mine_blocks

    events = spark.read.parquet(arrived)
    types = sorted(r.event_type for r in events.select("event_type").distinct().collect())
    p = MineParams(20_000, 3, 3)
    s = stream.remined(stream.events(spark, arrived, glob="*.parquet", files=1), p, types)
    n = s.cells.count()
    s.update(s.cells, 0)  # a batch that comes again
    assert s.cells.count() == n and s.epoch == 2
    whole = mine_blocks(CellMatrix(s.cells), p).blocks
    assert {(tuple(r.objs), tuple(r.attrs)) for r in s.blocks.collect()} == {(tuple(r.objs), tuple(r.attrs)) for r in whole.collect()}


def test_cluster_without_shared_folder():
    class Context:
        master = "yarn"

        def getCheckpointDir(self):
            return None

    class Session:
        sparkContext = Context()
        conf = {}

    with pytest.raises(ValueError):
        store.shared_root(Session())
