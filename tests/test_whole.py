"""Queries over whole tables: no object, position, turn or dimension is left out."""

import random

import numpy as np
import pytest
from pyspark.sql import functions as F

import __spark_entry__ as entry
from coherence import catalog
from coherence.matrix import CellMatrix
from coherence.mine import mine_blocks
from coherence.operators import griddense, predict, residue
from coherence.sources import workloads as W
from coherence.sources.io import load


def test_no_id_is_left_out(spark, sf):
    q = entry.queries()
    vectors = load(spark, sf, "embeddings")
    assert q["array_source"](spark, sf).count() == vectors.agg(F.sum(F.size("embedding"))).first()[0]
    turns = load(spark, sf, "conversations").select("conv_id", "turn").distinct()
    assert turns.exceptAll(q["turn_lengths"](spark, sf).select("conv_id", "turn")).isEmpty()
    n = W.nation_year(spark, sf).cells.select("obj").distinct().count()
    assert q["sort_diffs"](spark, sf).select("x", "y").distinct().count() == n * (n - 1) // 2
    assert q["udtf_runs"](spark, sf).exceptAll(q["attr_runs_nation_year"](spark, sf)).isEmpty()
    assert q["udtf_runs"](spark, sf).count() == q["attr_runs_nation_year"](spark, sf).count()
    used = q["array_runs"](spark, sf).select(F.explode(F.split("attrs", ",")).alias("a")).distinct().count()
    assert used == vectors.agg(F.max(F.size("embedding"))).first()[0]


def test_grid_reaches_every_level(spark):
    """Objects 0..5 are coherent on all five attributes (ten difference columns)."""
    r = random.Random(3)
    base = [r.randrange(1000) for _ in range(5)]
    rows = [[v + 50 * i for v in base] for i in range(6)] + [[r.randrange(5000) for _ in range(5)] for _ in range(6)]
    m = CellMatrix.from_rows(spark, rows)
    found = [(b.objs, b.attrs) for b in griddense.cluster(m, 40, 0.5)[1].collect()]
    assert any(set(range(6)) <= set(o) and a == [0, 1, 2, 3, 4] for o, a in found) and {3, 4, 5} == {len(a) for _, a in found}
    bins = griddense.binned(griddense.pair_columns(m), 40)
    with pytest.raises(ValueError):
        griddense.dense_units(bins, 0.5, 12, 2, guard=1)
    assert griddense.dense_units(bins, 0.1, 70, 1)[0].agg(F.min("n")).first()[0] >= 7


def test_every_row_is_a_probe(spark):
    r = random.Random(5)
    m = CellMatrix.from_rows(spark, [[r.randrange(2000) for _ in range(5)] for _ in range(12)])
    probes = m.cells.select(F.col("obj").alias("probe")).distinct()
    got = predict.all_neighbours(m, probes, 4, 500, 2)
    for probe in range(0, 12, 4):
        assert got.where(F.col("probe") == probe).drop("probe").exceptAll(predict.pattern_neighbours(m, probe, 4, 500, 2)).isEmpty()
    assert got.where('probe % 4 = 0').count() == sum(predict.pattern_neighbours(m, probe, 4, 500, 2).count() for probe in range(0, 12, 4))


def _direct_biclusters(v, h, noise):
    """Single deletions, then columns and rows that fit, then masking, on a whole numpy matrix."""
    out = []

    def squares(x):
        return (x - x.mean(1, keepdims=True) - x.mean(0) + x.mean()) ** 2

    for mask in noise:
        o, a = list(range(v.shape[0])), list(range(v.shape[1]))
        while (s := squares(v[np.ix_(o, a)])).mean() > h and (len(o) > 2 or len(a) > 2):
            rows, cols = s.mean(1), s.mean(0)
            if (rows.max() >= cols.max() and len(o) > 2) or len(a) <= 2:
                o.pop(int(rows.argmax()))
            else:
                a.pop(int(cols.argmax()))
        for axis in (1, 0):
            x = v[np.ix_(o, a)]
            level = squares(x).mean() + 1e-9
            if axis:
                w = v[o]
                a = sorted({*a, *np.flatnonzero(((w - x.mean(1, keepdims=True) - w.mean(0) + x.mean()) ** 2).mean(0) <= level).tolist()})
            else:
                w = v[:, a]
                o = sorted({*o, *np.flatnonzero(((w - x.mean(0) - w.mean(1, keepdims=True) + x.mean()) ** 2).mean(1) <= level).tolist()})
        out.append((o, a, round(float(squares(v[np.ix_(o, a)]).mean()), 6)))
        v = v.copy()
        v[np.ix_(o, a)] = mask[np.ix_(o, a)]
    return out


def test_biclusters_round_by_round(spark):
    r = random.Random(9)
    rows = [[r.randrange(1000) for _ in range(4)] for _ in range(6)]
    m, v = CellMatrix.from_rows(spark, rows), np.array(rows, float)
    noise = []
    for k in range(2):
        mask = np.zeros(v.shape)
        for x in m.cells.select("obj", "attr", F.pmod(F.xxhash64(F.lit(0), F.lit(k), "obj", "attr"), F.lit(int(v.max() - v.min()) + 1)).alias("z")).collect():
            mask[x.obj, x.attr] = v.min() + x.z
        noise.append(mask)
    got = [(b.objs, b.attrs, round(b.residue, 6)) for b in residue.find_biclusters(m, 4000.0, 2).orderBy("block_id").collect()]
    assert got == _direct_biclusters(v, 4000.0, noise) and catalog.BICLUSTERS > 1


def test_whole_matrices_are_mined(spark, sf):
    """The miner with the settings of a whole matrix equals the exhaustive one on a small fixture."""
    queries = entry.queries()
    assert set(catalog.WHOLE) <= set(queries)
    r = random.Random(4)
    base = [r.randrange(1000) for _ in range(5)]
    rows = [[v + 7 * i for v in base] if i < 4 else [r.randrange(1500) for _ in range(5)] for i in range(7)]
    m, p = CellMatrix.from_rows(spark, rows), catalog.params("host_tag")
    both = [{(tuple(sorted(b.objs)), tuple(sorted(b.attrs))) for b in mine_blocks(m, q).blocks.collect()} for q in (p, catalog.params("host_tag", strategy="exhaustive"))]
    assert both[0] == both[1] and both[0]
