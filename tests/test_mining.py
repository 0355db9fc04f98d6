"""Worked examples, laws and exactness of the miner."""

import numpy as np
import pytest

from coherence import measures
from coherence.functions import score
from coherence.matrix import CellMatrix
from coherence.mine import mine_blocks
from coherence.operators import kernels, lattice, prune, runs
from coherence.params import Guards, MineParams


def found(spark, rows, p):
    return {(tuple(r.objs), tuple(r.attrs)) for r in mine_blocks(CellMatrix.from_rows(spark, rows), p).blocks.collect()}


def truth(rows, tol, nc, nr):
    v = np.array([[kernels.MISSING if e is None else e for e in r] for r in rows], np.int64)
    return {(tuple(sorted(o)), tuple(sorted(t))) for o, t in kernels.mine_exhaustive(v, tol, nc, nr)}


def test_anchor_kernel_equals_exhaustive_on_random_matrices():
    r = np.random.default_rng(1)
    for k in range(300):
        n, m = r.integers(4, 8), r.integers(3, 6)
        v = r.integers(0, 5, (n, m))
        if k % 3 == 0:
            v = np.where(r.random((n, m)) < 0.15, kernels.MISSING, v)
        got = set()
        for x in range(n):
            diff = np.where((v[x] == kernels.MISSING) | (v == kernels.MISSING), kernels.MISSING, v[x] - v)
            near = set(kernels.pair_runs(diff, 1, 3)[0].tolist()) - {x}
            objs = sorted({x} | near)
            got |= {(frozenset(o), frozenset(t)) for o, t in kernels.anchored(x, objs, v[objs], 1, 3, 3)}
        assert got == kernels.mine_exhaustive(v, 1, 3, 3)


@pytest.mark.parametrize("strategy", ["anchor", "closure", "lattice", "exhaustive"])
def test_strategies_agree(spark, strategy):
    rows = np.random.default_rng(7).integers(0, 5, (7, 5)).tolist()
    rows[2][3] = None
    assert found(spark, rows, MineParams(1, 3, 3, strategy=strategy)) == truth(rows, 1, 3, 3)


def test_variants_of_pruning_agree(spark):
    rows = np.random.default_rng(9).integers(0, 5, (7, 5)).tolist()
    want = truth(rows, 1, 3, 3)
    for more in ({"start": "obj_pairs"}, {"sync": "both"}, {"scope": "all"}, {"prune": False}, {"axis": "attributes"}, {"max_rounds": 1}, {"run_method": "window"}):
        assert found(spark, rows, MineParams(1, 3, 3, **more)) == want, more


def test_filter_cleaning_is_not_exact():
    v = np.array([(0, 3, 1), (2, 4, 3), (2, 0, 2), (3, 4, 3), (0, 2, 0)])
    kept = sorted(kernels.filtered(v, 1, 3))
    assert kept == [0, 1, 3, 4] and kernels.spread(v[kept]) > 1
    assert all(kernels.spread(v[sorted(s)]) <= 1 for s in kernels.split(v, 1, 3))


def test_cleaned_hand_down_loses_a_block(spark):
    rows = [(3, 0, 0, 1), (4, 2, 1, 1), (3, 2, 1, 1), (4, 1, 1, 1)]
    block = ((1, 2, 3), (1, 2, 3))
    assert block in found(spark, rows, MineParams(1, 3, 3, strategy="lattice", prune=False))
    assert block not in found(spark, rows, MineParams(1, 3, 3, strategy="lattice", prune=False, carry="cleaned"))


def test_pruning_trace(spark):
    rows = [(7, 4, 6), (5, 3, 6), (7, 4, 7), (1, 1, 3), (7, 1, 8)]
    m, p = CellMatrix.from_rows(spark, rows), MineParams(1, 3, 3)
    a, o = runs.attr_runs(m, p), runs.obj_members(m, runs.obj_runs(m, p))
    assert {(r.x, r.y, tuple(r.attrs)) for r in a.collect()} == {(0, 2, (0, 1, 2)), (1, 2, (0, 1, 2))}
    assert o.select("a", "b", "run").distinct().count() == 4
    a, o, _ = prune.prune(a, o, p)
    assert a.isEmpty() and o.isEmpty()


def test_worked_examples(spark):
    assert found(spark, [(1, 2, 3, 6), (2, 3, 4, 7), (4, 5, 6, 9)], MineParams(0, 3, 3)) == {((0, 1, 2), (0, 1, 2, 3))}
    two = found(spark, [(8, 7, 9, 2, 2, 3), (2, 1, 3, 8, 8, 9)], MineParams(0, 3, 2))
    assert two == {((0, 1), (0, 1, 2)), ((0, 1), (3, 4, 5))}
    runs_meet = [(0, 0, 0, 0, 0, 50), (0, 0, 0, 0, 90, 0), (0, 0, 0, 40, 0, 0)]
    assert found(spark, runs_meet, MineParams(1, 3, 3)) == {((0, 1, 2), (0, 1, 2))}


def test_scaling_becomes_shifting(spark):
    m = CellMatrix.from_rows(spark, [(10, 40, 20, 30), (30, 120, 60, 90), (90, 360, 180, 270)])
    assert mine_blocks(m, MineParams(2, 3, 3)).blocks.isEmpty()
    assert mine_blocks(m.log(), MineParams(2, 3, 3)).blocks.select("n_objs", "n_attrs").collect() == [(3, 4)]


@pytest.mark.parametrize("rows", [[], [(1, 2, 3)], [(1,), (2,), (3,)], [(0, -1, None), (0, -1, 2), (None, None, None)]])
def test_edges(spark, rows):
    assert found(spark, rows, MineParams(0, 3, 3)) == set()


def test_laws():
    r = np.random.default_rng(3)
    v = r.integers(0, 9, (6, 5))
    assert kernels.spread(v) == kernels.spread(v.T)
    assert kernels.spread(v + r.integers(0, 9, (6, 1)) + r.integers(0, 9, (1, 5))) == kernels.spread(v)
    for o, t in kernels.mine_exhaustive(v, 2, 3, 3):
        assert kernels.spread(v[np.ix_(sorted(o), sorted(t))]) <= 2
        assert kernels.spread(v[np.ix_(sorted(o)[:2], sorted(t)[:2])]) <= 2
    assert score.tol_to_residue(6) == 9 and score.residue_to_tol(9) == 6


def test_guards_and_parameters(spark):
    with pytest.raises(ValueError):
        MineParams(-1, 3, 3)
    with pytest.raises(ValueError):
        runs.attr_runs(CellMatrix.from_rows(spark, [(1, 2)] * 9), MineParams(1, 2, 2, guards=Guards(max_pairs=3)))
    with pytest.raises(ValueError):
        CellMatrix(spark.createDataFrame([(0, 0, 1), (0, 0, 2)], "obj long, attr int, v long")).checked()
    assert MineParams.fractions(3, 0.02, 0.01, 100, 3000).min_objs == 30


def test_planted_blocks_are_recovered(spark):
    from coherence.sources.planted import PlantedSource, planted

    m, blocks = planted(spark, 120, 12, 2, 15, 6, seed=3)
    assert planted(spark, 120, 12, 2, 15, 6, seed=3)[0].cells.exceptAll(m.cells).isEmpty()
    out = mine_blocks(m, MineParams(3, 5, 10)).blocks
    got = {r.block_id: r.recovered for r in measures.recovery(blocks, out).collect()}
    assert all(got[r.block_id] for r in blocks.collect() if r.intact)
    assert score.is_block(m.cells, out, 3, 5, 10).where("not ok").isEmpty()
    spark.dataSource.register(PlantedSource)
    assert spark.read.format("planted").options(objects="30", attributes="4").load().count() == 120


def test_covered_blocks(spark):
    b = spark.createDataFrame([([0, 1, 2], [0, 1]), ([0, 1], [0, 1]), ([0, 1], [0, 1, 2])], lattice.BLOCKS)
    assert lattice.drop_covered(b).count() == 2 and lattice.drop_covered(b, "none").count() == 3


def test_stream_equals_batch(spark):
    from coherence.streaming.stream import Remined

    rows = np.random.default_rng(5).integers(0, 4, (6, 4))
    cells = [(i, j, int(v)) for (i, j), v in np.ndenumerate(rows)]
    s = Remined(spark, MineParams(1, 3, 3))
    for part in (cells[:12], cells[12:]):
        s.update(spark.createDataFrame(part, "obj long, attr int, v long"))
    assert {(tuple(r.objs), tuple(r.attrs)) for r in s.blocks.collect()} == truth(rows.tolist(), 1, 3, 3)


def test_plans_stay_distributed(spark, sf):
    from coherence.sources import workloads as W

    m = W.supplier_quarter(spark, sf)
    text = runs.obj_runs(m, MineParams(200, 8, 4))._jdf.queryExecution().toString()
    assert "CartesianProduct" not in text and "Python" not in text


def test_sinks_and_readers(spark, tmp_path):
    from coherence import store
    from coherence.sources.io import read_cells

    m = CellMatrix.from_rows(spark, [(1, 2), (3, None)])
    for fmt in ("csv", "json", "orc", "parquet"):
        m.cells.write.format(fmt).option("header", True).save(f"{tmp_path}/{fmt}")
        assert read_cells(spark, f"{tmp_path}/{fmt}", fmt).count() == 3
    blocks = mine_blocks(CellMatrix.from_rows(spark, [(1, 2, 3)] * 3), MineParams(0, 3, 3)).blocks
    store.write_blocks(blocks, f"{tmp_path}/b")
    store.export_blocks(blocks, f"{tmp_path}/j")
    assert spark.read.parquet(f"{tmp_path}/b").count() == 1 == spark.read.json(f"{tmp_path}/j").count()
