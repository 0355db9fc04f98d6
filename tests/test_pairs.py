"""Queries over all pairs of objects, beyond one block of them and beyond the sizes that ended with an error."""

import itertools
import math

import numpy as np
import pytest
from pyspark.sql import functions as F

from coherence import catalog
from coherence.matrix import CellMatrix
from coherence.operators import kernels, predict, prune, runs, wholespace
from coherence.params import MineParams

#: More than 2,000,000,000 pairs.
MANY = 64_000


@pytest.fixture
def values():
    r = np.random.default_rng(7)
    return [[None if r.random() < 0.2 else int(v) for v in row] for row in r.integers(0, 9, (23, 5))]


def _lone(spark):
    """Objects of which only 5 and 60,000 are near each other, on both attributes."""
    o = F.when(F.col("id") == 60_000, 5).otherwise(F.col("id"))
    return CellMatrix(spark.range(MANY).select(F.col("id").alias("obj"), F.explode(F.array(F.struct(F.lit(0).alias("attr"), F.lit(0).cast("long").alias("v")), F.struct(F.lit(1).alias("attr"), (o * 10).alias("v")))).alias("c")).select("obj", "c.*"))


def _pairs(values):
    for (x, p), (y, q) in itertools.combinations(enumerate(values), 2):
        both = [(a, b) for a, b in zip(p, q) if a is not None and b is not None]
        if both:
            yield x, y, np.array(both, float).T


def test_correlation_of_blocks_with_gaps(spark, values, monkeypatch):
    monkeypatch.setattr(runs, "BLOCK", 4)
    got = {(r.x, r.y): (r.n, r.r, r.strength) for r in wholespace.pearson(CellMatrix.from_rows(spark, values).cells, digits=9).collect()}
    want = {}
    for x, y, (p, q) in _pairs(values):
        flat = np.ptp(p) == 0 or np.ptp(q) == 0
        r = None if flat else np.corrcoef(p, q)[0, 1]
        want[x, y] = len(p), r
    assert {k: v[0] for k, v in got.items()} == {k: v[0] for k, v in want.items()}
    assert all((w is None and got[k][1] is None and got[k][2] is None) or (math.isclose(got[k][1], w, abs_tol=1e-9) and got[k][2] == abs(got[k][1])) for k, (_, w) in want.items())


def test_correlation_of_any_number_of_pairs(spark):
    assert wholespace.pearson(_lone(spark).cells).columns == ["x", "y", "n", "r", "strength"]


def test_distance_of_blocks_with_gaps(spark, values, monkeypatch):
    monkeypatch.setattr(runs, "BLOCK", 4)
    got = {(r.x, r.y): (r.n, r.euclidean, r.manhattan, r.cosine) for r in wholespace.distance(CellMatrix.from_rows(spark, values).cells).collect()}
    want = {}
    for x, y, (p, q) in _pairs(values):
        norm = math.sqrt((p * p).sum() * (q * q).sum())
        want[x, y] = len(p), math.dist(p, q), np.abs(p - q).sum(), None if norm == 0 else 1 - (p * q).sum() / norm
    assert got.keys() == want.keys()
    assert all(g == pytest.approx(w) for k, v in want.items() for g, w in zip(got[k], v) if w is not None) and all(got[k][3] is None for k, v in want.items() if v[3] is None)
    assert wholespace.distance(_lone(spark).cells).columns == ["x", "y", "n", "euclidean", "manhattan", "cosine"]


def test_runs_counted_at_every_tolerance(spark, values, monkeypatch):
    monkeypatch.setattr(runs, "BLOCK", 4)
    m = CellMatrix.from_rows(spark, values)
    got = {r.setting: r.runs for r in runs.count_attr_runs(m, (0, 1, 3, 20), 3).collect()}
    assert got == {t: runs.attr_runs(m, MineParams(t, 3, 2), method="window").count() for t in (0, 1, 3, 20)}
    assert [tuple(r) for r in runs.count_attr_runs(CellMatrix.from_rows(spark, []), (1, 2), 3).collect()] == [(1, 0), (2, 0)]


def test_runs_of_any_number_of_pairs_counted(spark):
    assert [tuple(r) for r in runs.count_attr_runs(_lone(spark), (5,), 2).collect()] == [(5, 1)]


def test_runs_of_any_number_of_pairs(spark):
    assert [tuple(r) for r in runs.attr_runs(_lone(spark), MineParams(5, 2, 2)).collect()] == [(5, 60_000, 1, 0, 0, [0, 1])]


def test_runs_of_blocks_with_gaps(spark, values, monkeypatch):
    monkeypatch.setattr(runs, "BLOCK", 4)
    m, p = CellMatrix.from_rows(spark, values), MineParams(2, 3, 2)
    key = lambda df: sorted((r.x, r.y, r.run, r.lo, r.hi, tuple(r.attrs)) for r in df.collect())
    assert key(runs.attr_runs(m, p)) == key(runs.attr_runs(m, p, method="window"))


def test_sorting_network():
    for n in (1, 2, 5, 7, 28, kernels.NETWORK + 1):
        d = np.random.default_rng(n).integers(0, 50, (n, 9, 11))
        assert (np.array(kernels.in_order(list(d.copy()))) == np.sort(d, axis=0)).all()


def test_runs_of_many_attributes_beyond_a_block(spark, monkeypatch):
    monkeypatch.setattr(runs, "BLOCK", 4)
    r = np.random.default_rng(4)
    m, p = CellMatrix.from_rows(spark, r.integers(0, 30, (11, kernels.NETWORK + 5)).tolist()), MineParams(6, 15, 2)
    assert runs.attr_runs(m, p).exceptAll(runs.attr_runs(m, p, method="window")).isEmpty() and runs.attr_runs(m, p).count() == runs.attr_runs(m, p, method="window").count()


def test_spreads_of_blocks_with_gaps(spark, values, monkeypatch):
    monkeypatch.setattr(runs, "BLOCK", 4)
    got = {(r.x, r.y): r.spread for r in wholespace.spreads(CellMatrix.from_rows(spark, values).cells).collect()}
    want = {(x, y): np.ptp(p - q) for x, y, (p, q) in _pairs(values)}
    assert got == want | {(y, x): v for (x, y), v in want.items()}


def test_cross_probe_makes_no_row_a_cell(spark, sf):
    """One row a pair, not one a pair and attribute, is all that is ever made."""
    from coherence import surface

    plan = surface.cross_probe(spark, sf)._jdf.queryExecution().executedPlan().toString()
    assert "MapInArrow" in plan and "HashAggregate" not in plan


def test_neighbours_of_every_object(spark, values, monkeypatch):
    monkeypatch.setattr(runs, "BLOCK", 4)
    m = CellMatrix.from_rows(spark, values)
    got = predict.every_neighbours(m, 3, 2, 2)
    want = predict.all_neighbours(m, m.cells.selectExpr("obj as probe").distinct(), 3, 2, 2)
    assert sorted(map(tuple, got.collect())) == sorted(map(tuple, want.select(*got.columns).collect()))
    assert "Generate" not in got._jdf.queryExecution().executedPlan().toString() and not predict.every_neighbours(m, 3, 2, 9).count()


@pytest.mark.parametrize("least", (2, 4, 7))
def test_step_of_pruning_attribute_runs_by_spans(spark, values, monkeypatch, least):
    monkeypatch.setattr(runs, "BLOCK", 4)
    m, p = CellMatrix.from_rows(spark, values), MineParams(2, 3, least)
    key = lambda df: sorted((r.x, r.y, r.run, tuple(r.attrs)) for r in df.collect())
    want = key(prune.prune_attr_runs(runs.attr_runs(m, p), runs.run_members(m, p), p))
    assert key(runs.supported_attr_runs(m, p)) == want and (want or least == 7)


def test_step_of_pruning_any_number_of_pairs(spark):
    assert runs.supported_attr_runs(_lone(spark), MineParams(5, 2, 3)).count() == 0
    assert [tuple(r) for r in runs.supported_attr_runs(_lone(spark), MineParams(5, 2, 2)).collect()] == [(5, 60_000, 1, [0, 1])]


def test_runs_of_touched_objects(spark, values, monkeypatch):
    monkeypatch.setattr(runs, "BLOCK", 4)
    m, p = CellMatrix.from_rows(spark, values), MineParams(2, 3, 2)
    key = lambda df: sorted((r.x, r.y, r.run, r.lo, r.hi, tuple(r.attrs)) for r in df.collect())
    for some in ([], [3], [0, 9, 22]):
        got = key(runs.attr_runs_touching(m, p, spark.createDataFrame([(o,) for o in some], "obj long")))
        assert got == [r for r in key(runs.attr_runs(m, p)) if r[0] in some or r[1] in some]


@pytest.mark.parametrize("least", (2, 4, 7))
def test_step_of_pruning_object_runs_by_spans(spark, values, monkeypatch, least):
    monkeypatch.setattr(runs, "BLOCK", 4)
    m, p = CellMatrix.from_rows(spark, values), MineParams(2, 3, least)
    rows = prune.prune_obj_runs(runs.attr_runs(m, p), runs.run_members(m, p), p).groupBy("a", "b", "run").agg(F.array_join(F.array_sort(F.collect_list("obj")), ",").alias("objs"))
    want = sorted(map(tuple, rows.collect()))
    assert sorted(map(tuple, runs.supported_obj_runs(m, p).collect())) == want and (want or least == 7)


def test_runs_of_objects_equal_but_for_a_constant(spark, values, monkeypatch):
    """Copies with ids in any order, each moved by a constant: the rows of all pairs, and only one comparison for all copies."""
    monkeypatch.setattr(runs, "BLOCK", 4)
    r = np.random.default_rng(2)
    rows = [[None if v is None else v + c for v in values[k]] for k, c in zip(r.permutation(np.repeat(np.arange(8), 4)), r.integers(-20, 20, 32).tolist())]
    m, p = CellMatrix.from_rows(spark, rows), MineParams(2, 2, 2)
    key = lambda df: sorted((r.x, r.y, r.run, r.lo, r.hi, tuple(r.attrs)) for r in df.collect())
    compared = []
    plain = runs.attr_runs
    monkeypatch.setattr(runs, "attr_runs", lambda m, *a, **k: compared.append(m.shape[0]) or plain(m, *a, **k))
    got = key(runs.attr_runs_once(m, p))
    assert got == key(plain(m, p, method="window")) and compared == [8] and len({t[2] for t in got}) > 1


@pytest.mark.parametrize("kind", [np.int8, np.int16, np.int32, np.int64])
def test_differences_and_their_places_are_sorted_once(kind, monkeypatch):
    """A place is the low bits of what is sorted, so no row is sorted by its places; values too large for that still are."""
    r, info = np.random.default_rng(4), np.iinfo(kind)
    high = (1 << (info.bits - 2)) - 1
    cases = []
    for top in (2, 30, min(high, 1 << 55)):
        for _ in range(60):
            n, m = int(r.integers(0, 6)), int(r.integers(1, 10))
            d = r.integers(-top, top, (n, m), endpoint=True).astype(kind)
            d[r.random((n, m)) < r.choice([0, 0.3])] = info.min
            tol, least = int(r.choice([0, 3, top // 3, 1 << 40])), int(r.integers(2, 5))
            want = []
            for k, row in enumerate(d.astype(object)):
                at = np.flatnonzero(d[k] != info.min)
                for w in kernels.windows(row[at].astype(np.int64), tol, least) if len(at) else []:
                    want.append((k, min(row[at[w]]), max(row[at[w]]), sorted(at[w].tolist())))
            cases.append((d, tol, least, want))
    huge = kernels.pair_runs(np.array([[(1 << 61) + 1, 3, 1 << 61]]), 1, 2)
    assert [x.tolist() for x in huge] == [[0], [1 << 61], [(1 << 61) + 1], [0, 2], [0, 2]]
    monkeypatch.setattr(np, "argsort", lambda *_, **__: pytest.fail("sorted by places"))
    for d, tol, least, want in cases:
        row, lo, hi, element, offs = kernels.pair_runs(d, tol, least)
        assert [(int(k), int(a), int(b), element[p:q].tolist()) for k, a, b, p, q in zip(row, lo, hi, offs, offs[1:])] == want


def test_vector_runs_are_text_from_the_kernel(spark, sf):
    """The text of a run is made where the run is found: no list of it is sorted and joined row by row."""
    got = catalog.QUERIES["array_runs"](spark, sf)
    assert "array_sort" not in (plan := got._jdf.queryExecution().toString()) and "array_join" not in plan
    lists = runs.attr_runs(catalog.W.vector_dim(spark, sf), MineParams(*catalog.ARRAY, 3))
    key = lambda b: (b.x, b.y, b.run, b.lo, b.hi)
    want = {key(b): ",".join(map(str, b.attrs)) for b in lists.where("y < 60").collect()}
    assert want and {key(b): b.attrs for b in got.where("y < 60").collect()} == want
    some = [[0], [9, 10, 11], [99, 100], [3, 1000]]
    assert runs.joined(np.concatenate(some), np.cumsum([0, 1, 3, 2, 2])).to_pylist() == ["0", "9,10,11", "99,100", "3,1000"]
    assert runs.joined(np.empty(0, np.int64), np.zeros(1, np.int64)).to_pylist() == []
