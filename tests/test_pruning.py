"""Pruning in one task and step by step over tables agree, with every variant."""

import numpy as np
import pytest

from coherence.matrix import CellMatrix
from coherence.mine import mine_blocks
from coherence.operators import prune, runs
from coherence.params import Guards, MineParams


def _sets(a, o):
    left = {(r.x, r.y, r.run, tuple(r.attrs)) for r in a.collect()}
    return left, {(r.a, r.b, r.run, r.obj) for r in o.collect()}


@pytest.mark.parametrize("more", [{}, {"start": "obj_pairs"}, {"sync": "both", "scope": "all"}])
def test_small_and_table_pruning_agree(spark, more):
    rows = np.random.default_rng(11).integers(0, 6, (14, 6)).tolist()
    rows[1][2] = rows[5][0] = None
    m, p = CellMatrix.from_rows(spark, rows), MineParams(1, 3, 3, **more)
    a, o = runs.attr_runs(m, p), runs.run_members(m, p)
    one, two = prune.prune(a, o, p, small=True), prune.prune(a, o, p, small=False)
    assert _sets(*one[:2]) == _sets(*two[:2]) and one[0].count() > 0
    logs = [[(r.round, r.side, r.runs, r.members, r.removed) for r in x[2].collect()] for x in (one, two)]
    assert logs[0] == logs[1] and len(logs[0]) > 3


def test_nested_runs_may_go(spark):
    sets = spark.createDataFrame([(0, 1, r, e) for r, es in ((1, (1, 2, 3)), (2, (1, 2)), (3, (2, 3)), (4, (1, 2, 3)), (5, (3, 4))) for e in es], "a int, b int, run int, e long")
    assert {r.run for r in prune.without_nested(sets, ["a", "b"]).collect()} == {1, 5}
    rows = np.random.default_rng(9).integers(0, 5, (7, 5)).tolist()
    m = CellMatrix.from_rows(spark, rows)
    both = [{(tuple(r.objs), tuple(r.attrs)) for r in mine_blocks(m, MineParams(1, 3, 3, nested=n)).blocks.collect()} for n in ("keep", "drop")]
    assert both[0] == both[1] and both[0]


def test_methods_of_object_runs_agree(spark):
    rows = np.random.default_rng(4).integers(0, 9, (30, 4)).tolist()
    rows[0][0] = rows[7][3] = None
    m, p = CellMatrix.from_rows(spark, rows), MineParams(1, 2, 3)
    found = [(sorted(map(tuple, runs.obj_runs(m, p, h).collect())), sorted(map(tuple, runs.run_members(m, p, h).collect()))) for h in ("kernel", "window", "sharded")]
    assert found[0] == found[1] == found[2] and found[0][0]


def test_hubs_are_split(spark):
    """Every object agrees with every other: with a hub limit of 3 partners each anchor is cut into branches."""
    rows = np.random.default_rng(2).integers(0, 3, (9, 4)).tolist()
    m = CellMatrix.from_rows(spark, rows)
    both = [{(tuple(r.objs), tuple(r.attrs)) for r in mine_blocks(m, MineParams(1, 3, 3, guards=Guards(hub=h))).blocks.collect()} for h in (3, 2000)]
    assert both[0] == both[1] and both[0]
    with pytest.raises(ValueError):
        mine_blocks(m, MineParams(1, 3, 3, guards=Guards(max_group=3)))
