"""The direct search of maximal blocks against the exhaustive miner, and its sizes."""

import random

import numpy as np
import pytest

from coherence import catalog, mine
from coherence.matrix import CellMatrix
from coherence.operators import direct, kernels
from coherence.params import Guards, MineParams


def _sets(found, m):
    return {(frozenset(o), frozenset(a for a in range(m) if bits >> a & 1)) for o, bits in found}


def _search(v, w, p):
    search = direct.Search(v, w, p.tol, p.min_attrs, p.min_objs)
    return [b for x, rows, masks in direct.first_runs(v, np.arange(len(v)), p.tol, p.min_attrs) for b in search.first(x, rows, masks)]


def _blocks(df):
    return {(frozenset(b.objs), frozenset(b.attrs)) for b in df.collect()}


def test_search_equals_exhaustive_miner():
    r = np.random.default_rng(1)
    for _ in range(150):
        n, m, high = (int(r.integers(*x)) for x in ((3, 13), (2, 7), (2, 30)))
        p = MineParams(int(r.integers(0, 8)), int(r.integers(2, 4)), int(r.integers(2, 5)))
        v = r.integers(0, high, (n, m))
        v[r.random((n, m)) < r.choice([0, 0.1, 0.3])] = kernels.MISSING
        got = _search(v, np.ones(n, np.int64), p)
        assert _sets(got, m) == kernels.mine_exhaustive(v, p.tol, p.min_attrs, p.min_objs) and len(got) == len(_sets(got, m))


def test_no_run_is_a_row(spark, monkeypatch):
    """Suppliers by quarters have more members of runs than cells by thousands: none is written or shuffled."""
    for module, name in ((mine.runs, "attr_runs"), (mine.runs, "run_members"), (mine.prune, "prune")):
        monkeypatch.setattr(module, name, lambda *_, **__: pytest.fail("runs as rows"))
    r = random.Random(2)
    rows = [[r.randrange(300) for _ in range(8)] for _ in range(30)]
    m, p = CellMatrix.from_rows(spark, rows), MineParams(100, 5, 3)
    monkeypatch.setitem(catalog.W.MATRICES, "supplier_quarter", lambda *_: m)
    monkeypatch.setitem(catalog.PARAMS, "supplier_quarter", (100, 5, 3))
    got = {(b.objs, b.attrs) for b in catalog.QUERIES["mine_supplier_quarter"](spark, "").collect()}
    text = lambda s: ",".join(map(str, sorted(s)))
    want = kernels.mine_exhaustive(np.array(rows), p.tol, p.min_attrs, p.min_objs)
    assert want and got == {(text(o), text(a)) for o, a in want}


def test_what_tasks_cannot_hold_is_mined_by_runs(spark, monkeypatch):
    r = random.Random(6)
    m = CellMatrix.from_rows(spark, [[r.randrange(40) for _ in range(4)] for _ in range(9)])
    p = MineParams(12, 3, 2)
    want = _blocks(mine.only_blocks(m, p))
    assert want and _blocks(mine.only_blocks(m, MineParams(12, 3, 2, guards=Guards(broadcast_rows=5)))) == want
    monkeypatch.setattr(direct, "CELLS", 10)
    assert direct.blocks(m, p) is None and _blocks(mine.only_blocks(m, p)) == want


def test_days_without_events_and_repeated_users(spark):
    """Rows equal but for a constant are searched once, with all their objects in the blocks; a gap is no value."""
    r = random.Random(8)
    base = [[r.randrange(4) if r.random() < 0.8 else None for _ in range(6)] for _ in range(5)]
    rows = [[None if v is None else v + 7 * k for v in row] for k in range(3) for row in base]
    m, p = CellMatrix.from_rows(spark, rows), MineParams(1, 4, 5)
    assert {tuple(x.objs) for x in direct.rows_once(m, 4).collect()} == {(k, k + 5, k + 10) for k, row in enumerate(base) if sum(v is not None for v in row) >= 4}
    v = np.array([[kernels.MISSING if x is None else x for x in row] for row in rows])
    want = kernels.mine_exhaustive(v, p.tol, p.min_attrs, p.min_objs)
    assert want and _blocks(mine.only_blocks(m, p)) == want


def test_rows_that_count_as_many_objects():
    r = np.random.default_rng(3)
    for _ in range(100):
        n, m = int(r.integers(2, 7)), int(r.integers(3, 6))
        p, w = MineParams(int(r.integers(0, 9)), 3, int(r.integers(2, 6))), r.integers(1, 4, n)
        v, at = r.integers(0, 20, (n, m)), np.repeat(np.arange(n), w)
        v[r.random((n, m)) < 0.1] = kernels.MISSING
        got = {(frozenset(np.flatnonzero(np.isin(at, list(o))).tolist()), a) for o, a in _sets(_search(v, w, p), m)}
        assert got == kernels.mine_exhaustive(v[at], p.tol, p.min_attrs, p.min_objs)


def test_near_copies_are_taken_together(monkeypatch):
    """Many rows that agree on nearly everything: an entry that leaves all attributes spares the subsets of its block."""
    r = np.random.default_rng(5)
    base = r.integers(0, 1000, 6)
    v = np.concatenate([base + r.integers(0, 40, (60, 6)), r.integers(0, 1000, (10, 6))])
    v[:5, 0] += 45
    nodes, plain = [], direct.Search.node
    monkeypatch.setattr(direct.Search, "node", lambda self, *a: nodes.append(1) or plain(self, *a))
    p = MineParams(80, 4, 5)
    assert _sets(_search(v, np.ones(70, np.int64), p), 6) == kernels.mine_exhaustive(v, p.tol, p.min_attrs, p.min_objs) and len(nodes) < 20_000


def test_few_attribute_sets_are_searched_one_by_one(monkeypatch):
    """On one set rows agree or not, so no node passes over values: equal to the exhaustive miner, and to the search of nodes on more rows."""
    r = np.random.default_rng(7)
    assert type(direct.searcher(np.zeros((1, 5), np.int64), np.ones(1, np.int64), 1, 4, 3)) is direct.BySets
    assert type(direct.searcher(np.zeros((1, 30), np.int64), np.ones(1, np.int64), 1, 15, 5)) is direct.Search
    for _ in range(100):
        n, m, high = (int(r.integers(*x)) for x in ((2, 9), (2, 7), (2, 30)))
        p, w = MineParams(int(r.integers(0, 8)), int(r.integers(2, 4)), int(r.integers(2, 5))), r.integers(1, 3, n)
        v, at = r.integers(0, high, (n, m)), np.repeat(np.arange(n), w)
        v[r.random((n, m)) < r.choice([0, 0.1, 0.3])] = kernels.MISSING
        search = direct.BySets(v, w, p.tol, p.min_attrs, p.min_objs)
        found = [b for x, rows, masks in direct.first_runs(v, np.arange(n), p.tol, p.min_attrs) for b in search.first(x, rows, masks)]
        got = {(frozenset(np.flatnonzero(np.isin(at, list(o))).tolist()), a) for o, a in _sets(found, m)}
        assert got == kernels.mine_exhaustive(v[at], p.tol, p.min_attrs, p.min_objs) and len(got) == len(found)
    v, w, p = r.integers(0, 400, (300, 5)), np.ones(300, np.int64), MineParams(60, 4, 3)
    want = _sets(_search(v, w, p), 5)
    monkeypatch.setattr(direct.Search, "node", lambda *_: pytest.fail("a node of entries"))
    search = direct.searcher(v, w, p.tol, p.min_attrs, p.min_objs)
    found = [b for x, rows, masks in direct.first_runs(v, np.arange(300), p.tol, p.min_attrs) for b in search.first(x, rows, masks)]
    assert want and _sets(found, 5) == want and len(found) == len(want)


@pytest.mark.parametrize("kind, high", [(np.int8, 15), (np.int16, 4095), (np.int32, (1 << 28) - 1)])
def test_narrow_values_hold_their_differences(kind, high):
    """Counts of events a day are compared as 8-bit integers: at the edges of every type, with gaps and tolerances beyond it, no block changes."""
    r = np.random.default_rng(9)
    assert kernels.narrow(np.array([[high, -high]])).dtype == kind != kernels.narrow(np.array([[high + 1, 0]])).dtype
    for _ in range(40):
        n, m = int(r.integers(3, 10)), int(r.integers(3, 9))
        p = MineParams(int(r.choice([0, high // 4, high, 4 * high + 3, 1 << 40])), 3, int(r.integers(2, 4)))
        v = r.choice([-high, -high + 1, 0, high // 2, high - 1, high], (n, m))
        v[r.random((n, m)) < r.choice([0, 0.2])] = kernels.MISSING
        v[0, 0] = high
        narrow, want = kernels.narrow(v), kernels.mine_exhaustive(v, p.tol, p.min_attrs, p.min_objs)
        assert narrow.dtype == kind
        for search in (direct.Search, direct.BySets):
            s = search(narrow, np.ones(n, np.int64), p.tol, p.min_attrs, p.min_objs)
            assert _sets([b for x, rows, masks in direct.first_runs(narrow, np.arange(n), p.tol, p.min_attrs) for b in s.first(x, rows, masks)], m) == want


def test_children_of_a_node_are_compared_at_once(monkeypatch):
    """Letters of documents make nodes of a few entries by the thousands: one comparison serves all children of a node, in slices where they are many."""
    r = np.random.default_rng(12)
    v = r.integers(0, 300, (1, 12)) + r.integers(0, 30, (18, 12)) + np.where(r.random((18, 12)) < 0.2, r.integers(0, 200, (18, 12)), 0)
    v[r.random(v.shape) < 0.05] = kernels.MISSING
    p, w = MineParams(35, 5, 3), np.ones(18, np.int64)
    want = kernels.mine_exhaustive(v, p.tol, p.min_attrs, p.min_objs)
    calls = {"parts": 0, "node": 0}
    for name, plain in [(n, getattr(direct.Search, n)) for n in calls]:
        monkeypatch.setattr(direct.Search, name, lambda self, *a, n=name, f=plain: calls.update({n: calls[n] + 1}) or f(self, *a))
    assert len(want) > 50 and _sets(_search(v, w, p), 12) == want and calls["parts"] < calls["node"] / 2
    for few in (1, 20):
        monkeypatch.setattr(direct, "CHILDREN", few)
        monkeypatch.setattr(direct, "PIVOTS", few)
        assert _sets(_search(v, w, p), 12) == want
