"""Maximal blocks straight from the values: equal rows once, and a search over objects that keeps attribute sets as bits."""

from __future__ import annotations

import itertools
import math

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .. import store
from ..matrix import CellMatrix
from ..params import MineParams
from . import kernels, runs

#: Attributes that a set of bits holds; cells of different rows that every task may hold; tasks a core; members of blocks in one batch of output.
WIDTH, CELLS, TASKS, HELD = 62, 8_000_000, 8, 500_000


def rows_once(matrix: CellMatrix, least: int) -> DataFrame:
    """``(vals, objs)``: rows of ``least`` values or more that are equal but for a constant, once, with the objects that have them.

    Any block that holds one of these objects can be joined by the others, so a maximal block holds all of them or none.
    """
    first = F.filter("vals", lambda v: v.isNotNull())
    have = matrix.wide(matrix.shape[1]).where(F.size(first) >= least)
    return have.select("obj", F.transform("vals", lambda v: v - first[0]).alias("vals")).groupBy("vals").agg(F.array_sort(F.collect_list("obj")).alias("objs"))


def blocks(matrix: CellMatrix, params: MineParams) -> DataFrame | None:
    """``(objs, attrs)`` of all maximal blocks; None where the rows are too wide or too many for every task to hold.

    Pruning would only save pairs that have no block: here a pair costs one comparison of bits, and no run is ever a row.
    A task compares its first rows with all others, and searches the blocks of one first row after the other.
    """
    matrix = CellMatrix(store.cut(matrix.cells, "cells"), matrix.scale)
    n, m, _ = matrix.shape
    if m > WIDTH or n > params.guards.broadcast_rows:
        return None
    once = store.cut(rows_once(matrix, params.min_attrs), "rows-once")
    many = once.count()
    if many * m > CELLS:
        return None
    tol, nc, nr = params.tol, params.min_attrs, params.min_objs
    spark = matrix.cells.sparkSession
    parts = max(1, min(many, TASKS * int(spark.sparkContext.defaultParallelism)))
    # One row, of a checked size.
    whole = once.agg(F.array_sort(F.collect_list(F.struct("objs", "vals"))).alias("rows")).select("rows.objs", "rows.vals")

    def run(batches):
        for batch in batches:
            for r in range(batch.num_rows):
                lists = batch["objs"][r].values
                flat = batch["vals"][r].values.flatten().fill_null(kernels.MISSING).to_numpy(zero_copy_only=False)
                yield from searched(batch["id"][r].as_py(), lists, kernels.narrow(flat.reshape(len(lists), -1)))

    def searched(part, lists, values):
        offs, objs = lists.offsets.to_numpy() - lists.offsets[0].as_py(), lists.flatten().to_numpy()
        search = searcher(values, np.diff(offs), tol, nc, nr)
        found, held = [], 0
        for x, rows, masks in first_runs(values, np.arange(part, len(values), parts), tol, nc):
            for members, bits in search.first(x, rows, masks):
                found.append((np.sort(np.concatenate([objs[offs[k] : offs[k + 1]] for k in members])), np.flatnonzero(search.powers & bits)))
                held += len(found[-1][0]) + len(found[-1][1])
                if held > HELD:
                    yield _batch(found)
                    found, held = [], 0
        if found:
            yield _batch(found)

    return spark.range(0, parts, 1, parts).crossJoin(F.broadcast(whole)).mapInArrow(run, "objs array<long>, attrs array<int>")


def _batch(found):
    lists = [pa.ListArray.from_arrays(pa.array(np.cumsum([0] + [len(b[k]) for b in found]).astype(np.int32)), pa.array(np.concatenate([b[k] for b in found]).astype(kind))) for k, kind in ((0, np.int64), (1, np.int32))]
    return pa.record_batch(lists, names=["objs", "attrs"])


#: First rows compared with all others at a time; second rows whose partners are counted at a time.
FIRST, TOGETHER = 64, 128


def first_runs(values: np.ndarray, chosen: np.ndarray, tol: int, least: int):
    """``(x, rows, bits)`` for every chosen x: the other rows that have runs with it, ascending, and the attributes of each run."""
    ids = np.arange(len(values))
    columns = np.ascontiguousarray(values.T)
    for lo in range(0, len(chosen), FIRST):
        some = chosen[lo : lo + FIRST]
        p, q, masks = [np.empty(0, np.int64)], [np.empty(0, np.int64)], [np.empty(0, np.int64)]
        for i, j in runs.Pairs(some, ids, np.ascontiguousarray(columns[:, some]), columns, False).near(tol, least):
            i, j = i[some[i] != j], j[some[i] != j]
            if len(i):
                row, _, _, element, offs = kernels.pair_runs(kernels.difference(values[some[i]], values[j]), tol, least)
                p.append(i[row])
                q.append(j[row])
                masks.append(bits_of(element, offs))
        p, q, masks = map(np.concatenate, (p, q, masks))
        order = np.lexsort((q, p))
        p, q, masks = p[order], q[order], masks[order]
        at = np.searchsorted(p, np.arange(len(some) + 1))
        for k, x in enumerate(some.tolist()):
            yield x, q[at[k] : at[k + 1]], masks[at[k] : at[k + 1]]


def bits_of(element: np.ndarray, offs: np.ndarray) -> np.ndarray:
    """Sets of attributes, given one after the other, as bits."""
    return np.bitwise_or.reduceat(np.int64(1) << element.astype(np.int64), offs[:-1]) if len(offs) > 1 else np.empty(0, np.int64)


def fresh(*keys: np.ndarray) -> np.ndarray:
    """Places whose keys are not all as just before."""
    out = np.ones(len(keys[0]), bool)
    out[1:] = False
    for a in keys:
        out[1:] |= a[1:] != a[:-1]
    return out


#: Entries of children, or of pivots, that are worked on together.
CHILDREN, PIVOTS = 200_000, 4_096


class Search:
    """Maximal blocks of weighted rows whose first row is a given one.

    ``values`` are rows x attributes (the least value of its type for none).  A node is a set of rows with an attribute set they
    are coherent on; its entries are the rows that could join, each with a largest part of those attributes it would leave.  Rows
    that were branched on before, and rows before the first, stay as entries that only tell what is not maximal.  An entry that
    leaves all attributes is a pivot: a block without it holds a row that disagrees with it.
    """

    def __init__(self, values: np.ndarray, weight: np.ndarray, tol: int, min_attrs: int, min_objs: int):
        self.v, self.w, self.tol, self.nc, self.nr = values, weight, tol, min_attrs, min_objs
        self.m = values.shape[1]
        self.columns = np.ascontiguousarray(values.T)
        self.none, self.far = np.iinfo(values.dtype).min, values.dtype.type(1 << (8 * values.dtype.itemsize - 2))
        self.powers = np.int64(1) << np.arange(self.m, dtype=np.int64)

    def apart(self, y: np.ndarray, rows: np.ndarray, masks: np.ndarray):
        """``(d, have, spread)``: differences of rows from the rows y, attributes x rows, whether the masks hold them, and their spread on the masks."""
        have = (masks & self.powers[:, None]) != 0
        d = self.columns.take(rows, axis=1) - self.columns.take(y, axis=1)
        return d, have, np.where(have, d, -self.far).max(0) - np.where(have, d, self.far).min(0)

    def parts(self, y: np.ndarray, rows: np.ndarray, masks: np.ndarray):
        """``(place, mask)``: the largest parts of every mask on which its row agrees with y."""
        d, have, spread = self.apart(y, rows, masks)
        whole = spread <= self.tol
        rest = np.flatnonzero(~whole & (np.bitwise_count(masks) > self.nc))
        place, found = np.flatnonzero(whole), masks[whole]
        if len(rest):
            row, _, _, element, offs = kernels.pair_runs(np.ascontiguousarray(np.where(have[:, rest], d[:, rest], self.none).T), self.tol, self.nc)
            if len(row):
                place, found = np.concatenate([place, rest[row]]), np.concatenate([found, bits_of(element, offs)])
                order = np.argsort(place, kind="stable")
                place, found = place[order], found[order]
        return place, found

    def agree(self, pivots: np.ndarray, rows: np.ndarray, masks: np.ndarray):
        """Whether rows agree with some of them on their masks, pivots x rows, a few pivots at a time."""
        have, v = ((masks & self.powers[:, None]) != 0)[:, None], self.columns.take(rows, axis=1)
        step = max(1, PIVOTS // len(rows))
        for lo in range(0, len(pivots), step):
            p = pivots[lo : lo + step]
            d = v[:, None] - v[:, p, None]
            yield p, np.where(have, d, -self.far).max(0) - np.where(have, d, self.far).min(0) <= self.tol

    def closed(self, objs: list[int], mask: int) -> bool:
        """Whether no attribute joins."""
        sub = self.v[objs].astype(np.int64)
        inside = (mask & self.powers) != 0
        more = np.flatnonzero(~inside & (sub != self.none).all(0))
        if not len(more):
            return True
        d = sub[:, more, None] - sub[:, None, inside]
        return not ((d.max(0) - d.min(0)) <= self.tol).all(1).any()

    def node(self, objs: list[int], weight: int, mask: int, rows: np.ndarray, masks: np.ndarray, open_: np.ndarray) -> None:
        """Blocks of ``objs`` on ``mask`` and entries; ``open_`` marks those that may join, entries of a row being neighbours."""
        if weight < self.nr:
            free = rows[open_]
            if not len(free) or weight + int(self.w[free[fresh(free)]].sum()) < self.nr:
                return
        full = np.flatnonzero(masks == mask)[:8]
        if len(full):
            best, branch = None, None
            for p, same in self.agree(full, rows, masks):
                against = ~same & open_
                against[np.arange(len(p)), p] = open_[p]
                many = against.sum(1)
                k = int(many.argmin())
                if best is None or many[k] < best:
                    best, branch = int(many[k]), against[k]
                if best == 0:
                    return
        else:
            if weight >= self.nr and self.closed(objs, mask):
                self.found.add((tuple(sorted(objs)), int(mask)))
            branch = open_
            if not branch.any():
                return
        todo = rows[branch]
        at = np.minimum(np.searchsorted(todo, rows), len(todo) - 1)
        now = todo[at] == rows
        self.grow(objs, weight, np.flatnonzero(now), rows, masks, open_, np.where(now, rows, len(self.v)))

    def grow(self, objs, weight, chosen, rows, masks, open_, turn) -> None:
        """The nodes with one of the chosen entries added each, all at once but for the nodes themselves; an entry may join those whose turn comes before its own."""
        step = max(1, CHILDREN // max(1, len(rows)))
        for lo in range(0, len(chosen), step):
            c = chosen[lo : lo + step]
            both = masks[c, None] & masks
            child, e = np.nonzero((np.bitwise_count(both) >= self.nc) & (rows[c, None] != rows))
            left, may = both[child, e], open_[e] & (turn[e] > turn[c[child]])
            weights = weight + self.w[rows[c]]
            on = (weights >= self.nr) | (weights + np.bincount(child, self.w[rows[e]] * may, len(c)) >= self.nr)
            if not on.any():
                continue
            if not on.all():
                some = on[child]
                child, e, left, may = child[some], e[some], left[some], may[some]
            near = rows[e]
            if len(e):
                place, left = self.parts(rows[c[child]], near, left)
                child, near, may = child[place], near[place], may[place]
                new = fresh(child, near, left)
                child, near, left, may = child[new], near[new], left[new], may[new]
            ends = np.searchsorted(child, np.arange(len(c) + 1)).tolist()
            for k in np.flatnonzero(on).tolist():
                s = slice(ends[k], ends[k + 1])
                self.node([*objs, int(rows[c[k]])], int(weights[k]), masks[c[k]], near[s], left[s], may[s])

    def first(self, x: int, rows: np.ndarray, masks: np.ndarray) -> set:
        """``(rows, attribute bits)`` of the maximal blocks whose least row is x; ``rows`` ascending, with the bits of their runs with x."""
        self.found: set = set()
        weight, every = int(self.w[x]), np.bitwise_or.reduce(self.powers[self.v[x] != self.none], initial=0)
        if weight >= self.nr and np.bitwise_count(every) >= self.nc and not (masks == every).any() and self.closed([x], every):
            self.found.add(((x,), int(every)))
        w = self.w[rows].astype(np.float64)
        ends = np.searchsorted(rows, rows, "right")
        short = masks.astype(np.uint32) if self.m <= 32 else masks
        after = int(np.searchsorted(rows, x, "right"))
        for lo in range(after, len(rows), TOGETHER):
            chunk = np.arange(lo, min(len(rows), lo + TOGETHER))
            if weight < self.nr:
                # Weight of the rows that could join beside each.
                later = ends[lo]
                near = np.bitwise_count(short[chunk, None] & short[later:]) >= self.nc
                sums = (near & (np.arange(later, len(rows)) >= ends[chunk, None])) @ w[later:]
                chunk = chunk[weight + w[chunk] + sums >= self.nr]
            self.grow([x], weight, chunk, rows, masks, rows > x, rows)
        return self.found


#: Attribute sets up to which :class:`BySets` searches each by itself; differences of rows it holds at a time.
SETS, HELD_PAIRS = 64, 4_000_000


def searcher(values: np.ndarray, weight: np.ndarray, tol: int, min_attrs: int, min_objs: int) -> Search:
    """The search for rows of this width."""
    m = values.shape[1]
    few = sum(math.comb(m, k) for k in range(min_attrs, m + 1)) <= SETS
    return (BySets if few else Search)(values, weight, tol, min_attrs, min_objs)


class BySets(Search):
    """:class:`Search` where the attribute sets are few: on one set two rows agree or not, and blocks are maximal cliques of rows.

    Rows that agree are bits of whole numbers, so a node costs a few operations on them and no pass over values.
    """

    def __init__(self, values: np.ndarray, weight: np.ndarray, tol: int, min_attrs: int, min_objs: int):
        super().__init__(values, weight, tol, min_attrs, min_objs)
        self.sets = [sum(1 << a for a in t) for k in range(min_attrs, self.m + 1) for t in itertools.combinations(range(self.m), k)]
        self.plain = bool((self.w == 1).all())

    def agreeing(self, rows: np.ndarray, mask: int) -> list[int]:
        """For every row the others that agree with it on the mask, as bits."""
        columns = self.v[rows][:, (mask & self.powers) != 0].T
        n, out = len(rows), []
        step = max(1, HELD_PAIRS // max(1, n))
        for lo in range(0, n, step):
            high = low = None
            for c in columns:
                d = c[lo : lo + step, None] - c
                high, low = (d, d) if high is None else (np.maximum(high, d), np.minimum(low, d))
            same = high - low <= self.tol
            at = np.arange(len(same))
            same[at, at + lo] = False
            out += [int.from_bytes(b.tobytes(), "little") for b in np.packbits(same, axis=1, bitorder="little")]
        return out

    def enough(self, weight: int, rows: int, w: list[int]) -> bool:
        """Whether the rows, as bits, bring the weight to ``nr``."""
        if self.plain:
            return weight + rows.bit_count() >= self.nr
        while rows and weight < self.nr:
            low = rows & -rows
            weight += w[low.bit_length() - 1]
            rows ^= low
        return weight >= self.nr

    def cliques(self, adjacent: list[int], weight: int, w: list[int], free: int, barred: int):
        """Sets of free rows, as bits, of ``nr`` with ``weight``, that agree with one another and that no free or barred row can join."""
        stack = [(0, weight, free, barred)]
        while stack:
            chosen, weight, free, barred = stack.pop()
            if not free:
                if not barred and weight >= self.nr:
                    yield chosen
                continue
            if weight < self.nr and not self.enough(weight, free, w):
                continue
            # A pivot: a clique without it holds a row that disagrees with it.
            best, branch, left = -1, free, free | barred
            while left:
                low = left & -left
                left ^= low
                with_it = free & adjacent[low.bit_length() - 1]
                if with_it.bit_count() > best:
                    best, branch = with_it.bit_count(), free & ~with_it
                    if not branch or branch == low:
                        break
            while branch:
                low = branch & -branch
                branch ^= low
                k = low.bit_length() - 1
                stack.append((chosen | low, weight + w[k], free & adjacent[k], barred & adjacent[k]))
                free ^= low
                barred |= low

    def first(self, x: int, rows: np.ndarray, masks: np.ndarray) -> list:
        found = []
        every = int(np.bitwise_or.reduce(self.powers[self.v[x] != self.none], initial=0))
        for t in self.sets:
            if t & ~every:
                continue
            holds = (masks & t) == t
            near = np.unique(rows[holds])
            upper = int(np.searchsorted(near, x))
            w = self.w[near].tolist()
            if int(self.w[x]) + sum(w[upper:]) < self.nr:
                continue
            adjacent = self.agreeing(near, t)
            barred = (1 << upper) - 1
            # Where all rows of a block agree with the first on one attribute more, it may be that the block is not closed.
            more = [sum(1 << k for k in np.searchsorted(near, np.unique(rows[(masks & u) == u])).tolist()) for u in (t | 1 << a for a in range(self.m) if every >> a & ~t >> a & 1)]
            for chosen in self.cliques(adjacent, int(self.w[x]), w, ((1 << len(near)) - 1) ^ barred, barred):
                objs = [x] + [int(near[k]) for k in range(upper, len(near)) if chosen >> k & 1]
                if any(not chosen & ~u for u in more) and not self.closed(objs, t):
                    continue
                found.append((tuple(objs), t))
        return found
