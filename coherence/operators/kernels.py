"""Numpy kernels: maximal windows, pair runs of blocks of rows, and exact splitting of nodes."""

from __future__ import annotations

import functools
import itertools

import numpy as np

MISSING = np.iinfo(np.int64).min
_FAR = np.int64(1) << np.int64(62)


def windows(s: np.ndarray, tol: int, least: int) -> list[np.ndarray]:
    """Index sets of the maximal windows of width tol over values s that hold at least ``least``."""
    order = np.argsort(s, kind="stable")
    t = s[order]
    hi = np.searchsorted(t, t + tol, "right")
    grown = np.ones(len(t), bool)
    grown[1:] = hi[1:] > hi[:-1]
    at = np.flatnonzero(grown & (hi - np.arange(len(t)) >= least))
    return [order[i : hi[i]] for i in at]


def narrow(values: np.ndarray) -> np.ndarray:
    """Values (MISSING for none) as 8, 16 or 32-bit integers, which compare and sort several times faster, where their differences fit; else as they are.

    A quarter of the positive half of a type holds the values: differences lie below the mark of a missing one, and differences of those fit.
    """
    have = values != MISSING
    most = max(-int(values.min(where=have, initial=0)), int(values.max(where=have, initial=0)))
    for kind in (np.int8, np.int16, np.int32):
        if have.any() and most < 1 << (8 * np.dtype(kind).itemsize - 4):
            return np.where(have, values, np.iinfo(kind).min).astype(kind)
    return values


def difference(p: np.ndarray, q: np.ndarray) -> np.ndarray:
    """p - q, missing where either is."""
    none = np.iinfo(p.dtype).min
    out = p - q
    out[(p == none) | (q == none)] = none
    return out


@functools.cache
def network(n: int) -> list[tuple[int, int]]:
    """Comparisons that sort n values (odd-even merging)."""
    out, p = [], 1
    while p < n:
        k = p
        while k:
            for j in range(k % p, n - k, 2 * k):
                out += [(i + j, i + j + k) for i in range(min(k, n - j - k)) if (i + j) // (2 * p) == (i + j + k) // (2 * p)]
            k //= 2
        p *= 2
    return out


#: Attributes up to which comparing whole columns is quicker than sorting rows.
NETWORK = 40


def in_order(d: list[np.ndarray]) -> list[np.ndarray]:
    """Arrays of one shape, position by position in ascending order; ``d`` is used up."""
    if len(d) > NETWORK:
        return list(np.moveaxis(np.sort(np.stack(d, -1), axis=-1), -1, 0))
    t = np.empty_like(d[0]) if d else None
    for i, j in network(len(d)):
        np.minimum(d[i], d[j], out=t)
        np.maximum(d[i], d[j], out=d[j])
        d[i], t = t, d[i]
    return d


def within(s: list[np.ndarray], tol: int, least: int) -> np.ndarray:
    """Where some ``least`` of the ordered differences ``s`` (2**(bits - 2) or more for none) lie within tol."""
    found = np.zeros(s[0].shape, bool)
    far = s[0].dtype.type(1 << (8 * s[0].dtype.itemsize - 2))
    for lo, hi in zip(s, s[least - 1 :]):
        found |= (hi - lo <= tol) & (hi < far)
    return found


def live(d: list[np.ndarray], tol: int, least: int) -> np.ndarray:
    """:func:`within` of differences in any order; ``d`` is used up."""
    return within(in_order(d), tol, least)


def closeness(s: list[np.ndarray], tol: int, least: int) -> np.ndarray:
    """For every place of the ordered differences ``s`` the rank of its largest window of width tol, less for more elements, then
    for less spread: (m - elements) * (tol + 1) + spread; m * (tol + 1) where no window holds ``least``."""
    m, far = len(s), s[0].dtype.type(1 << (8 * s[0].dtype.itemsize - 2))
    key = np.full(s[0].shape, m * (tol + 1), np.int64)
    for k in range(least, m + 1):
        spread = functools.reduce(np.minimum, [np.where(hi < far, hi - lo, far) for lo, hi in zip(s, s[k - 1 :])])
        key = np.where(spread <= tol, (m - k) * (tol + 1) + spread, key)
    return key


def first_of_rows(rank: np.ndarray, k: int) -> np.ndarray:
    """The k least of every row, in any order."""
    return rank if rank.shape[1] <= k else np.partition(rank, k - 1, axis=1)[:, :k]


def count_runs(s: list[np.ndarray], tol: int, least: int) -> int:
    """The number of maximal windows of width tol that hold ``least`` of the ordered differences ``s``, over all places of the arrays."""
    far = s[0].dtype.type(1 << (8 * s[0].dtype.itemsize - 2))
    total, before = 0, np.zeros(s[0].shape, np.int16)
    for i, lo in enumerate(s):
        stop = i + sum(((hi - lo <= tol) & (hi < far)).astype(np.int16) for hi in s[i:])
        total += int(((stop > before) & (stop - i >= least)).sum())
        before = stop
    return total


#: Rows whose differences stay in a core's cache.
ROWS = 2_000


def ranked(diff: np.ndarray):
    """``(s, order, far)``: every row of ``diff`` in ascending order, the places its values come from, and the mark of a missing value, which comes last.

    Places are the low bits of what is sorted, so that one sort of whole numbers does for both; values too large for that are sorted by their places.
    """
    none, m = np.iinfo(diff.dtype).min, diff.shape[1]
    gap, bits = diff == none, max(0, m - 1).bit_length()
    gaps = gap.any()
    have = np.where(gap, 0, diff) if gaps else diff
    most = max(-int(have.min(initial=0)), int(have.max(initial=0)))
    for kind in (np.int32, np.int64):
        far = 1 << (8 * np.dtype(kind).itemsize - 2 - bits)
        if most < far:
            key = (np.where(gap, kind(far), have) if gaps else have).astype(kind)
            key <<= bits
            key |= np.arange(m, dtype=kind)
            key.sort(axis=1)
            return key >> bits, key & kind((1 << bits) - 1), kind(far)
    far = diff.dtype.type(1 << (8 * diff.dtype.itemsize - 2))
    d = np.where(gap, far, diff)
    order = np.argsort(d, axis=1, kind="stable")
    return np.take_along_axis(d, order, 1), order, far


def pair_runs(diff: np.ndarray, tol: int, least: int):
    """Maximal windows of every row of ``diff`` (pairs x elements, the least value of its type for none).

    Returns (row, lo, hi, flat elements ascending inside a run, run offsets).
    """
    m = diff.shape[1]
    if least > m:
        none = np.empty(0, np.int64)
        return none, none, none, none, np.zeros(1, np.int64)
    s, order, far = ranked(diff)
    # A window of ``least`` or more is told by one comparison at that distance; one that is shorter ends before the next such one does.
    last = s[:, least - 1 :]
    long = (last - s[:, : m - least + 1] <= tol) & (last < far)
    live = np.flatnonzero(long.any(1))
    if len(live) < len(s):
        s, order, long = s[live], order[live], long[live]
    size = np.where(long, np.int32(least), np.int32(0))
    for lo in range(0, len(s), ROWS):
        t, z = s[lo : lo + ROWS], size[lo : lo + ROWS]
        for step in range(least, m):
            more = (t[:, step:] - t[:, :-step] <= tol) & (t[:, step:] < far)
            if not more.any():
                break
            z[:, : m - step] += more
    stop = np.where(long, np.arange(m - least + 1, dtype=np.int32) + size, np.int32(0))
    long[:, 1:] &= stop[:, 1:] > stop[:, :-1]
    row, at = np.nonzero(long)
    end = stop[row, at]
    length = end - at
    offs = np.concatenate([[0], np.cumsum(length)])
    base = np.repeat(np.arange(len(row)) * m, length)
    held = np.zeros(len(row) * m, bool)
    held[base + order.ravel()[np.arange(offs[-1]) + np.repeat(row * m + at - offs[:-1], length)]] = True
    return live[row], s[row, at].astype(np.int64), s[row, end - 1].astype(np.int64), np.flatnonzero(held) - base, offs


def without_nested(sets) -> list[frozenset]:
    """Sets that no other set contains."""
    out: list[frozenset] = []
    for s in sorted(set(sets), key=len, reverse=True):
        if not any(s <= t for t in out):
            out.append(s)
    return out


def split(values: np.ndarray, tol: int, least: int, must: int | None = None) -> list[frozenset]:
    """All maximal sets of rows of ``values`` (objects x attributes of a node, no gaps) that are coherent on all columns.

    Every pair of columns cuts each current set into its maximal windows; a set
    that every pair leaves whole is coherent, and intersections of windows
    reach every maximal one.  ``must`` is a row that results have to hold.
    """
    sets = [frozenset(range(len(values)))] if len(values) >= least else []
    for a, b in itertools.combinations(range(values.shape[1]), 2):
        after = set()
        for group in sets:
            rows = np.fromiter(group, np.int64)
            s = values[rows, a] - values[rows, b]
            if s.max() - s.min() <= tol:
                after.add(group)
                continue
            for w in windows(s, tol, least):
                found = frozenset(rows[w].tolist())
                if must is None or must in found:
                    after.add(found)
        sets = without_nested(after)
        if not sets:
            break
    return sets


def filtered(values: np.ndarray, tol: int, least: int) -> frozenset:
    """The rows that stay when every pair of columns drops those in none of its windows, without splitting."""
    keep = np.arange(len(values))
    for a, b in itertools.combinations(range(values.shape[1]), 2):
        w = windows(values[keep, a] - values[keep, b], tol, least)
        keep = keep[np.unique(np.concatenate(w))] if w else keep[:0]
        if not len(keep):
            break
    return frozenset(keep.tolist())


def closed(sets, least: int, guard: int = 5_000_000) -> set[frozenset]:
    """The family of all intersections of ``sets`` that keep at least ``least`` elements."""
    base = {s for s in map(frozenset, sets) if len(s) >= least}
    family, front = set(base), set(base)
    while front:
        fresh = {t for x in front for y in base if len(t := x & y) >= least} - family
        family |= fresh
        if len(family) > guard:
            raise ValueError("too many attribute sets; use a smaller tolerance or larger least sizes")
        front = fresh
    return family


def spread(values: np.ndarray) -> int:
    """Largest quad gap of a gap-free submatrix: over the shorter axis, the widest range of pair differences."""
    v = values if values.shape[0] <= values.shape[1] else values.T
    return max((int(np.ptp(v[i] - v[j])) for i, j in itertools.combinations(range(len(v)), 2)), default=0)


def mine_exhaustive(values: np.ndarray, tol: int, min_attrs: int, min_objs: int) -> set[tuple[frozenset, frozenset]]:
    """Every maximal block of a small matrix, from all attribute subsets: the ground truth of the tests."""
    n, m = values.shape
    found = []
    for k in range(m, min_attrs - 1, -1):
        for t in itertools.combinations(range(m), k):
            rows = np.flatnonzero((values[:, t] != MISSING).all(1))
            for o in split(values[np.ix_(rows, t)], tol, min_objs):
                o, t_ = frozenset(rows[list(o)].tolist()), frozenset(t)
                if not any(o <= p and t_ <= q for p, q in found):
                    found.append((o, t_))
    return set(found)


#: Differences of pairs held at a time by :func:`anchored`.
CHUNK = 4_000_000


def anchored(x: int, objs: list[int], values: np.ndarray, tol: int, min_attrs: int, min_objs: int, second: int | None = None) -> list[tuple[list[int], list[int]]]:
    """Maximal blocks whose smallest object is x, from x and all objects that share a run with it.

    Every object that could join such a block is among them, so maximality
    is decided here: attribute sets are intersections of the runs of all pairs
    of the group that x also agrees on, and each is split exactly.  With
    ``second``, the branch of a hub: the group is what shares runs with both, and
    only blocks whose two smallest objects are x and ``second`` are returned.
    """
    n, m = values.shape
    if n < min_objs:
        return []
    me = objs.index(x)
    values = narrow(values)
    i, j = np.triu_indices(n, 1)
    runs: dict[tuple[int, int], list[frozenset]] = {}
    step = max(1, CHUNK // max(1, m))
    for lo in range(0, len(i), step):
        p, q = i[lo : lo + step], j[lo : lo + step]
        row, _, _, element, offs = pair_runs(difference(values[p], values[q]), tol, min_attrs)
        for k, r in enumerate(row):
            runs.setdefault((int(p[r]), int(q[r])), []).append(frozenset(element[offs[k] : offs[k + 1]].tolist()))
    mine = {p: runs.get((min(me, p), max(me, p)), []) for p in range(n) if p != me}
    base = {t for p in mine for t in mine[p]}
    for (p, q), found in runs.items():
        if me not in (p, q):
            base |= {c for t in found for a in mine[p] if len(c := t & a) >= min_attrs for b in mine[q] if len(c & b) >= min_attrs}
    blocks = []
    for t in sorted(closed(base, min_attrs), key=len, reverse=True):
        cols = sorted(t)
        rows = [me] + [p for p in mine if any(t <= r for r in mine[p])]
        if len(rows) < min_objs:
            continue
        rows.sort()
        for o in split(values[np.ix_(rows, cols)].astype(np.int64), tol, min_objs, rows.index(me)):
            o = frozenset(rows[k] for k in o)
            if not any(o <= p and t <= q for p, q in blocks):
                blocks.append((o, t))
    out = [(sorted(objs[k] for k in o), sorted(t)) for o, t in blocks]
    return [(o, t) for o, t in out if o[0] == x and (second is None or o[1] == second)]


class Pruner:
    """Mutual pruning of small sides in memory, step by step: the same criterion as :mod:`prune`.

    ``runs`` has (x, y, run, attributes), ``sets`` has (a, b, run, objects).  An attribute pair inside a run is a fact;
    for every attribute pair there is a grid of its runs by the objects they hold.
    """

    def __init__(self, runs: list[tuple], sets: list[tuple], min_attrs: int, min_objs: int, scope: str):
        self.runs, self.sets, self.nc, self.nr, self.scope = runs, sets, min_attrs, min_objs, scope
        ids = np.unique(np.array([o for r in runs for o in r[:2]] + [o for s in sets for o in s[3]], np.int64))
        self.ids = ids
        self.m = 1 + max([a for r in runs for a in r[3]] + [s[1] for s in sets], default=0)
        x, y = (np.searchsorted(ids, np.array([r[k] for r in runs], np.int64)) for k in (0, 1))
        sizes = np.array([len(r[3]) for r in runs], np.int64)
        self.have = np.zeros((len(runs), self.m), bool)
        self.have[np.repeat(np.arange(len(runs)), sizes), np.array([a for r in runs for a in r[3]], np.int64)] = True
        # Facts by attribute pair: runs of one size are expanded together.
        at, fa, fb = [np.empty(0, np.int64)], [np.empty(0, np.int64)], [np.empty(0, np.int64)]
        for k in np.unique(sizes).tolist():
            rows = np.flatnonzero(sizes == k)
            attrs = np.array([runs[r][3] for r in rows.tolist()], np.int64).reshape(len(rows), k)
            i, j = np.triu_indices(k, 1)
            at.append(np.repeat(rows, len(i)))
            fa.append(attrs[:, i].ravel())
            fb.append(attrs[:, j].ravel())
        self.at, self.a, self.b = (np.concatenate(v) for v in (at, fa, fb))
        code = self.a * self.m + self.b
        order = np.argsort(code, kind="stable")
        self.at, self.a, self.b, code = self.at[order], self.a[order], self.b[order], code[order]
        self.x, self.y = x[self.at], y[self.at]
        _, self.pair = np.unique(x * len(ids) + y, return_inverse=True)
        by: dict[int, list[int]] = {}
        for k, s in enumerate(sets):
            by.setdefault(s[0] * self.m + s[1], []).append(k)
        self.bits, self.rows, self.facts, self.own = {}, by, {}, {}
        for c, rows in by.items():
            lists = [np.searchsorted(ids, np.array(sets[r][3], np.int64)) for r in rows]
            own = np.unique(np.concatenate(lists))
            grid = np.zeros((len(rows), len(own)), bool)
            for k, e in enumerate(lists):
                grid[k, np.searchsorted(own, e)] = True
            at = np.arange(*np.searchsorted(code, [c, c + 1]))
            # Facts whose objects both lie in some run of the attribute pair.
            px, py = (np.minimum(np.searchsorted(own, z[at]), len(own) - 1) for z in (self.x, self.y))
            both = (own[px] == self.x[at]) & (own[py] == self.y[at])
            self.bits[c], self.own[c], self.facts[c] = grid, own, (at[both], px[both], py[both])

    def size(self, side: str) -> tuple[int, int]:
        """Runs and members left."""
        if side == "attr":
            n = self.have.sum(1)
            return int((n > 0).sum()), int(n.sum())
        n = [g.sum(1) for g in self.bits.values()]
        return int(sum((v > 0).sum() for v in n)), int(sum(v.sum() for v in n))

    def state(self):
        return self.have.copy(), {c: g.copy() for c, g in self.bits.items()}

    def step(self, side: str, have: np.ndarray, bits: dict) -> None:
        """One step of a side, given what it sees of both."""
        live = have[self.at, self.a] & have[self.at, self.b]
        if side == "attr":
            ok = np.zeros(len(self.at), bool)
            for c, (at, px, py) in self.facts.items():
                packed = np.packbits(bits[c].T, axis=1)
                ok[at] = (packed[px] & packed[py]).any(1)
            ok &= live
            at, a, b = self.at[ok], self.a[ok], self.b[ok]
            if self.scope == "run":
                count = (np.bincount(at * self.m + a, minlength=have.size) + np.bincount(at * self.m + b, minlength=have.size)).reshape(have.shape)
            else:
                n = 1 + int(self.pair.max(initial=0))
                ends = np.unique(np.concatenate([(self.pair[at] * self.m + a) * self.m + b, (self.pair[at] * self.m + b) * self.m + a]))
                count = np.bincount(ends // self.m, minlength=n * self.m).reshape(n, self.m)[self.pair]
            keep = have & (count >= self.nc - 1)
            keep[keep.sum(1) < self.nc] = False
            self.have = keep
            return
        out = {}
        for c, (at, px, py) in self.facts.items():
            grid, width = bits[c], len(self.own[c])
            xy = np.unique(px[live[at]] * width + py[live[at]])
            x, y = xy // width, xy % width
            packed = np.packbits(grid.T, axis=1)
            count = np.zeros((width, len(grid)), np.int32)
            step = max(1, 4_000_000 // max(1, len(grid)))
            for lo in range(0, len(x), step):
                both = np.unpackbits(packed[x[lo : lo + step]] & packed[y[lo : lo + step]], axis=1)[:, : len(grid)]
                for end in (x[lo : lo + step], y[lo : lo + step]):
                    order = np.argsort(end, kind="stable")
                    who, first = np.unique(end[order], return_index=True)
                    count[who] += np.add.reduceat(both[order].astype(np.int32), first, axis=0)
            keep = grid & (count.T >= self.nr - 1)
            keep[keep.sum(1) < self.nr] = False
            out[c] = keep
        self.bits = out

    def result(self):
        """What is left: (x, y, run, attributes) and (a, b, run, objects)."""
        left = [(x, y, run, np.flatnonzero(h).tolist()) for (x, y, run, _), h in zip(self.runs, self.have) if h.any()]
        sets = [(*self.sets[r][:3], self.ids[self.own[c][g]].tolist()) for c, rows in self.rows.items() for r, g in zip(rows, self.bits[c]) if g.any()]
        return left, sets
