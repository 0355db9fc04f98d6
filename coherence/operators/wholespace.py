"""Whole-space and value-closeness comparisons (baselines)."""

from __future__ import annotations

import functools

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.score import block_cells
from ..matrix import CellMatrix
from .runs import Pairs, block_pairs


def _pairs(cells: DataFrame, attrs, kernel, schema: str) -> DataFrame:
    """``kernel(n, values of x, values of y, presence)`` gives the columns after x, y and n; values come by attribute, 0 for none."""
    m = CellMatrix(cells if attrs is None else cells.where(F.col("attr").isin(list(attrs))))

    def run(block: Pairs):
        x0, y0 = (np.where(v == np.iinfo(v.dtype).min, 0, v).astype(float) for v in (block.xv, block.yv))
        for rows, cols, upper in block.spots():
            here = [None if g is None else ~(g[0][rows, None] | g[1][cols]) for g in block.gaps]
            shape = rows.stop - rows.start, cols.stop - cols.start
            n = np.full(shape, sum(h is None for h in here), np.int64)
            for h in here:
                if h is not None:
                    n += h
            p, q = [a[rows, None] for a in x0], [b[None, cols] for b in y0]
            p = [a if h is None else np.where(h, a, 0) for a, h in zip(p, here)]
            q = [b if h is None else np.where(h, b, 0) for b, h in zip(q, here)]
            columns = kernel(n, p, q, here)
            some = n > 0 if upper is None else upper & (n > 0)
            whole = some.all()
            cut = (lambda v: np.broadcast_to(v, shape).ravel()) if whole else (lambda v: np.broadcast_to(v, shape)[some])
            arrays = [pa.array(cut(v)) for v in (block.x[rows, None], block.y[cols], n)]
            yield pa.record_batch(arrays + [pa.array(cut(v), mask=None if none is None else cut(none)) for v, none in columns], names=[c.split()[0] for c in schema.split(", ")])

    return block_pairs(m, run, schema)


def _sum(terms):
    return functools.reduce(np.add, terms)


def rounded(v: np.ndarray, digits: int | None) -> np.ndarray:
    """Rounded half away from zero."""
    return v if digits is None else np.trunc(v * 10.0**digits + np.copysign(0.5, v)) / 10.0**digits


def pearson(cells: DataFrame, attrs=None, digits: int | None = None) -> DataFrame:
    """``(x, y, n, r, strength)``: correlation over common attributes and its absolute value; null where a side is constant."""

    def kernel(n, p, q, here):
        safe = np.maximum(n, 1)
        a, b = _sum(p) / safe, _sum(q) / safe
        if all(h is None for h in here):
            # Nothing is missing: means are those of rows and of columns.
            a, b = a[:, :1], b[:1]
        p = [v - a if h is None else np.where(h, v - a, 0) for v, h in zip(p, here)]
        q = [v - b if h is None else np.where(h, v - b, 0) for v, h in zip(q, here)]
        pp, qq = _sum([v * v for v in p]), _sum([v * v for v in q])
        flat = (pp == 0) | (qq == 0)
        r = rounded(_sum([v * w for v, w in zip(p, q)]) / np.sqrt(np.where(flat, 1, pp * qq)), digits)
        return [(r, flat), (np.abs(r), flat)]

    return _pairs(cells, attrs, kernel, "x long, y long, n long, r double, strength double")


def distance(cells: DataFrame, attrs=None, digits: tuple[int, int] | None = None) -> DataFrame:
    """``(x, y, n, euclidean, manhattan, cosine)`` over common attributes; the cosine is null where a side is all zero."""
    far, near = digits or (None, None)

    def kernel(n, p, q, here):
        d = [v - w for v, w in zip(p, q)]
        norm = _sum([v * v for v in p]) * _sum([v * v for v in q])
        cosine = 1 - _sum([v * w for v, w in zip(p, q)]) / np.sqrt(np.where(norm == 0, 1, norm))
        return [(rounded(np.sqrt(_sum([v * v for v in d])), far), None), (_sum([np.abs(v) for v in d]).astype(np.int64), None), (rounded(cosine, near), norm == 0)]

    return _pairs(cells, attrs, kernel, "x long, y long, n long, euclidean double, manhattan long, cosine double")


def spreads(cells: DataFrame) -> DataFrame:
    """``(x, y, spread)``, both ways round: the widest distance between differences of the two over common attributes."""

    def run(block: Pairs):
        for rows, cols, d, upper in block.tiles():
            low, high = (functools.reduce(f, d) for f in (np.minimum, np.maximum))
            some = low < block.far if upper is None else upper & (low < block.far)
            if any(g is not None for g in block.gaps):
                high = functools.reduce(np.maximum, [np.where(v < block.far, v, low) for v in d])
            i, j = np.nonzero(some)
            spread = (high - low)[i, j].astype(np.int64)
            x, y = block.x[i + rows.start], block.y[j + cols.start]
            for p, q in ((x, y), (y, x)):
                yield pa.record_batch([pa.array(p), pa.array(q), pa.array(spread)], names=["x", "y", "spread"])

    return block_pairs(CellMatrix(cells), run, "x long, y long, spread long")


def close_block(cells: DataFrame, blocks: DataFrame, eps: int) -> DataFrame:
    """``(block_id, ok)``: whether values differ by at most eps on every attribute; such a block is coherent at 2 * eps."""
    width = block_cells(cells, blocks).groupBy("block_id", "attr").agg((F.max("v") - F.min("v")).alias("w"))
    return width.groupBy("block_id").agg((F.max("w") <= eps).alias("ok"))
