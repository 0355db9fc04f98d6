"""Choices made from counts while a plan is built; they stay visible in explain()."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..matrix import CellMatrix
from ..operators import runs
from ..params import MineParams

#: Pair differences that the blockwise kernel may compute before candidate pairs are sought first.
DENSE_WORK = 20_000_000_000


def axis(matrix: CellMatrix, params: MineParams) -> str:
    """The cheaper side for the pairs of M8: N^2 M against M^2 N."""
    if params.axis != "auto":
        return params.axis
    n, m, _ = matrix.shape
    return "attributes" if n > m else "objects"


def dense(matrix: CellMatrix) -> bool:
    """Whether comparing all object pairs costs less than finding candidates."""
    n, m, _ = matrix.shape
    return n * n // 2 * m <= DENSE_WORK


def direct(params: MineParams) -> bool:
    """Whether nothing but the maximal blocks is asked for, by no strategy in particular."""
    return params.prune and (params.strategy, params.maximal, params.axis, params.run_method) == ("anchor", "both", "objects", "auto")


def pairs(members: DataFrame, params: MineParams) -> DataFrame:
    """Candidate object pairs, after a check of their number."""
    sizes = members.groupBy("a", "b", "run").count()
    work = sizes.agg(F.coalesce(F.sum(F.col("count") * (F.col("count") - 1) / 2), F.lit(0.0))).first()[0]
    if params.guards.max_pairs is not None and work > params.guards.max_pairs:
        raise ValueError(f"about {work:.3g} candidate pairs exceed guards.max_pairs; use a smaller tolerance or a larger min_objs")
    return runs.candidate_pairs(members, params)
