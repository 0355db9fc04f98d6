"""User functions for SQL text: quad_gap, coherent, max_gap, spread, runs_of."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T


@F.pandas_udf(T.LongType())
def max_gap(left: pd.Series, right: pd.Series) -> pd.Series:
    """Widest difference range of two value arrays, cells missing on a side left out."""

    def one(p, q):
        d = [int(a) - int(b) for a, b in zip(p, q) if a is not None and b is not None and a == a and b == b]
        return max(d) - min(d) if d else None

    return pd.Series([None if p is None or q is None else one(p, q) for p, q in zip(left, right)], dtype=object)


@F.pandas_udf(T.LongType())
def spread(s: pd.Series) -> int:
    """Aggregate: greatest minus least."""
    return int(s.max() - s.min())


@F.udtf(returnType="run int, lo long, hi long, members array<int>")
class RunsOf:
    """Maximal runs of width tol with at least ``least`` elements: runs_of(differences, keys, tol, least)."""

    def eval(self, diffs, keys, tol: int, least: int):
        from coherence.operators.kernels import windows

        if diffs is None:
            return
        s, k = np.array(diffs, np.int64), list(keys)
        for i, w in enumerate(windows(s, tol, least), 1):
            yield i, int(s[w].min()), int(s[w].max()), sorted(int(k[j]) for j in w)


def register(spark: SparkSession) -> None:
    """Make the functions callable from SQL text; quad_gap and coherent stay JVM expressions."""
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION quad_gap(xa BIGINT, xb BIGINT, ya BIGINT, yb BIGINT) RETURNS BIGINT RETURN abs((xa - xb) - (ya - yb))")
    spark.sql(
        "CREATE OR REPLACE TEMPORARY FUNCTION coherent(x ARRAY<BIGINT>, y ARRAY<BIGINT>, tol BIGINT) RETURNS BOOLEAN "
        "RETURN array_max(zip_with(x, y, (p, q) -> p - q)) - array_min(zip_with(x, y, (p, q) -> p - q)) <= tol"
    )
    spark.udf.register("max_gap", max_gap)
    spark.udtf.register("runs_of", RunsOf)
