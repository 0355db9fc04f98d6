"""DuckDB side of the comparisons."""

import glob
import os
from collections import Counter

import duckdb
import pandas as pd


def run(sql, sf):
    c = duckdb.connect()
    for p in glob.glob(f"{sf}/*.parquet"):
        name = os.path.basename(p)[:-8]
        c.execute(f"create view {name} as select * from read_parquet('{p + '/*.parquet' if os.path.isdir(p) else p}')")
    return c.execute(sql).df()


def _plain(x):
    if isinstance(x, (list, tuple)) or hasattr(x, "tolist") and getattr(x, "shape", ()) != ():
        return tuple(_plain(e) for e in x)
    if x is None or x is pd.NaT or x is pd.NA or x != x:
        return None
    if isinstance(x, str):
        return x
    try:
        return round(float(x), 6)
    except (TypeError, ValueError):
        return str(x)


def rows(df):
    cols = sorted(df.columns)
    return cols, Counter(tuple(_plain(x) for x in r) for r in df[cols].astype(object).itertuples(index=False))


def check(frame, sql, sf):
    assert rows(frame.toPandas()) == rows(run(sql, sf))
