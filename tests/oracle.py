"""Run a query and its SQL side by side."""

from __future__ import annotations

import glob
import os

import duckdb
import pandas as pd

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def connect(sf_dir: str) -> duckdb.DuckDBPyConnection:
    con = duckdb.connect()
    con.execute("SET TimeZone = 'UTC'")
    for t in TABLES:
        path = f"{sf_dir}/{t}.parquet"
        path = f"{path}/*.parquet" if os.path.isdir(path) else path
        if glob.glob(path):
            con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{path}'")
    return con


def normal(df: pd.DataFrame) -> list[tuple]:
    df = df[sorted(df.columns)]

    def one(x):
        if x is None or x is pd.NA or isinstance(x, float) and x != x:
            return "null"
        if isinstance(x, bool) or str(type(x).__name__).startswith("bool"):
            return str(bool(x))
        try:
            v = float(x)
            return f"{round(v, 6) + 0.0:.6f}"
        except (TypeError, ValueError):
            return str(x)

    return sorted(tuple(map(one, row)) for row in df.itertuples(index=False))


def differ(got: pd.DataFrame, want: pd.DataFrame) -> str:
    if sorted(got.columns) != sorted(want.columns):
        return f"columns {sorted(got.columns)} / {sorted(want.columns)}"
    a, b = normal(got), normal(want)
    if a == b:
        return ""
    first = next(((x, y) for x, y in zip(a, b) if x != y), None)
    return f"rows {len(a)} / {len(b)}, first difference {first}"
