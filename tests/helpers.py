"""Running DuckDB beside Spark."""

from __future__ import annotations

import os

import duckdb
import pandas as pd

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def duck(sql: str, sf_dir: str) -> pd.DataFrame:
    con = duckdb.connect()
    for t in TABLES:
        p = f"{sf_dir}/{t}.parquet"
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM read_parquet('{p + '/*.parquet' if os.path.isdir(p) else p}')")
    return con.sql(sql).df()


def normal(x: pd.DataFrame) -> pd.DataFrame:
    x = x[sorted(x.columns)].copy()
    for c in x.columns:
        if x[c].dtype.kind == "f":
            x[c] = x[c].round(6) + 0.0
    return x.astype(str).replace({"<NA>": "None", "nan": "None", "NaT": "None"}).sort_values(list(x.columns)).reset_index(drop=True)


def assert_same(a: pd.DataFrame, b: pd.DataFrame) -> None:
    pd.testing.assert_frame_equal(normal(a), normal(b), check_dtype=False)
