"""Rows of a query against the rows of its SQL in DuckDB."""

from __future__ import annotations

import glob
import os

import duckdb
import pandas as pd


def connect(sf: str) -> duckdb.DuckDBPyConnection:
    con = duckdb.connect()
    for f in glob.glob(f"{sf}/*.parquet"):
        con.execute(f"CREATE VIEW {os.path.basename(f)[:-8]} AS SELECT * FROM read_parquet('{f}')")
    return con


def rows(frame: pd.DataFrame) -> list[tuple]:
    def norm(v):
        if v is None or v is pd.NaT or v is pd.NA or (isinstance(v, float) and v != v):
            return ""
        return repr(round(float(v), 6)) if isinstance(v, float) else str(v)

    frame = frame[sorted(frame.columns)]
    return sorted(tuple(map(norm, r)) for r in frame.itertuples(index=False))


def same(spark_frame, con: duckdb.DuckDBPyConnection, sql: str) -> None:
    a, b = spark_frame.toPandas(), con.execute(sql).df()
    assert sorted(a.columns) == sorted(b.columns)
    for c in a:  # whole numbers that one side holds as doubles because of nulls
        if a[c].dtype.kind == "f" and b[c].dtype.kind not in "f":
            a[c] = a[c].astype("Int64").astype(object)
            b[c] = b[c].astype("Int64").astype(object)
    assert rows(a) == rows(b)
