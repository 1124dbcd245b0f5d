"""Compares a query with its DuckDB twin."""

from __future__ import annotations

import decimal
import os

import duckdb

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def plain(v):
    if isinstance(v, decimal.Decimal):
        return float(v)
    if hasattr(v, "tolist"):
        v = v.tolist()
    return str([plain(x) for x in v]) if isinstance(v, (list, tuple)) else v


def duck(sf: str) -> duckdb.DuckDBPyConnection:
    c = duckdb.connect()
    c.execute("set timezone='UTC'")
    for t in TABLES:
        p = f"{sf}/{t}.parquet"
        c.execute(f"create view {t} as select * from '{p + '/*.parquet' if os.path.isdir(p) else p}'")
    return c


def compare(df, sql: str, sf: str) -> None:
    columns = sorted(df.columns)
    got = df.select(*(f"`{c}`" for c in columns)).collect()
    want = duck(sf).sql(sql)
    assert sorted(want.columns) == columns
    at = [want.columns.index(c) for c in columns]
    rows = lambda xs: sorted((tuple(map(plain, x)) for x in xs), key=repr)
    assert rows(got) == rows([[x[i] for i in at] for x in want.fetchall()])
