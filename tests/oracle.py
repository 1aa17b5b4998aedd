"""Runs a registered query and its SQL on the same tables and compares rows."""

import glob
import os

import duckdb


def connection(sf: str):
    c = duckdb.connect()
    c.execute("set timezone = 'UTC'")
    for p in glob.glob(f"{sf}/*.parquet"):
        c.execute(f"create view {os.path.basename(p)[:-8]} as select * from read_parquet('{p}')")
    return c


def text(v):
    return f"{v:.9g}" if isinstance(v, float) else str(int(v)) if isinstance(v, bool) else str(v)


def check(spark, sf: str, query, sql: str) -> None:
    df = query(spark, sf)
    got = df.collect()
    want = connection(sf).sql(sql)
    columns = sorted(df.columns)
    assert columns == sorted(want.columns)
    rows = sorted(tuple(text(r[c]) for c in columns) for r in got)
    at = {c: i for i, c in enumerate(want.columns)}
    assert rows == sorted(tuple(text(r[at[c]]) for c in columns) for r in want.fetchall())
