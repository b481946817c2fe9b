"""Runs a query and its SQL on the same tables and compares rows without order, as the driver does."""

from __future__ import annotations

import datetime
import decimal
from pathlib import Path

import duckdb


def plain(v):
    if isinstance(v, decimal.Decimal):
        return float(v)
    if isinstance(v, datetime.datetime) and v.tzinfo:
        return v.replace(tzinfo=None)
    if isinstance(v, float) and v == 0:
        return 0.0
    return v


def oracle_rows(folder: str, sql: str) -> tuple[list[str], list[tuple]]:
    con = duckdb.connect()
    con.sql("set TimeZone = 'UTC'")
    for p in Path(folder).glob("*.parquet"):
        con.sql(f"create view {p.stem} as select * from read_parquet('{p}')")
    got = con.sql(sql)
    return got.columns, got.fetchall()


def check(spark, folder, name, queries, oracles) -> str:
    df = queries[name](spark, folder)
    rows = [tuple(map(plain, r)) for r in df.collect()]
    if name not in oracles:
        return f"rows only: {len(rows)}"
    columns, want = oracle_rows(folder, oracles[name])
    assert sorted(df.columns) == sorted(columns), (df.columns, columns)
    order = [columns.index(c) for c in df.columns]
    want = [tuple(plain(r[i]) for i in order) for r in want]
    key = lambda r: tuple(map(repr, r))
    a, b = sorted(rows, key=key), sorted(want, key=key)
    assert len(a) == len(b), (len(a), len(b), a[:3], b[:3])
    for x, y in zip(a, b):
        assert x == y, (x, y)
    return f"same: {len(rows)}"
