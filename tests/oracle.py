"""Runs queries beside their SQL in DuckDB and compares columns, counts and values."""

from __future__ import annotations

import datetime
import decimal
import math
from pathlib import Path

import duckdb


def connect(folder: str) -> duckdb.DuckDBPyConnection:
    con = duckdb.connect()
    for p in Path(folder).glob("*.parquet"):
        src = f"{p}/*.parquet" if p.is_dir() else str(p)
        con.sql(f"CREATE VIEW {p.stem} AS SELECT * FROM read_parquet('{src}')")
    return con


def plain(v):
    if isinstance(v, decimal.Decimal):
        return int(v) if v == v.to_integral_value() else float(v)
    if isinstance(v, float):
        return "nan" if math.isnan(v) else round(v, 9) + 0.0
    if isinstance(v, datetime.datetime):
        return v.replace(tzinfo=None).isoformat()
    if isinstance(v, list):
        return tuple(map(plain, v))
    return v


def rows_of(names: list[str], rows) -> tuple[list[str], list]:
    order = sorted(range(len(names)), key=lambda i: names[i])
    return [names[i] for i in order], sorted((tuple(plain(r[i]) for i in order) for r in rows), key=repr)


def difference(spark, fn, sql: str, folder: str, con) -> str:
    """Empty if the query's rows are those of the SQL."""
    df = fn(spark, folder)
    got = rows_of(df.columns, df.collect())
    rel = con.sql(sql)
    want = rows_of(rel.columns, rel.fetchall())
    if got[0] != want[0]:
        return f"columns {got[0]} differ from {want[0]}"
    if len(got[1]) != len(want[1]):
        return f"{len(got[1])} rows, not {len(want[1])}; e.g. {[x for x in got[1] if x not in want[1]][:2]} / {[x for x in want[1] if x not in got[1]][:2]}"
    bad = [(a, b) for a, b in zip(*(got[1], want[1]), strict=True) if a != b]
    return f"{len(bad)} rows differ: {bad[:2]}" if bad else ""
