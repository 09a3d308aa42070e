"""Runs a query in Spark and its SQL in DuckDB over the same tables and compares the rows as multisets."""

from __future__ import annotations

import math
from collections import Counter
from pathlib import Path

import duckdb


def rounded(value):
    if isinstance(value, float):
        return "nan" if math.isnan(value) else round(value, 6)
    return tuple(map(rounded, value)) if isinstance(value, (list, tuple)) else value


def rows_of(columns, rows) -> Counter:
    order = sorted(range(len(columns)), key=lambda i: columns[i])
    return Counter(tuple(rounded(r[i]) for i in order) for r in rows)


def duck(sql: str, sf_dir: str):
    con = duckdb.connect()
    for p in Path(sf_dir).iterdir():
        source = f"{p}/*.parquet" if p.is_dir() else str(p)
        con.execute(f"CREATE VIEW {p.name.removesuffix('.parquet')} AS SELECT * FROM '{source}'")
    got = con.execute(sql)
    names = [d[0] for d in got.description]
    return names, got.fetchall()


def assert_same(df, sql: str, sf_dir: str) -> None:
    names, expected = duck(sql, sf_dir)
    assert sorted(df.columns) == sorted(names)
    mine, theirs = rows_of(df.columns, df.collect()), rows_of(names, expected)
    assert sum(mine.values()) > 0
    assert mine == theirs, (list((mine - theirs).items())[:3], list((theirs - mine).items())[:3])
