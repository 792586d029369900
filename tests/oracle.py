"""A query's rows against those of its SQL in DuckDB."""

from __future__ import annotations

import datetime
import math
from collections import Counter
from pathlib import Path

import duckdb


def connect(folder: str) -> duckdb.DuckDBPyConnection:
    con = duckdb.connect()
    con.sql("SET timezone = 'UTC'")
    for p in Path(folder).glob("*.parquet"):
        con.sql(f"CREATE VIEW {p.stem} AS SELECT * FROM '{p}'")
    return con


def plain(x):
    if isinstance(x, float):
        return None if math.isnan(x) else round(x, 6)
    if isinstance(x, datetime.datetime):
        return x.replace(tzinfo=None)
    return x


def rows(columns: list[str], data) -> Counter:
    order = sorted(range(len(columns)), key=lambda i: columns[i])
    return Counter(tuple(plain(r[i]) for i in order) for r in data)


def compare(spark, con, query, sql: str, folder: str) -> None:
    df = query(spark, folder)
    got = con.sql(sql)
    assert sorted(df.columns) == sorted(got.columns), (df.columns, got.columns)
    kinds = dict(df.dtypes)
    same = {"bigint": {"BIGINT"}, "int": {"INTEGER"}, "string": {"VARCHAR"}, "double": {"DOUBLE"}}
    for name, kind in zip(got.columns, got.types, strict=True):
        assert kinds[name] not in same or str(kind) in same[kinds[name]], (name, kinds[name], kind)
    mine, theirs = rows(df.columns, df.collect()), rows(got.columns, got.fetchall())
    assert mine == theirs, f"only here: {list((mine - theirs).items())[:5]}; only in SQL: {list((theirs - mine).items())[:5]}; rows {sum(mine.values())} and {sum(theirs.values())}"
