"""Compare a Spark result with DuckDB's, as multisets of rows."""

from __future__ import annotations

import datetime
import decimal
import math
from collections import Counter

import duckdb

from rangefold.io import TABLES

SMALL = "/root/testdata/sf0.001"


def connection(sf_dir: str = SMALL):
    c = duckdb.connect()
    for t in TABLES:
        c.execute(f"CREATE VIEW {t} AS FROM '{sf_dir}/{t}.parquet'")
    return c


def plain(v):
    if isinstance(v, float):
        return "nan" if math.isnan(v) else float(f"{v:.10g}") + 0.0
    if isinstance(v, decimal.Decimal):
        return float(v)
    if isinstance(v, datetime.datetime) and v.tzinfo:
        return v.replace(tzinfo=None)
    if isinstance(v, (list, tuple)):
        return tuple(map(plain, v))
    return v


def spark_rows(df) -> Counter:
    names = sorted(df.columns)
    return Counter(tuple(plain(r[n]) for n in names) for r in df.collect())


def duck_rows(con, sql: str) -> Counter:
    cur = con.execute(sql)
    names = [d[0] for d in cur.description]
    order = sorted(range(len(names)), key=lambda i: names[i])
    return Counter(tuple(plain(r[i]) for i in order) for r in cur.fetchall())


def differ(a: Counter, b: Counter) -> str:
    return "" if a == b else f"only in Spark: {list((a - b).items())[:3]}; only in DuckDB: {list((b - a).items())[:3]}; rows {sum(a.values())} and {sum(b.values())}"
