"""Compare a query's rows with its SQL on the same tables."""

from __future__ import annotations

import datetime
import decimal
import math

import duckdb

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def connect(sf_dir: str):
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf_dir}/{t}.parquet'")
    return con


def plain(v):
    if isinstance(v, bool) or v is None:
        return v
    if isinstance(v, decimal.Decimal):
        return float(v)
    if isinstance(v, float):
        return None if math.isnan(v) else float(f"{v:.9g}")
    if isinstance(v, int):
        return int(v)
    if isinstance(v, datetime.datetime):
        return v.replace(tzinfo=None)
    if isinstance(v, (list, tuple)):
        return tuple(plain(x) for x in v)
    return v


def rows_of(names, rows):
    order = sorted(range(len(names)), key=lambda i: names[i])
    out = [tuple(plain(r[i]) for i in order) for r in rows]
    return sorted(out, key=lambda r: tuple((x is not None, str(type(x)), x if not isinstance(x, tuple) else str(x)) for x in r))


def difference(df, sql: str, con) -> str:
    """Empty if both sides have the same columns and rows."""
    got = con.sql(sql)
    if sorted(got.columns) != sorted(df.columns):
        return f"columns {sorted(df.columns)} and {sorted(got.columns)}"
    a, b = rows_of(df.columns, [tuple(r) for r in df.collect()]), rows_of(got.columns, got.fetchall())
    if len(a) != len(b):
        return f"{len(a)} and {len(b)} rows; first differing: {next(((x, y) for x, y in zip(a, b) if x != y), None)}"
    odd = [(x, y) for x, y in zip(a, b) if x != y]
    return f"{len(odd)} of {len(a)} rows differ: {odd[:2]}" if odd else ""
