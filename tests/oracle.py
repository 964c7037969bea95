"""Runs a query and its SQL side by side: row count, columns and values, order aside."""

from __future__ import annotations

import datetime
import decimal
import glob
import math
import os

import duckdb


def _cell(x):
    if x is None or (isinstance(x, float) and math.isnan(x)):
        return "null"
    if isinstance(x, bool):
        return str(x)
    if isinstance(x, decimal.Decimal):
        x = float(x)
    if isinstance(x, float):
        return f"{x:.6g}" if abs(x - round(x)) > 1e-9 else str(round(x))
    if isinstance(x, datetime.datetime):
        return x.isoformat()
    return str(x)


def canonical(columns, rows):
    order = sorted(range(len(columns)), key=lambda i: columns[i])
    return sorted(columns), sorted(tuple(_cell(r[i]) for i in order) for r in rows)


def connect(sf_dir: str) -> duckdb.DuckDBPyConnection:
    c = duckdb.connect(config={"threads": 4})
    for p in glob.glob(f"{sf_dir}/*.parquet"):
        name = os.path.basename(p)[: -len(".parquet")]
        source = f"{p}/*.parquet" if os.path.isdir(p) else p
        c.execute(f"CREATE VIEW {name} AS SELECT * FROM read_parquet('{source}')")
    return c


def differences(spark, sf_dir: str, f, sql: str, con=None) -> str:
    """'' if equal, else what differs."""
    df = f(spark, sf_dir)
    mine = canonical(df.columns, [tuple(r) for r in df.collect()])
    cur = (con or connect(sf_dir)).execute(sql)
    other = canonical([d[0] for d in cur.description], cur.fetchall())
    if mine[0] != other[0]:
        return f"columns {mine[0]} and {other[0]}"
    if mine[1] != other[1]:
        a, b = set(mine[1]) - set(other[1]), set(other[1]) - set(mine[1])
        return f"{len(mine[1])} and {len(other[1])} rows; only here {sorted(a)[:3]}; only there {sorted(b)[:3]}"
    return ""
