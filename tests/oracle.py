"""Runs a query and its SQL on the same tables and compares what they return."""

from __future__ import annotations

import math
from pathlib import Path

import duckdb

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def connect(sf_dir: str):
    con = duckdb.connect()
    con.execute("SET TimeZone = 'UTC'")
    for t in TABLES:
        if (p := Path(sf_dir, f"{t}.parquet")).exists():
            con.execute(f"CREATE VIEW {t} AS SELECT * FROM read_parquet('{p if p.is_file() else f'{p}/*.parquet'}')")
    return con


def plain(value):
    if isinstance(value, float):
        return "nan" if math.isnan(value) else f"{value:.9g}"
    if isinstance(value, (list, tuple)):
        return str([plain(x) for x in value])
    if value.__class__.__name__ == "Decimal":
        return f"{float(value):.9g}"
    return str(value)


def compare(spark_df, con, sql: str) -> str:
    """Empty if both agree, else what differs."""
    names = sorted(spark_df.columns)
    ours = sorted(tuple(plain(r[c]) for c in names) for r in spark_df.collect())
    rel = con.sql(sql)
    if sorted(rel.columns) != names:
        return f"columns {names} against {sorted(rel.columns)}"
    at = [rel.columns.index(c) for c in names]
    theirs = sorted(tuple(plain(r[i]) for i in at) for r in rel.fetchall())
    if ours == theirs:
        return ""
    a, b = set(ours), set(theirs)
    return f"{len(ours)} rows against {len(theirs)}; only ours {sorted(a - b)[:3]}; only theirs {sorted(b - a)[:3]}"
