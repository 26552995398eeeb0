"""Runs a query and its DuckDB twin on the same tables and compares them as the driver does: names, row counts, values."""

from __future__ import annotations

import math
from pathlib import Path

import duckdb

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def duck(sf_dir: str) -> duckdb.DuckDBPyConnection:
    con = duckdb.connect()
    con.execute("SET threads = 2; SET timezone = 'UTC'")
    for t in TABLES:
        p = Path(sf_dir, f"{t}.parquet")
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{p}{'/*.parquet' if p.is_dir() else ''}'")
    return con


def plain(x):
    if hasattr(x, "asDict"):
        x = x.asDict()
    if isinstance(x, dict):
        return tuple((k, plain(v)) for k, v in sorted(x.items()))
    if isinstance(x, (list, tuple)):
        return tuple(map(plain, x))
    if x is None or (isinstance(x, float) and math.isnan(x)):
        return ""
    if isinstance(x, bool):
        return str(x)
    if isinstance(x, float) or type(x).__name__ == "Decimal":
        return f"{float(x):.5g}" if abs(float(x)) > 1e-9 else "0"
    return str(x) if not hasattr(x, "isoformat") else x.isoformat()


def rows(names: list[str], values) -> tuple[list[str], list[tuple]]:
    order = sorted(range(len(names)), key=lambda i: names[i])
    return [names[i] for i in order], sorted(tuple(plain(v[i]) for i in order) for v in values)


def compare(df, con, sql: str) -> str:
    """Empty if equal, else what differs."""
    got = df.collect()
    a = rows(df.columns, got)
    r = con.execute(sql)
    b = rows([c[0] for c in r.description], r.fetchall())
    if a[0] != b[0]:
        return f"columns {a[0]} and {b[0]}"
    if len(a[1]) != len(b[1]):
        only = [x for x in a[1] if x not in set(b[1])][:2], [x for x in b[1] if x not in set(a[1])][:2]
        return f"rows {len(a[1])} and {len(b[1])}: {str(only)[:600]}"
    for x, y in zip(a[1], b[1]):
        if x != y:
            return f"{a[0]}: {str(x)[:300]} and {str(y)[:300]}"
    return ""
