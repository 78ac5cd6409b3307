"""Compares a registered query with its DuckDB statement, as sorted rows with columns in name order."""

from __future__ import annotations

import math

import duckdb

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def connection(sf_dir: str):
    c = duckdb.connect()
    for t in TABLES:
        c.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf_dir}/{t}.parquet'")
    return c


def _plain(x):
    if x is None or isinstance(x, float) and math.isnan(x):
        return None
    if isinstance(x, bool) or isinstance(x, str):
        return x
    return round(float(x), 6) if not isinstance(x, (bytes, list, tuple)) else str(x)


def rows_of(columns: list[str], rows) -> list[tuple]:
    order = sorted(range(len(columns)), key=lambda i: columns[i])
    return sorted((tuple(_plain(r[i]) for i in order) for r in rows), key=repr)


def difference(spark, c, query, sql: str, sf_dir: str) -> str:
    got = query(spark, sf_dir)
    mine = rows_of(got.columns, got.collect())
    told = c.execute(sql)
    names = [d[0] for d in told.description]
    theirs = rows_of(names, told.fetchall())
    if sorted(got.columns) != sorted(names):
        return f"columns {sorted(got.columns)} and {sorted(names)}"
    if mine != theirs:
        odd = next(((a, b) for a, b in zip(mine, theirs) if a != b), None)
        return f"{len(mine)} and {len(theirs)} rows, first difference {odd}"
    return ""
