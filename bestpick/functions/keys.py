"""Reproducible random order and draws from ids: the same in every engine, whatever the partitioning."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def perm_key(column: Column, seed: int | str = 42) -> Column:
    """Sort key of a pseudo-random permutation of ids; the first n ids by it are a simple random sample."""
    return F.md5(F.concat(F.lit(f"{seed}:"), column.cast("string")))


def draw(column: Column, tag: str, seed: int = 42) -> Column:
    """Uniform integer in 0..999,999 for an id and a purpose."""
    text = F.md5(F.concat(F.lit(f"{seed}:{tag}:"), column.cast("string")))
    return F.conv(F.substring(text, 1, 15), 16, 10).cast("long") % 1_000_000


def draw_sql(column: str, tag: str, seed: int = 42) -> str:
    return f"(('0x' || substr(md5('{seed}:{tag}:' || {column}), 1, 15))::BIGINT % 1000000)"


def cutoff(n: int, total: int) -> str:
    """Key below which about n of ``total`` ids lie; a stored, sorted key makes it a pushed filter."""
    if n >= total:
        return "g"
    return f"{(n << 128) // total:032x}"
