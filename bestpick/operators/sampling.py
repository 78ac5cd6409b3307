"""Samples by a hashed permutation: fixed size, per stratum, or by key threshold."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from bestpick.functions.keys import cutoff, perm_key


def first_n(df: DataFrame, n: int, id_col: str = "id", seed: int | str = 42) -> DataFrame:
    """Simple random sample without replacement: each task keeps n rows at most, then they are merged."""
    return df.withColumn("perm_key", perm_key(F.col(id_col), seed)).orderBy("perm_key").limit(n)


def first_n_per(df: DataFrame, n: int | Column, stratum: str = "stratum", id_col: str = "id", seed: int | str = 42) -> DataFrame:
    """The first rows by permutation in every stratum; the rank filter becomes a group limit before the shuffle."""
    rank = F.row_number().over(Window.partitionBy(stratum).orderBy("perm_key"))
    return df.withColumn("perm_key", perm_key(F.col(id_col), seed)).withColumn("rank_", rank).filter(F.col("rank_") <= n).drop("rank_")


def below(df: DataFrame, n: int, total: int, id_col: str = "id", seed: int | str = 42) -> DataFrame:
    """Rows under the key that about n of ``total`` ids lie under: a filter only, no sort."""
    return df.withColumn("perm_key", perm_key(F.col(id_col), seed)).filter(F.col("perm_key") < cutoff(n, total))


def bernoulli(df: DataFrame, ppm: int, id_col: str = "id", tag: str = "bernoulli") -> DataFrame:
    from bestpick.functions.keys import draw

    return df.filter(draw(F.col(id_col), tag) < ppm)


def systematic(df: DataFrame, step: int, id_col: str = "id") -> DataFrame:
    return df.filter(F.pmod(F.col(id_col), F.lit(step)) == 0)


#: Cumulative Poisson(1) probabilities of 0, 1, 2, ... in ppm.
_POISSON = (367_879, 735_759, 919_699, 981_012, 996_340, 999_406, 999_917, 999_990, 999_999)


def bootstrap(df: DataFrame, reps: int, id_col: str = "id") -> DataFrame:
    """Resamples with replacement as weights: ``rep`` and ``weight`` (Poisson by hash, 0 left out); one pass, no shuffle."""
    from bestpick.functions.keys import draw

    rows = df.withColumn("rep", F.explode(F.sequence(F.lit(1), F.lit(reps)))).withColumn("u_", draw(F.concat_ws(":", "rep", F.col(id_col).cast("string")), "bootstrap"))
    weight = F.size(F.filter(F.array(*(F.lit(c) for c in _POISSON)), lambda c: c <= F.col("u_")))
    return rows.withColumn("weight", weight.cast("long")).drop("u_").filter("weight > 0")


def bootstrap_sql(rows: str, reps: int, outputs: str, id_col: str = "id") -> str:
    from bestpick.functions.keys import draw_sql

    key = f"rep || ':' || {id_col}"
    return f"SELECT {outputs} FROM (SELECT *, len(list_filter({list(_POISSON)}, lambda c: c <= {draw_sql(f'({key})', 'bootstrap')})) AS weight FROM ({rows}), (SELECT unnest(range(1, {reps + 1}))::INT AS rep)) GROUP BY rep"
