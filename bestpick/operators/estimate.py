"""Estimators of totals and of differences of totals, their errors, and probability traces.

``df`` has one row per item with an integer cost column for each alternative.  Sums and sums of squares are exact
decimals, so results do not depend on the partitioning; only the last step is floating point.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from bestpick.functions import prob

_D = "decimal(38,0)"


def exact(c: Column) -> Column:
    return F.sum(c.cast(_D))


def long_form(df: DataFrame, names: list[str]) -> DataFrame:
    """(id, stratum, config, cost)."""
    return df.unpivot(["id", "stratum"], names, "config", "cost")


def totals(df: DataFrame, names: list[str]) -> DataFrame:
    """Exact total of every alternative, in one scan."""
    one = df.agg(*(F.sum(n).alias(n) for n in names))
    return one.unpivot([], names, "config", "total")


def moments(values: Column, prefix: str = "") -> list[Column]:
    """n, mean and sample variance from exact sums."""
    n, s, q = F.count(values), exact(values), exact(values * values)
    return [n.alias(f"{prefix}n"), (s.cast("double") / F.nullif(n, F.lit(0))).alias(f"{prefix}mean"), ((n * q - s * s).cast("double") / F.nullif((n * (n - 1)).cast("double"), F.lit(0.0))).alias(f"{prefix}var")]


def total_variance(population: Column, n: Column, var: Column) -> Column:
    """Variance of an estimated total with the finite population correction."""
    return population.cast("double") * population * var * (F.lit(1.0) / n - F.lit(1.0) / population)


def independent(sample_a: DataFrame, sample_b: DataFrame, a: str, b: str, population: int, delta: float = 0.0, mode: str = "observed") -> DataFrame:
    """One row: estimates from two own samples, gap of the dearer to the cheaper, its error and the pair probability."""
    x, y = sample_a.agg(*moments(F.col(a), "a_")), sample_b.agg(*moments(F.col(b), "b_"))
    size = F.lit(population)
    both = x.crossJoin(y)  # one row each
    gap = F.abs(F.col("a_mean") - F.col("b_mean")) * size
    se = F.sqrt(total_variance(size, F.col("a_n"), F.col("a_var")) + total_variance(size, F.col("b_n"), F.col("b_var")))
    out = both.withColumns({"gap": gap, "se": se})
    full = (F.col("a_n") == size) & (F.col("b_n") == size)
    return out.select(F.when(F.col("a_mean") <= F.col("b_mean"), a).otherwise(b).alias("chosen"), "gap", "se", prob.pair(F.col("gap"), F.col("se"), delta, mode, full).alias("p"))


def paired(sample: DataFrame, names: list[str], population: int, delta: float = 0.0, mode: str = "observed") -> DataFrame:
    """One row for each rival of the alternative with the least estimate: gap, error and pair probability from one sample."""
    size = F.lit(population)
    one = sample.agg(F.count(F.lit(1)).alias("n"), *(exact(F.col(n)).alias(n) for n in names), *(exact((F.col(i) - F.col(j)) * (F.col(i) - F.col(j))).alias(f"{i}~{j}") for i in names for j in names if i < j))
    best = F.least(*(F.struct(F.col(n).alias("total"), F.lit(n).alias("config")) for n in names))["config"]
    rivals = F.array(*(F.struct(F.lit(i).alias("chosen"), F.lit(j).alias("rival"), (F.col(j) - F.col(i)).alias("s"), F.col(f"{min(i, j)}~{max(i, j)}").alias("q")) for i in names for j in names if i != j))
    rows = one.select("n", best.alias("best"), F.explode(rivals).alias("r")).filter("r.chosen = best").select("n", "r.*")
    n = F.col("n")
    var = (n * F.col("q") - F.col("s") * F.col("s")).cast("double") / F.nullif((n * (n - 1)).cast("double"), F.lit(0.0))
    rows = rows.withColumns({"gap": F.col("s").cast("double") / n * size, "se": F.sqrt(total_variance(size, n, var))})
    return rows.select("chosen", "rival", "n", "gap", "se", prob.pair(F.col("gap"), F.col("se"), delta, mode, n == size).alias("p"))


def bound(pairs: DataFrame) -> DataFrame:
    """The union bound over the rivals of the chosen alternative."""
    raw = F.lit(1.0) - F.sum(F.lit(1.0) - F.col("p"))
    return pairs.groupBy("chosen").agg(raw.alias("prcs_raw"), F.least(F.lit(1.0), F.greatest(F.lit(0.0), raw)).alias("prcs"))


def covariance_identity(df: DataFrame, a: str, b: str) -> DataFrame:
    """Variance of the difference beside the sum of variances less twice the covariance, and the gain of pairing."""
    x, y = F.col(a).cast("double"), F.col(b).cast("double")
    return df.agg(F.var_pop(x - y).alias("var_diff"), (F.var_pop(x) + F.var_pop(y) - 2 * F.covar_pop(x, y)).alias("by_parts"), (F.var_pop(x) + F.var_pop(y)).alias("var_sum"), F.corr(x, y).alias("correlation"))


def same_side_share(df: DataFrame, a: str, b: str) -> DataFrame:
    """Share of items on the same side of both means: pairing works because it is high."""
    means = df.agg(F.avg(a).alias("ma"), F.avg(b).alias("mb"))
    return df.crossJoin(F.broadcast(means)).agg(F.avg(F.when((F.col(a) > F.col("ma")) == (F.col(b) > F.col("mb")), 1.0).otherwise(0.0)).alias("same_side"))


def gram(df: DataFrame, names: list[str], by: str = "stratum") -> DataFrame:
    """Counts, sums and all products of costs by group, exact: every pair's difference moments follow from one row a group."""
    both = [(a, b) for i, a in enumerate(names) for b in names[i:]]
    return df.groupBy(by).agg(F.count(F.lit(1)).alias("n"), *(exact(F.col(a)).alias(a) for a in names), *(exact(F.col(a).cast(_D) * F.col(b)).alias(f"{a}_{b}") for a, b in both))


def prefixed(df: DataFrame, key: str, sums: list[str], steps: int = 64) -> DataFrame:
    """``df`` with ``before_<sum>``: the sums over all rows of smaller key, for rows of distinct keys.

    Keys fall into ranges (``steps`` for each doubling); ranges are added up on their own, rows inside a range by a window
    of its own, so no task orders the table.
    """
    cell = F.signum(F.col(key)) * F.floor(F.log2(F.abs(F.col(key)) + 1) * steps)
    rows = df.withColumn("cell_", cell)
    ranges = rows.groupBy("cell_").agg(*(F.sum(c).alias(f"range_{c}") for c in sums))
    upto = Window.orderBy("cell_").rowsBetween(Window.unboundedPreceding, -1)  # at most 128 * steps ranges
    ranges = ranges.select("cell_", *(F.coalesce(F.sum(f"range_{c}").over(upto), F.lit(0)).alias(f"range_{c}") for c in sums))
    own = Window.partitionBy("cell_").orderBy(key).rowsBetween(Window.unboundedPreceding, -1)
    inside = rows.withColumns({f"own_{c}": F.coalesce(F.sum(c).over(own), F.lit(0)) for c in sums})
    return inside.join(F.broadcast(ranges), "cell_").select(*df.columns, *((F.col(f"range_{c}") + F.col(f"own_{c}")).alias(f"before_{c}") for c in sums))


def rank_correlation(df: DataFrame, a: str, b: str) -> DataFrame:
    """Spearman's correlation of two costs; ranks (means among ties) come from counts of distinct costs."""

    def ranks(c: str) -> DataFrame:
        counts = df.groupBy(c).agg(F.count(F.lit(1)).alias("n"))
        return prefixed(counts, c, ["n"]).select(F.col(c).alias(f"at_{c}"), (F.col("before_n") + (F.col("n") + 1) / 2).alias(f"rank_{c}"))

    both = df.select(a, b).join(ranks(a), F.col(a) == F.col(f"at_{a}")).join(ranks(b), F.col(b) == F.col(f"at_{b}"))
    return both.agg(F.corr(f"rank_{a}", f"rank_{b}").alias("spearman"))


def trace(sample: DataFrame, a: str, b: str, population: int) -> DataFrame:
    """Pair probability after every further item in the order of the permutation (a sample's prefix, on one task)."""
    w = Window.orderBy("perm_key").rowsBetween(Window.unboundedPreceding, 0)
    d = (F.col(b) - F.col(a)).cast(_D)
    run = sample.select(F.row_number().over(Window.orderBy("perm_key")).alias("n"), F.sum(d).over(w).alias("s"), F.sum(d * d).over(w).alias("q")).filter("n > 1")
    n, size = F.col("n"), F.lit(population)
    var = (n * F.col("q") - F.col("s") * F.col("s")).cast("double") / (n * (n - 1)).cast("double")
    rows = run.withColumns({"gap": F.abs(F.col("s")).cast("double") / n * size, "se": F.sqrt(total_variance(size, n, var))})
    return rows.select("n", F.when(F.col("s") >= 0, a).otherwise(b).alias("chosen"), prob.pair(F.col("gap"), F.col("se"), exhausted=n == size).alias("p"))


def first_stop(probabilities: DataFrame, alpha: float, hold: int = 10, n_min: int = 30) -> DataFrame:
    """First n at which the probability has exceeded alpha for more than ``hold`` items in a row, the pilot included."""
    w = Window.orderBy("n").rowsBetween(-hold, 0)
    held = probabilities.filter(F.col("n") >= n_min).withColumns({"low": F.min("p").over(w), "seen": F.count("p").over(w)})
    return held.filter((F.col("low") > alpha) & (F.col("seen") == hold + 1)).agg(F.min("n").alias("n_stop"))
