"""Checks of the statistical assumptions from cost intervals: greatest variance, skew and the sample size they ask for."""

from __future__ import annotations

import itertools
import math
from collections.abc import Iterator

import numpy as np
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from bestpick.functions.keys import perm_key
from bestpick.operators.estimate import prefixed


def round_to(x: np.ndarray, rho: float) -> np.ndarray:
    """Nearest multiples of rho, as counts of rho."""
    return np.floor(np.asarray(x, float) / rho + 0.5).astype(np.int64)


def brute_max_variance(low: np.ndarray, high: np.ndarray) -> float:
    """Greatest population variance over all choices of interval ends (exact; exponential)."""
    return max(float(np.var([h if b else a for a, h, b in zip(low, high, bits, strict=True)])) for bits in itertools.product((0, 1), repeat=len(low)))


def theta(high: np.ndarray, rho: float) -> float:
    """Bound of the rounding error on either side."""
    rounded = round_to(high, rho) * rho
    return float(2 / len(high) * (rho * rounded + rho * rho / 4).sum())


def max_variance_dp(low: np.ndarray, high: np.ndarray, rho: float, endpoints_only: bool = True, order: str = "range") -> tuple[float, int]:
    """(greatest variance on the grid of rho, states) by dynamic programming over the sum of the values.

    ``best[s]`` is the largest sum of squares with a sum s grid steps above the least one.  Variance is convex, so an
    optimum has every value at an end of its interval; items of small range come first to keep early states few.
    """
    a, b = round_to(low, rho), round_to(high, rho)
    if order == "range":
        by = np.argsort(b - a, kind="stable")
        a, b = a[by], b[by]
    best, states = np.zeros(1), 0
    for lo, hi in zip(a.tolist(), b.tolist(), strict=True):
        w = hi - lo
        if w == 0:
            best = best + lo * lo
            continue
        new = np.full(len(best) + w, -np.inf)
        for j in (0, w) if endpoints_only else range(w + 1):
            part = new[j : j + len(best)]
            np.maximum(part, best + (lo + j) ** 2, out=part)
        best = new
        states += len(best)
    n, base = len(a), float(a.sum())
    s = base + np.arange(len(best))
    ok = np.isfinite(best)
    return float(((best[ok] - s[ok] ** 2 / n) / n).max() * rho * rho), states


def interval_groups(bounds: DataFrame, rho: float) -> DataFrame:
    """(low_r, width, n): statements with equal rounded intervals; what is left depends on the grid, not on their number."""
    grid = lambda c: F.floor(F.col(c) / F.lit(float(rho)) + 0.5).cast("long")
    return bounds.select(grid("low").alias("low_r"), (grid("high") - grid("low")).alias("width")).groupBy("low_r", "width").agg(F.count(F.lit(1)).alias("n"))


def _parts(count: int) -> Iterator[int]:
    """Powers of two and a rest that make up every number up to ``count``."""
    power = 1
    while count:
        yield (take := min(power, count))
        count, power = count - take, power * 2


def max_variance_groups(low: np.ndarray, width: np.ndarray, count: np.ndarray, rho: float) -> tuple[float, int]:
    """The dynamic program over groups: each group's number of raised items is split in powers of two."""
    best, states, n = np.zeros(1), 0, int(count.sum())
    order = np.argsort(width * 1, kind="stable")
    for lo, w, c in zip(low[order].tolist(), width[order].tolist(), count[order].tolist(), strict=True):
        best = best + c * lo * lo
        if w == 0:
            continue
        gain = (lo + w) ** 2 - lo * lo
        for take in _parts(c):
            new = np.full(len(best) + take * w, -np.inf)
            new[: len(best)] = best
            np.maximum(new[take * w :], best + take * gain, out=new[take * w :])
            best = new
            states += len(best)
    s = float((low * count).sum()) + np.arange(len(best))
    ok = np.isfinite(best)
    return float(((best[ok] - s[ok] ** 2 / n) / n).max() * rho * rho), states


def max_variance_settled(low: np.ndarray, width: np.ndarray, count: np.ndarray, rho: float) -> tuple[float, int]:
    """The greatest variance of ``max_variance_groups`` and its states, with groups settled before the dynamic program.

    Let n items have the sum S in an optimum.  No single item may gain by changing its end, so a group of low + high = d is
    wholly raised if n d > 2 S + width and not at all if n d < 2 S - width.  With n above twice the largest width at most
    one d lies in between: it is the one where the sum, raised in descending order of d, passes n d / 2.  The program runs
    over its groups alone; the others take part as fixed values.  Smaller loads go through it as they are.

    ``states`` are those of the program over every group, most of which are not visited here.
    """
    n, states, size = int(count.sum()), 0, 1
    order = np.argsort(width, kind="stable")
    for w, c in zip(width[order].tolist(), count[order].tolist(), strict=True):
        for take in _parts(c if w else 0):
            size += take * w
            states += size
    if n <= 2 * width.max(initial=0):
        return max_variance_groups(low, width, count, rho)
    level = 2 * low + width
    ds, at = np.unique(-level, return_inverse=True)  # descending
    gains = np.zeros(len(ds), np.int64)
    np.add.at(gains, at, width * count)
    after = (low * count).sum() + np.cumsum(gains)
    full = int((-ds * n >= 2 * after).cumprod().sum())  # levels that are raised as a whole
    up, open_ = at < full, at == full
    return max_variance_groups(np.where(up, low + width, low), np.where(open_, width, 0), count, rho)[0], states


def relaxed_max_variance(bounds: DataFrame) -> DataFrame:
    """Certified upper bound and a feasible lower bound of the greatest variance, by prefix sums over groups.

    For a fixed sum, raising an item adds squares at the rate low + high, so groups are raised in descending order of it;
    one group may be raised in part.  Prefix sums run over groups of equal (low + high), by ranges of it.
    """
    g = bounds.select((F.col("low") + F.col("high")).cast("double").alias("d"), F.col("low").cast("double").alias("l"), (F.col("high") - F.col("low")).cast("double").alias("w"))
    g = g.groupBy((-F.col("d")).alias("d")).agg(F.count(F.lit(1)).alias("n"), F.sum("w").alias("w"), F.sum("l").alias("s"), F.sum(F.col("l") * F.col("l")).alias("q")).withColumn("wd", -F.col("w") * F.col("d"))
    all_ = g.agg(F.sum("n").cast("double").alias("n"), F.sum("s").alias("all_s"), F.sum("q").alias("all_q"))
    run = prefixed(g.select("d", "w", "wd"), "d", ["w", "wd"]).crossJoin(F.broadcast(all_)).select((-F.col("d")).alias("d"), "w", "n", (F.col("all_s") + F.col("before_w")).alias("s"), (F.col("all_q") + F.col("before_wd")).alias("q"))
    f = F.greatest(F.lit(0.0), F.least(F.col("w"), F.col("n") * F.col("d") / 2 - F.col("s")))
    at = lambda x: (F.col("q") + F.col("d") * x - (F.col("s") + x) * (F.col("s") + x) / F.col("n")) / F.col("n")
    return run.agg(F.max(at(f)).alias("upper"), F.max(F.greatest(at(F.lit(0.0)), at(F.col("w")))).alias("lower"))


def pick_rho(bounds: DataFrame, max_states: int) -> float:
    """The finest grid (at least 1) on which the sums of the load reach about so many states; its error is ``theta``."""
    width = bounds.agg(F.sum(F.col("high") - F.col("low")).cast("double")).first()[0] or 0.0
    return max(1.0, width / max_states)


def relaxed_upper(low: np.ndarray, high: np.ndarray, count: np.ndarray | None = None) -> float:
    """Certified upper bound of the greatest population variance (the relaxation, for arrays with multiplicities)."""
    low, high = np.asarray(low, float), np.asarray(high, float)
    count = np.ones(len(low)) if count is None else np.asarray(count, float)
    centre = (low * count).sum() / max(1.0, count.sum())
    low, high = low - centre, high - centre  # variance does not change, cancellation does
    order = np.argsort(-(low + high), kind="stable")
    low, high, count = low[order], high[order], count[order]
    d, w, n = low + high, (high - low) * count, count.sum()
    s = (low * count).sum() + np.concatenate(([0.0], np.cumsum(w)[:-1]))
    q = (low * low * count).sum() + np.concatenate(([0.0], np.cumsum(w * d)[:-1]))
    f = np.clip(n * d / 2 - s, 0, w)
    return float(max(((q + d * f - (s + f) ** 2 / n) / n).max(), 0.0))


class BoundedVariance:
    """Greatest variances over whole templates that intervals of costs allow, for the selector in place of sample variances.

    ``low`` and ``high`` are by item and alternative; differences lie between ``low_j - high_best`` and
    ``high_j - low_best``.  Values are those of a sample variance (divided by n - 1), so they never lie below it.
    """

    def __init__(self, low: np.ndarray, high: np.ndarray, template: np.ndarray):
        self.low, self.high, self.template = low, high, template
        self.held: dict[tuple, float] = {}

    def __call__(self, j: int, best: int | None, templates: tuple[int, ...]) -> float:
        key = (j, best, templates)
        if key not in self.held:
            own = np.isin(self.template, templates)
            low, high = self.low[own, j], self.high[own, j]
            if best is not None:
                low, high = low - self.high[own, best], high - self.low[own, best]
            n = int(own.sum())
            self.held[key] = relaxed_upper(low, high) * n / max(1, n - 1) if n else 0.0
        return self.held[key]


# ------------------------------------------------------------------ skew


def g1(x: np.ndarray) -> float:
    d = np.asarray(x, float) - np.mean(x)
    m2 = (d * d).mean()
    return float((d**3).mean() / m2**1.5) if m2 > 0 else 0.0


def brute_max_skew(low: np.ndarray, high: np.ndarray, grid: int = 9) -> float:
    return max(g1(np.array(x)) for x in itertools.product(*(np.linspace(a, b, grid) for a, b in zip(low, high, strict=True))))


def max_skew(low: np.ndarray, high: np.ndarray, levels: int = 64) -> tuple[float, bool]:
    """(largest skew found, whether all candidate sets were tried).

    At a maximum each value is at its upper end or at a common level clamped to its interval.  Up to 12 items all sets of
    upper ends are tried; beyond, sets in three threshold orders, polished by single flips.
    """
    low, high = np.asarray(low, float), np.asarray(high, float)
    n = len(low)
    taus = np.linspace(low.min(), high.max(), levels)

    def best_of(up: np.ndarray) -> float:
        return max(g1(np.where(up, high, np.clip(t, low, high))) for t in taus)

    if n <= 12:
        return max(best_of(np.array(bits, bool)) for bits in itertools.product((0, 1), repeat=n)), True
    found, where = -np.inf, np.zeros(n, bool)
    for key in ((low + high) / 2, high, high - low):
        order = np.argsort(-key, kind="stable")
        for m in sorted({int(x) for x in np.geomspace(1, n, 40)}):
            up = np.zeros(n, bool)
            up[order[:m]] = True
            if (v := best_of(up)) > found:
                found, where = v, up
    for i in np.argsort(-(high - low))[:64]:
        up = where.copy()
        up[i] ^= True
        if (v := best_of(up)) > found:
            found, where = v, up
    return found, False


def max_skew_groups(low: np.ndarray, high: np.ndarray, count: np.ndarray, levels: int = 48) -> float:
    """Largest skew found for groups of equal intervals: whole groups at their upper ends in three threshold orders, all
    other values at a common level clamped to their intervals."""

    def skew(x: np.ndarray) -> float:
        n = count.sum()
        d = x - (x * count).sum() / n
        m2 = (d * d * count).sum() / n
        return float((d**3 * count).sum() / n / m2**1.5) if m2 > 1e-12 else 0.0

    found = 0.0
    for key in ((low + high) / 2, high, high - low):
        order = np.argsort(-key, kind="stable")
        for m in sorted({int(x) for x in np.geomspace(1, len(low), 32)}):
            up = np.zeros(len(low), bool)
            up[order[:m]] = True
            for level in np.linspace(low.min(), high.max(), levels):
                found = max(found, skew(np.where(up, high, np.clip(level, low, high))))
    return found


def max_skew_dp(low: np.ndarray, high: np.ndarray, rho: float) -> float:
    """Largest skew on the grid of rho: the greatest sum of cubes for each reachable (sum, sum of squares).

    Values inside the intervals matter here, so every grid value is tried; meant for few items or a coarse grid.
    """
    a, b = round_to(low, rho), round_to(high, rho)
    base = int(a.min())
    states: dict[tuple[int, int], int] = {(0, 0): 0}
    for lo, hi in zip((a - base).tolist(), (b - base).tolist(), strict=True):
        new: dict[tuple[int, int], int] = {}
        for (s, q), c in states.items():
            for v in range(lo, hi + 1):
                key, cube = (s + v, q + v * v), c + v**3
                if new.get(key, -1) < cube:
                    new[key] = cube
        states = new
    n, best = len(a), 0.0
    for (s, q), c in states.items():
        m = s / n
        var = q / n - m * m
        if var > 1e-12:
            best = max(best, (c / n - 3 * m * q / n + 2 * m**3) / var**1.5)
    return best


def skew_cap(n: int) -> float:
    return (n - 2) / math.sqrt(n - 1) if n > 1 else 0.0


def cochran(skew: float) -> int:
    """Least n over 25 times the squared skew."""
    return math.floor(25 * skew * skew) + 1


def n_required(skew: float) -> int:
    """Least n over 28 plus 25 times the squared skew."""
    return math.floor(28 + 25 * skew * skew) + 1


def by_stratum(df: DataFrame, value: str, stratum: str = "stratum") -> DataFrame:
    """(stratum, n, g1, required): every stratum's own sample-size rule, for each stratum's mean must be normal."""
    moments = df.groupBy(stratum).agg(F.count(value).alias("n"), F.skewness(value).alias("g1"))
    return moments.withColumn("required", F.least(F.col("n"), F.floor(28 + 25 * F.col("g1") * F.col("g1")) + 1))


def coverage(df: DataFrame, value: str, id_col: str, n: int, reps: int = 2000, seed: int = 42) -> DataFrame:
    """Share of samples of n items whose standardised mean lies within 1.96, with the finite population correction.

    The samples are successive blocks of one hashed permutation, as many as asked for or as there are; a bounded top-k
    finds them, and no item reaches the driver.
    """
    whole = df.agg(F.count(value).alias("big"), F.avg(value).alias("mu"), F.var_samp(value).alias("var"))
    size = df.count()
    reps = max(1, min(reps, size // n))
    w = Window.orderBy("perm_key")
    drawn = df.select(F.col(value).alias("x"), perm_key(F.col(id_col), seed).alias("perm_key")).orderBy("perm_key").limit(reps * n)
    dealt = drawn.withColumn("rep", F.floor((F.row_number().over(w) - 1) / n))
    means = dealt.groupBy("rep").agg(F.avg("x").alias("mean"))
    z = (F.col("mean") - F.col("mu")) / F.sqrt(F.col("var") / n * (1 - n / F.col("big")))
    return means.crossJoin(F.broadcast(whole)).agg(F.lit(n).cast("long").alias("n"), F.count("mean").alias("reps"), F.avg(F.when(F.abs(z) <= 1.96, 1.0).otherwise(0.0)).alias("coverage"))
