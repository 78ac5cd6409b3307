"""Stratified estimates, template statistics, allocation of samples, and the choice of the next sample."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from bestpick.operators.estimate import moments, total_variance


def strata_moments(sample: DataFrame, sizes: DataFrame, value: Column, stratum: str = "stratum") -> DataFrame:
    """(stratum, population, n, mean, var); both sides are one row for each stratum."""
    return sizes.join(sample.groupBy(stratum).agg(*moments(value)), stratum)


def total(strata: DataFrame) -> DataFrame:
    """Estimated total over strata and its variance."""
    size = F.col("population")
    part = F.when(F.col("n") >= size, F.lit(0.0)).otherwise(total_variance(size, F.col("n"), F.col("var")))
    return strata.agg(F.sum(size * F.col("mean")).alias("total"), F.sum(part).alias("variance"))


def split_variances(templates: DataFrame) -> DataFrame:
    """For ``templates(template, population, mean)`` ordered by mean: both sides' between-template variance at each cut.

    Two prefix sums give every cut in one pass; templates are few (one row each).
    """
    w = Window.orderBy("mean", "template").rowsBetween(Window.unboundedPreceding, 0)
    whole = Window.orderBy("mean", "template").rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    n, m = F.col("population").cast("double"), F.col("mean")
    sums = templates.select("template", F.row_number().over(Window.orderBy("mean", "template")).alias("cut"), F.count(F.lit(1)).over(whole).alias("all"), *(F.sum(x).over(v).alias(f"{k}{i}") for k, v in (("l", w), ("t", whole)) for i, x in enumerate((n, n * m, n * m * m))))

    def side(a: str, b: str | None, count: Column) -> Column:
        s = [F.col(f"{a}{i}") - (F.col(f"{b}{i}") if b else 0) for i in range(3)]
        return F.when((s[0] > 1) & (count > 1), F.greatest(F.lit(0.0), s[2] - s[1] * s[1] / s[0]) / (s[0] - 1)).otherwise(F.lit(0.0))

    return sums.filter("cut < all").select("cut", "template", side("l", None, F.col("cut")).alias("left_var"), side("t", "l", F.col("all") - F.col("cut")).alias("right_var"))


def next_cell(cells: DataFrame) -> DataFrame:
    """The cell whose next sample lowers the summed variance most; ``cells(cell, population, n, var)``."""
    gain = F.when(F.col("n") < F.col("population"), F.col("population").cast("double") * F.col("population") * F.col("var") / (F.col("n") * (F.col("n") + 1))).otherwise(F.lit(0.0))
    return cells.withColumn("gain", gain).agg(F.max_by("cell", F.struct("gain", "cell")).alias("cell"), F.max("gain").alias("gain"))


# ------------------------------------------------------------------ driver-side forms over few strata


def neyman(population: np.ndarray, spread: np.ndarray, n: int, floors: np.ndarray) -> np.ndarray:
    """Integer sizes in proportion to population times spread, at least the floors and at most the populations."""
    population, spread, floors = (np.asarray(x, float) for x in (population, spread, floors))
    floors = np.minimum(floors, population)
    n = min(max(n, floors.sum()), population.sum())
    weight, fixed, size = population * spread, np.zeros(len(population), bool), floors.copy()
    for _ in range(len(population) + 1):
        free = ~fixed
        if not free.any():
            break
        rest, w = n - size[fixed].sum(), weight[free]
        want = np.zeros(len(population))
        want[free] = rest * (w / w.sum() if w.sum() > 0 else population[free] / population[free].sum())
        low, high = free & (want < floors), free & (want > population)
        if not (low | high).any():
            size[free] = want[free]
            break
        # clamp the side that moves more: clamping both at once can overshoot
        if (floors - want)[low].sum() >= (want - population)[high].sum():
            size[low], fixed = floors[low], fixed | low
        else:
            size[high], fixed = population[high], fixed | high
    whole = np.floor(size + 1e-9)
    left = int(round(n - whole.sum()))
    order = np.lexsort((np.arange(len(size)), -(size - whole)))
    for i in [k for k in order if whole[k] < population[k]][: max(0, left)]:
        whole[i] += 1
    return whole.astype(int)


def variance_of(population: np.ndarray, var: np.ndarray, n: np.ndarray) -> float:
    population, var, n = (np.asarray(x, float) for x in (population, var, n))
    open_ = (n < population) & (n > 0)
    return float((population[open_] ** 2 * var[open_] * (1 / n[open_] - 1 / population[open_])).sum())


def samples_needed(population: np.ndarray, var: np.ndarray, target: float, floors: np.ndarray) -> tuple[int, np.ndarray]:
    """Least total whose Neyman allocation reaches the target variance, by binary search."""
    population, spread = np.asarray(population, float), np.sqrt(np.asarray(var, float))
    low, high = int(np.minimum(floors, population).sum()), int(population.sum())
    while low < high:
        mid = (low + high) // 2
        if variance_of(population, var, neyman(population, spread, mid, floors)) <= target:
            high = mid
        else:
            low = mid + 1
    return low, neyman(population, spread, low, floors)


@dataclass(frozen=True)
class Split:
    """A stratum cut in two after its ``cut`` first templates in the order of their means."""

    stratum: int
    cut: int
    left: tuple[int, ...]
    right: tuple[int, ...]
    needed: int


def template_stratum_var(population: np.ndarray, mean: np.ndarray, within: np.ndarray | None = None) -> float:
    """Variance of a stratum of whole templates from their means, with their own variances if given."""
    n = population.sum()
    if n <= 1:
        return 0.0
    centre = (population * mean).sum() / n
    spread = (population * (mean - centre) ** 2).sum()
    if within is not None:
        spread += (np.maximum(population - 1, 0) * within).sum()
    return float(spread / (n - 1))


def best_split(strata: list[tuple[int, ...]], population: np.ndarray, mean: np.ndarray, drawn: np.ndarray, target: float, n_min: int = 30, within: np.ndarray | None = None) -> Split | None:
    """The cut of one stratum between neighbouring templates that needs fewest samples, or None if none needs fewer.

    All arrays are by template; ``strata`` lists the templates of each stratum.  Only strata that are expected to get
    2 * n_min samples are cut, one at a time.
    """

    def state(groups: list[tuple[int, ...]]) -> tuple[int, np.ndarray]:
        sizes = np.array([population[list(g)].sum() for g in groups])
        var = np.array([template_stratum_var(population[list(g)], mean[list(g)], None if within is None else within[list(g)]) for g in groups])
        floors = np.array([max(n_min, drawn[list(g)].sum()) for g in groups])
        return samples_needed(sizes, var, target, floors)

    def cuts(group: tuple[int, ...]) -> tuple[list[int], np.ndarray, np.ndarray]:
        """Templates by mean, and for each cut the sums of N * s and of N * s * s over its two sides."""
        order = sorted(group, key=lambda t: (mean[t], t))
        size, m = population[order].astype(float), mean[order]
        own = np.maximum(size - 1, 0) * (0.0 if within is None else within[order])
        sides = []
        for flip in (slice(None), slice(None, None, -1)):
            n, a, b, c = (np.cumsum(x[flip])[:-1] for x in (size, size * m, size * m * m, own))
            var = np.where(n > 1, np.maximum(b - a * a / np.maximum(n, 1) + c, 0) / np.maximum(n - 1, 1), 0.0)
            sides.append((n[flip], var[flip]))
        return order, sum(n * np.sqrt(v) for n, v in sides), sum(n * v for n, v in sides)

    least, expected = state(strata)
    sizes = [population[list(g)].sum() for g in strata]
    var = [template_stratum_var(population[list(g)], mean[list(g)], None if within is None else within[list(g)]) for g in strata]
    root, whole = sum(n * np.sqrt(v) for n, v in zip(sizes, var, strict=True)), sum(n * v for n, v in zip(sizes, var, strict=True))
    todo = []
    for h, group in enumerate(strata):
        if expected[h] < 2 * n_min or len(group) < 2:
            continue
        order, a, b = cuts(group)
        a, b = a + root - sizes[h] * np.sqrt(var[h]), b + whole - sizes[h] * var[h]
        # no allocation reaches the target with fewer: the continuous optimum without floors and caps
        lower = a * a / np.maximum(target + b, 1e-300)
        todo += [(float(low) * (1 - 1e-9), h, cut + 1, order) for cut, low in enumerate(lower)]
    found = (least, -1, 0)
    best = None
    for low, h, cut, order in sorted(todo, key=lambda x: x[:3]):
        if low > found[0]:
            break
        left, right = tuple(order[:cut]), tuple(order[cut:])
        if min(population[list(left)].sum(), population[list(right)].sum()) < 2:
            continue
        needed = state([*strata[:h], left, right, *strata[h + 1 :]])[0]
        if needed < least and (best is None or (needed, h, cut) < found):
            found, best = (needed, h, cut), Split(h, cut, left, right, needed)
    return best
