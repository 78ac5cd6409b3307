"""Baselines: exhaustive evaluation, allocation variants at equal sample size, and two workload compressors."""

from __future__ import annotations

import math

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def no_strata(costs: np.ndarray, n: int, rng: np.random.Generator) -> int:
    """Choice by one simple random sample."""
    return int(costs[rng.choice(len(costs), min(n, len(costs)), replace=False)].mean(0).argmin())


def equal_allocation(costs: np.ndarray, stratum: np.ndarray, n: int, rng: np.random.Generator) -> int:
    """Choice by the same number of items from every stratum; totals are weighted by stratum sizes."""
    total = np.zeros(costs.shape[1])
    groups = [np.flatnonzero(stratum == h) for h in np.unique(stratum)]
    for g in groups:
        m = min(len(g), max(1, n // len(groups)))
        total += len(g) * costs[rng.choice(g, m, replace=False)].mean(0)
    return int(total.argmin())


def top_cost(rows: DataFrame, percent: float, cost: str = "cost", id_col: str = "id", cells: int = 4096) -> DataFrame:
    """Compression by cost: items in descending cost while those before hold less than ``percent`` of the total.

    A prefix of a global order of integer costs, found without sorting: sums by cell of cost show the cell with the border,
    which is cut into cells again until it is one cost.  Ties at the border are settled by id.
    """
    c = F.col(cost)
    total, low, high = rows.agg(F.sum(c), F.min(c), F.max(c)).first()
    if not total:
        return rows.limit(0)
    quota, before = total * percent / 100.0, 0
    while low < high:
        width = -(-(high - low + 1) // cells)
        sums = rows.filter(c.between(low, high)).groupBy(F.expr(f"({cost} - {low}) div {width}").alias("cell")).agg(F.sum(c).alias("sum")).collect()
        for cell, own in sorted(map(tuple, sums), reverse=True):
            if before + own >= quota:
                break
            before += own
        low, high = low + cell * width, min(high, low + (cell + 1) * width - 1)
    ties = max(0, math.ceil((quota - before) / low)) if low > 0 else rows.count()
    return rows.filter(c > low).union(rows.filter(c == low).orderBy(id_col).limit(ties))


def cluster(costs: np.ndarray, group: np.ndarray, max_rise: float, limit: int = 20_000) -> dict[int, int]:
    """Compression by clustering: item to weight of the kept items.

    Pairs inside a group merge by ascending distance (summed cost differences over the probe alternatives) while the
    weighted distance stays under ``max_rise`` of the total.  Quadratic in a group, hence refused over ``limit`` items.
    """
    if len(costs) > limit:
        raise ValueError("clustering compares all pairs of a group; use a smaller load")
    weight = np.ones(len(costs), int)
    alive = np.ones(len(costs), bool)
    budget, pairs = max_rise * costs[:, 0].sum(), []
    for g in np.unique(group):
        own = np.flatnonzero(group == g)
        d = np.abs(costs[own][:, None, :] - costs[own][None, :, :]).sum(2)
        i, j = np.triu_indices(len(own), 1)
        pairs.append(np.column_stack((d[i, j], own[i], own[j])))
    for d, i, j in sorted(map(tuple, np.concatenate(pairs))) if pairs else []:
        i, j = int(i), int(j)
        if alive[i] and alive[j]:
            keep, gone = (i, j) if weight[i] >= weight[j] else (j, i)
            if d * weight[gone] > budget:
                continue
            budget -= d * weight[gone]
            weight[keep] += weight[gone]
            alive[gone] = False
    return {int(i): int(weight[i]) for i in np.flatnonzero(alive)}


def greedy_design(costs_of, every: list, budget: int) -> frozenset:
    """A design grown by the structure that saves most, until ``budget`` structures or no saving.

    ``costs_of(designs)`` gives the (weighted) total of the tuned load under each design.
    """
    design: frozenset = frozenset()
    now = costs_of([design])[0]
    while len(design) < budget:
        rest = [s for s in every if s not in design]
        totals = costs_of([design | {s} for s in rest])
        i = int(np.argmin(totals))
        if totals[i] >= now:
            break
        design, now = design | {rest[i]}, totals[i]
    return design
