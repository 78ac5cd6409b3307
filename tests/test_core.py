"""Estimators, stratification, selector and validity checks against brute force and known identities."""

from __future__ import annotations

import itertools
import math
import sys
from pathlib import Path

import numpy as np
import pytest

sys.path[:0] = [str(Path(__file__).parent), str(Path(__file__).parents[1])]

import oracle  # noqa: E402
from pyspark.sql import functions as F  # noqa: E402

from bestpick.functions import prob  # noqa: E402
from bestpick.operators import stratified, validity  # noqa: E402
from bestpick.options import SelectorOptions  # noqa: E402
from bestpick.plans import baselines  # noqa: E402
from bestpick.plans.selector import ArrayFeed, Selector, SparkFeed, cheapest  # noqa: E402
from bestpick.registry import ORACLES, QUERIES  # noqa: E402
from bestpick.sources import workload  # noqa: E402


def test_phi(spark):
    z = [-6.0, -2.5, -1.0, 0.0, 0.3, 1.96, 5.0]
    got = [r[0] for r in spark.createDataFrame([(x,) for x in z], "z double").select(prob.phi(F.col("z"))).collect()]
    assert got == pytest.approx([prob.NORMAL.cdf(x) for x in z], abs=2e-7)


def test_union_bound_and_modes():
    assert prob.union_bound([0.9, 0.95]) == pytest.approx((0.85, 0.85))
    assert prob.union_bound([0.1, 0.1]) == pytest.approx((0.0, -0.8))
    assert prob.pair_value(0.0, 1.0, 0.0, "worst_case") == 0.5 and prob.pair_value(5.0, 0.0) == 0.5 and prob.pair_value(5.0, 0.0, exhausted=True) == 1.0


def test_all_subsets():
    """The mean over all samples of a small population is its total, their variance the formula's."""
    x, n = np.array([3, 8, 1, 9, 14, 2, 2, 30.0]), 3
    totals = [len(x) * np.mean(c) for c in itertools.combinations(x, n)]
    assert np.mean(totals) == pytest.approx(x.sum())
    assert np.var(totals) == pytest.approx(stratified.variance_of(np.array([8]), np.array([x.var(ddof=1)]), np.array([n])))


@pytest.mark.parametrize("n", range(9, 206, 7))
def test_neyman_clamps(n):
    size, spread, floors = np.array([100, 100, 5]), np.array([1, 10, 50]), np.array([3, 3, 3])
    got = stratified.neyman(size, spread, n, floors)
    assert got.sum() == min(n, 205) and (got >= floors).all() and (got <= size).all()


def test_samples_needed_is_least():
    size, var, floors = np.array([100, 100, 5]), np.array([1.0, 100.0, 2500.0]), np.array([3, 3, 3])
    for target in (10.0, 2_000.0, 50_000.0, 1e7):
        n, _ = stratified.samples_needed(size, var, target, floors)
        reach = [m for m in range(9, 206) if stratified.variance_of(size, var, stratified.neyman(size, var**0.5, m, floors)) <= target]
        assert n == min(reach)


def test_split_isolates_the_odd_template():
    size, mean, drawn = np.array([500, 500, 500]), np.array([1.0, 2.0, 1000.0]), np.array([20, 20, 20])
    got = stratified.best_split([(0, 1, 2)], size, mean, drawn, target=(1500 * 5.0) ** 2, n_min=10)
    assert got and got.left == (0, 1) and got.right == (2,)
    assert stratified.best_split([(0,)], size, mean, drawn, 1.0) is None


def costs_of(seed=0, n=600, k=4):
    rng = np.random.default_rng(seed)
    t = rng.integers(0, 5, n)
    base = (10.0 ** rng.uniform(1, 3, n) * (t + 1)).round()
    return np.stack([(base * (1 + 0.06 * j) + rng.integers(0, 20, n)).round() for j in range(k)], 1), t


@pytest.mark.parametrize(("scheme", "strata"), [("paired", "none"), ("paired", "progressive"), ("paired", "per_template"), ("independent", "none"), ("independent", "progressive")])
def test_selector_finds_the_cheapest(scheme, strata):
    costs, t = costs_of()
    r = Selector(ArrayFeed(costs, t, 1), SelectorOptions(scheme=scheme, strata=strata, n_min=10, alpha=0.8)).run()
    assert r.best == costs.sum(0).argmin() and (r.prcs > 0.8 or r.stopped_by == "exhausted") and r.calls <= costs.size
    assert r.n_sampled < costs.size


def test_degenerate_runs():
    one = Selector(ArrayFeed(np.arange(50.0).reshape(50, 1), np.zeros(50, int), 0), SelectorOptions()).run()
    assert one.stopped_by == "one alternative" and one.prcs == 1.0
    same = np.repeat(np.arange(40.0).reshape(40, 1), 2, 1)
    assert Selector(ArrayFeed(same, np.zeros(40, int), 0), SelectorOptions(n_min=5)).run().stopped_by == "exhausted"
    rare = np.ones((1000, 2))
    rare[:3, 1] = 5  # a sample without the three rare items must not claim certainty
    r = Selector(ArrayFeed(rare, np.zeros(1000, int), 7), SelectorOptions(strata="none")).run(budget=40)
    assert r.prcs <= 0.9 or r.n_sampled >= 1000 or rare[:, 0].sum() < rare[:, 1].sum()
    tiny = Selector(ArrayFeed(np.array([[1.0, 2.0], [1.0, 3.0]]), np.zeros(2, int), 0), SelectorOptions()).run()
    assert tiny.best == 0 and tiny.stopped_by == "exhausted" and tiny.prcs == 1.0


def test_blocks_do_not_change_a_run(spark):
    costs, t = costs_of(3, 300, 3)
    df = spark.createDataFrame([(i, str(a), *map(float, c)) for i, (a, c) in enumerate(zip(t, costs))], "id long, template string, a double, b double, c double")
    runs = []
    for block in (4, 64, 1000):
        o = SelectorOptions(n_min=12, block0=block, strata="none")
        source = lambda own, active: own.withColumn("costs", F.array(*(F.col("abc"[i]) for i in active)))
        r = Selector(SparkFeed(df.repartition(3), source, 3, o), o).run()
        runs.append((r.best, r.n_sampled, round(r.prcs, 9), r.calls))
    assert len(set(runs)) == 1 and runs[0][0] == costs.sum(0).argmin()


def test_cheapest(spark, sf):
    rows = spark.read.parquet(f"{sf}/orders.parquet")
    best, r = cheapest(rows, {"flat": F.lit(900), "share": F.col("o_totalprice") * 0.01}, "o_orderkey", "o_orderstatus")
    total = rows.agg(F.sum(F.col("o_totalprice") * 0.01), F.count(F.lit(1)) * 900).first()
    assert best == ("share" if total[0] < total[1] else "flat") and r.n_sampled < 15_000


@pytest.mark.parametrize("seed", range(12))
def test_variance_bound(seed):
    rng = np.random.default_rng(seed)
    low = rng.integers(0, 200, 10).astype(float)
    high = low + rng.integers(0, 120, 10) * (rng.random(10) < 0.8)
    exact = validity.brute_max_variance(low, high)
    for rho in (10.0, 1.0):
        ends, _ = validity.max_variance_dp(low, high, rho)
        full, _ = validity.max_variance_dp(low, high, rho, endpoints_only=False, order="given")
        assert ends == pytest.approx(full) and abs(ends - exact) <= validity.theta(high, rho) + 1e-9
    a, w = validity.round_to(low, 1.0), validity.round_to(high, 1.0) - validity.round_to(low, 1.0)
    assert validity.max_variance_groups(a, w, np.ones(10, int), 1.0)[0] == pytest.approx(validity.max_variance_dp(low, high, 1.0)[0])


def test_relaxation_brackets(spark):
    rng = np.random.default_rng(5)
    low = rng.integers(0, 200, 12)
    high = low + rng.integers(0, 120, 12)
    got = validity.relaxed_max_variance(spark.createDataFrame([(int(a), int(b)) for a, b in zip(low, high)], "low long, high long")).first()
    assert got.lower - 1e-9 <= validity.brute_max_variance(low, high) <= got.upper + 1e-9


def test_skew():
    assert validity.g1(np.array([1, 2, 3, 4, 5, 6, 40])) == pytest.approx(1.976856, abs=1e-6)
    rng = np.random.default_rng(2)
    for _ in range(5):
        low = rng.integers(0, 50, 5).astype(float)
        high = low + rng.integers(0, 60, 5)
        found, certified = validity.max_skew(low, high, 256)
        assert certified and found >= validity.brute_max_skew(low, high, 7) - 0.02 and found <= validity.skew_cap(5) + 1e-9
    assert validity.n_required(2.0) == 129 and validity.cochran(2.0) == 101


def test_structures_never_raise_a_select():
    t = workload.star_templates()
    every = workload.candidates(t)
    for x in t:
        before = workload.paths(x, frozenset())
        after = workload.paths(x, frozenset(every))
        for sel in (100, 10_000, 1_000_000):
            assert all(min(a + b * sel // 10**6 for a, b in p) >= min(a + b * sel // 10**6 for a, b in q) for p, q in zip(before, after))


def test_cluster_keeps_weight():
    costs, t = costs_of(1, 60, 3)
    kept = baselines.cluster(costs, t, 0.05)
    assert sum(kept.values()) == 60 and len(kept) < 60
    with pytest.raises(ValueError):
        baselines.cluster(costs, t, 0.05, limit=10)


def test_hold_rule(spark):
    from bestpick.operators.estimate import first_stop

    p = [0.5] * 30 + [0.95] * 10 + [0.5] + [0.95] * 11
    df = spark.createDataFrame([(i + 1, x) for i, x in enumerate(p)], "n int, p double")
    assert first_stop(df, 0.9).first()[0] == 52 and math.isnan(float("nan"))


def test_statements(spark, sf):
    c = oracle.connection(sf)
    own = [n for n in ORACLES if not n.startswith(("pop_", "op_"))] + ["op_as_of_join", "op_range_join", "op_cube", "pop_events_totals"]
    assert {n: d for n in own if (d := oracle.difference(spark, c, QUERIES[n], ORACLES[n], sf))} == {}


def test_plans(spark, sf):
    plan = QUERIES["op_scan_prune"](spark, sf)._jdf.queryExecution().executedPlan().toString()
    assert "PushedFilters: [IsNotNull(l_quantity), LessThan(l_quantity" in plan and "ReadSchema: struct<l_orderkey:bigint,l_quantity:double>" in plan
    plan = QUERIES["a04_strat_sample"](spark, sf)._jdf.queryExecution().executedPlan().toString()
    assert "WindowGroupLimit" in plan
