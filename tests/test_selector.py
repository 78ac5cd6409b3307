"""Options of the selector, its sources on Spark, compression and prefix sums against plain versions."""

import itertools
import random
from dataclasses import replace

import numpy as np
import pytest
from pyspark.sql import functions as F

from bestpick.operators import estimate, sampling, validity
from bestpick.options import SelectorOptions
from bestpick.plans import baselines, experiments
from bestpick.plans.selector import ArrayFeed, Selector, SparkFeed, cheapest
from bestpick.sources import workload
from bestpick.streaming import streams


def _costs(seed=0, n=800, k=6, spread=0.03):
    rng = np.random.default_rng(seed)
    t = rng.integers(0, 4, n)
    base = (10.0 ** rng.uniform(1, 3, n) * (t + 1)).round()
    return np.stack([(base * (1 + spread * j) + rng.integers(0, 60, n)).round() for j in range(k)], 1), t


def _recomputed(s):
    """Totals and variances of the paired scheme from the drawn rows alone."""
    x, of = np.array(s.shared.rows), np.array(s.shared.of)
    total, var, best = np.zeros(s.k), np.zeros(s.k), s.shared.best
    for group in s.strata[0]:
        own, size = x[np.isin(of, group)], s.sizes[list(group)].sum()
        total += size * own.mean(0)
        d = own - own[:, [best]]
        if 1 < len(own) < size:
            var += size**2 * d.var(0, ddof=1) * (1 / len(own) - 1 / size)
    return total, var


@pytest.mark.parametrize("strata", ["none", "progressive", "per_template"])
def test_incremental_state_is_the_plain_one(strata):
    costs, t = _costs(4)
    s = Selector(ArrayFeed(costs, t, 2), SelectorOptions(strata=strata, eliminate=None, n_min=8))
    s.run(budget=170)
    total, var = _recomputed(s)
    assert s.shared.total == pytest.approx(total) and s.shared.var == pytest.approx(var, abs=1e-6)


def test_published_elimination_leaves_the_bound():
    costs, t = _costs(1, 3000, 40, 0.01)
    guarded, published = (Selector(ArrayFeed(costs, t, 5), SelectorOptions(elimination=e)).run() for e in ("guarded", "published"))
    assert published.calls <= guarded.calls and published.n_sampled <= guarded.n_sampled
    assert costs.sum(0)[published.best] <= costs.sum(0).min() * 1.02


def test_readmission():
    """The early items speak for alternative 1 and against 2; a new incumbent brings dropped rivals back, at the price of their calls."""
    rng = np.random.default_rng(0)
    n = 4000
    costs = np.stack([rng.normal(100, 5, n), rng.normal(100, 5, n), rng.normal(99.7, 5, n)], 1)
    s = Selector(ArrayFeed(costs, np.zeros(n, int), 3), SelectorOptions(strata="none", n_min=30))
    for _ in range(60):
        s._draw(0, 0)
    best, *_ = s.assess()
    other = (best + 1) % 3
    s.active[other], s.frozen[other], s.left_at[other] = False, 0.001, s.n_sampled
    for _ in range(40):
        s._draw(0, 0)
    before = s.calls
    assert s._readmit(best) and s.active.all() and s.frozen[other] == 0
    assert s.ledger["readmitted"] == 40 and s.calls == before + 40
    total, var = _recomputed(s)
    assert s.shared.total == pytest.approx(total) and s.shared.var == pytest.approx(var)


def test_feed_fills_dropped_alternatives(spark):
    costs, t = _costs(3, 200, 3)
    df = spark.createDataFrame([(i, str(a), *map(float, c)) for i, (a, c) in enumerate(zip(t, costs))], "id long, template string, a double, b double, c double")
    source = lambda own, active: own.withColumn("costs", F.array(*(F.col("abc"[i]) for i in active)))
    feed = SparkFeed(df.repartition(3), source, 3, SelectorOptions(block0=16))
    given = [feed.take(k, 0, np.array([True, False, True]), None)[1] for k in range(4)]
    feed.fill(1)
    whole = {tuple(c) for c in costs}
    assert all(tuple(x) in whole for rows in given for x in rows) and all(8 <= len(rows) <= 60 for rows in given)


def test_bounded_variance():
    rng = np.random.default_rng(3)
    for _ in range(10):
        low = rng.integers(0, 50, 9).astype(float)
        high = low + rng.integers(0, 40, 9)
        assert validity.relaxed_upper(low, high) >= validity.brute_max_variance(low, high) - 1e-9
        assert validity.relaxed_upper(low, low) == pytest.approx(low.var())
    costs, t = _costs(2)
    bound = validity.BoundedVariance(costs * 0.95, costs * 1.05, t)
    d = costs[:, 2] - costs[:, 0]
    assert bound(2, 0, (0, 1, 2, 3)) >= d.var(ddof=1) and bound(2, None, (1,)) >= costs[t == 1, 2].var(ddof=1)
    plain, safe = (Selector(ArrayFeed(costs, t, 1), SelectorOptions(variance=v), bound=bound).run() for v in ("sample", "bounded"))
    assert safe.n_sampled >= plain.n_sampled and safe.best == costs.sum(0).argmin()
    with pytest.raises(ValueError):
        Selector(ArrayFeed(costs, t, 1), SelectorOptions(variance="bounded"))


def test_pilot_by_skew():
    rng = np.random.default_rng(8)
    costs = np.stack([rng.lognormal(3, 1.2, 5000), rng.lognormal(3, 1.2, 5000) * 1.6], 1)
    one, two = (Selector(ArrayFeed(costs, np.zeros(5000, int), 1), SelectorOptions(strata="none", pilot=p)).run() for p in ("fixed", "skew"))
    assert two.n_sampled > one.n_sampled and two.n_sampled > 28


def test_overhead_shifts_the_samples():
    costs, t = _costs(6, 4000, 2, 0.01)
    t = t % 2
    options = SelectorOptions(strata="per_template", alpha=0.9999)
    drawn = []
    for weights in (None, np.array([25.0, 1.0])):
        s = Selector(ArrayFeed(costs, t, 2), options, weights)
        s.run(budget=300)
        drawn.append(s.shared.n_t[0])
    assert drawn[1] < drawn[0]


def test_a_sample_beyond_the_driver_ends_in_exact_totals(spark):
    rows = spark.range(3000).select(F.col("id"), (F.col("id") % 7).alias("a"), ((F.col("id") * 13) % 7).alias("b"))
    best, r = cheapest(rows, {"a": F.col("a") + 1, "b": F.col("b")}, "id", opts=SelectorOptions(alpha=1.0, max_driver_rows=500))
    assert best == "b" and r.stopped_by == "exact totals" and r.prcs == 1.0 and r.ledger["exact"] == 6000


@pytest.mark.parametrize("percent", [0.5, 20.0, 60.0, 100.0])
def test_top_cost(spark, percent):
    rng = random.Random(int(percent))
    rows = [(i, rng.choice([5, 5, 5, 70, 1000, rng.randint(1, 10**6)])) for i in range(400)]
    order, want, prior, total = sorted(rows, key=lambda r: (-r[1], r[0])), set(), 0, sum(c for _, c in rows)
    for i, c in order:
        if prior < total * percent / 100:
            want.add(i)
        prior += c
    df = spark.createDataFrame(rows, "id long, cost long")
    assert {r.id for r in baselines.top_cost(df, percent, cells=16).collect()} == want
    assert baselines.top_cost(df.limit(0), percent).count() == 0


def test_prefix_sums(spark):
    rng = random.Random(2)
    rows = [(k, rng.randint(1, 9)) for k in rng.sample(range(-5000, 5000), 500)]
    got = {r.k: r.before_n for r in estimate.prefixed(spark.createDataFrame(rows, "k long, n long"), "k", ["n"], 4).collect()}
    run, want = 0, {}
    for k, n in sorted(rows):
        want[k] = run
        run += n
    assert got == want


def test_statements_price_like_the_cost_model(spark, sf):
    for load, t in ((workload.star(spark, sf, 300), workload.star_templates()), (workload.trace(spark, sf, 300), workload.trace_templates())):
        designs = workload.pool(t, 3)
        held = workload.Statements(load)
        got = workload.costs(load, workload.coefficients(spark, t, designs)).agg(*(F.sum(F.get("costs", F.lit(i))) for i in range(3))).first()
        assert held.totals(t, dict.fromkeys(held.ids, 1), designs) == list(got)


def test_near_pool_is_near():
    t = workload.star_templates()
    designs = workload.near_pool(t, 100)
    costs = sorted(workload.expected_total(t, d) for d in designs)
    assert len(set(designs)) == 100 and costs[-1] <= costs[0] * 1.15 and costs[3] <= costs[0] * 1.05


def test_skew_of_groups_is_the_skew_of_items():
    rng = np.random.default_rng(1)
    low = rng.integers(0, 30, 7).astype(float)
    high, n = low + rng.integers(0, 30, 7), rng.integers(1, 4, 7)
    found = validity.max_skew_groups(low, high, n)
    assert found <= validity.skew_cap(int(n.sum())) + 1e-9
    assert found >= max(validity.g1(np.repeat(low, n)), validity.g1(np.repeat(high, n))) - 1e-9


def test_bootstrap_weights(spark):
    got = sampling.bootstrap(spark.range(4000), 5).groupBy("rep").agg(F.sum("weight").alias("n")).collect()
    assert len(got) == 5 and all(3700 < r.n < 4300 for r in got)


def test_late_rows_and_selection_on_a_stream(spark, sf):
    late = streams.late_counts(spark, sf).first()
    assert 0 < late.closed < late.events and late.dropped_groups > 0
    steps = streams.continuous_selection(spark, sf).orderBy("batch").collect()
    assert steps[-1].n == spark.read.parquet(f"{sf}/events.parquet").count() and steps[-1].prcs == 1.0
    assert [s.n for s in steps] == sorted(s.n for s in steps)


def test_orderings_of_the_tables(spark, sf):
    """The selector beats one sample without strata and equal allocation at the same sample size."""
    for kind in (experiments.x05, experiments.x06):
        got = {r.method: r for r in kind(spark, sf, 50, 40).collect()}
        assert got["selector"].true_prcs >= 0.85 > got["no_strata"].true_prcs and got["selector"].true_prcs > got["equal_allocation"].true_prcs
        assert got["selector"].max_delta <= got["no_strata"].max_delta


def test_all_options_find_the_cheapest():
    costs, t = _costs(9, 1500, 5, 0.08)
    base = SelectorOptions(n_min=12)
    for values in itertools.product(("between", "between+within"), ("hardest", "mean_abs", "cost")):
        r = Selector(ArrayFeed(costs, t, 4), replace(base, stratum_var=values[0], ranking=values[1])).run()
        assert r.best == 0


def test_a_store_prunes_its_files(spark, sf):
    from bestpick.sources import populations, store

    path = store.shared_folder(spark, "test-store")
    rows = populations.tariffs(spark, sf).withColumnRenamed("stratum", "template")
    store.save(rows, path, 8)
    held = spark.read.parquet(path)
    assert [r.id for r in store.first_n(held, 300, rows.count()).collect()] == [r.id for r in sampling.first_n(rows, 300).collect()]
    plan = store.first_n(held, 300, rows.count())._jdf.queryExecution().executedPlan().toString()
    assert "PushedFilters: [IsNotNull(perm_key), LessThan(perm_key" in plan


def test_extensions(spark, sf):
    from bestpick.operators import extensions

    r = extensions.sketches(spark, sf).first()
    assert abs(r.users_sketch - r.users) <= 0.05 * r.users and abs(r.median_sketch - r.median) <= 0.05 * r.median
