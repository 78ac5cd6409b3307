"""The experiments as queries: Monte-Carlo repetitions are rows that executors work on beside a small cost matrix."""

from __future__ import annotations

import time
from collections.abc import Iterator
from dataclasses import replace
from functools import reduce

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from bestpick.operators import bounds, validity
from bestpick.options import SelectorOptions
from bestpick.plans import baselines
from bestpick.plans.selector import ArrayFeed, Selector
from bestpick.sources import workload as W

SCHEMES = {"independent": ("independent", "none"), "independent_strata": ("independent", "progressive"), "paired": ("paired", "none"), "paired_strata": ("paired", "progressive"), "independent_fine": ("independent", "per_template"), "paired_fine": ("paired", "per_template")}


def simulate(spark: SparkSession, costs: np.ndarray, template: np.ndarray, reps: int, one_rep, schema: str) -> DataFrame:
    """``one_rep(costs, template, rep)`` yields dicts; the matrix is broadcast (its size is checked where it is made)."""
    held = spark.sparkContext.broadcast((costs, template))

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        c, t = held.value
        names = [x.split()[0] for x in schema.split(", ")]
        for batch in batches:
            rows = [r for rep in batch["id"] for r in one_rep(c, t, int(rep))]
            yield pd.DataFrame(rows, columns=names)

    return spark.range(0, reps, 1, min(reps, 4 * spark.sparkContext.defaultParallelism)).mapInPandas(run, schema)


def curve(spark: SparkSession, costs: np.ndarray, template: np.ndarray, budgets: list[int], schemes: list[str], reps: int) -> DataFrame:
    """True probability of a correct selection by scheme and number of what-if calls."""
    best = costs.sum(0)

    def one(c, t, rep):
        for name in schemes:
            scheme, strata = SCHEMES[name]
            for calls in budgets:
                budget = calls // c.shape[1] if scheme == "paired" else calls
                o = SelectorOptions(scheme=scheme, strata=strata, eliminate=None, seed=rep, n_min=min(30, max(2, budget // (1 if scheme == "paired" else c.shape[1]))))
                if strata == "per_template":
                    cells = len(np.unique(t)) * (1 if scheme == "paired" else c.shape[1])
                    o = replace(o, n_min=max(2, budget // cells))
                r = Selector(ArrayFeed(c, t, rep), o).run(budget=budget)
                yield {"scheme": name, "calls": calls, "correct": float(best[r.best] == best.min()), "excess": float(best[r.best] / best.min() - 1)}

    got = simulate(spark, costs, template, reps, one, "scheme string, calls long, correct double, excess double")
    return got.groupBy("scheme", "calls").agg(F.round(F.avg("correct"), 4).alias("true_prcs"), F.round(F.max("excess"), 6).alias("max_delta"), F.count(F.lit(1)).alias("reps"))


def multi(spark: SparkSession, costs: np.ndarray, template: np.ndarray, reps: int, opts: SelectorOptions | None = None) -> DataFrame:
    """Selector against two allocation baselines with the same number of samples."""
    best, opts = costs.sum(0), opts or SelectorOptions()

    def one(c, t, rep):
        s = Selector(ArrayFeed(c, t, rep), opts)
        r = s.run()
        stratum = np.zeros(len(t), int)
        for h, group in enumerate(s.strata[0]):
            stratum[np.isin(t, group)] = h
        rng = np.random.default_rng(10_000 + rep)
        picks = {"selector": r.best, "no_strata": baselines.no_strata(c, max(2, r.calls // c.shape[1]), rng), "equal_allocation": baselines.equal_allocation(c, stratum if len(s.strata[0]) > 1 else t, max(2, r.calls // c.shape[1]), rng)}
        for name, j in picks.items():
            yield {"method": name, "correct": float(best[j] <= best.min() + opts.delta), "excess": float(best[j] / best.min() - 1), "estimate": r.prcs, "n": r.n_sampled, "calls": r.calls, "active": r.active}

    schema = "method string, correct double, excess double, estimate double, n long, calls long, active long"
    got = simulate(spark, costs, template, reps, one, schema)
    return got.groupBy("method").agg(F.round(F.avg("correct"), 4).alias("true_prcs"), F.round(F.max("excess"), 6).alias("max_delta"), F.round(F.avg("n"), 1).alias("mean_n"), F.round(F.avg("calls"), 1).alias("mean_calls"), F.round(F.avg("active"), 2).alias("mean_active"), F.round(F.avg("estimate"), 4).alias("mean_estimate"))


def _load(spark: SparkSession, sf_dir: str, kind: str, n: int, k: int):
    designs = W.pool(W.star_templates() if kind == "star" else W.trace_templates(), k)
    return (*W.matrix(spark, sf_dir, kind, n, designs), designs)


BUDGETS = [60, 100, 150, 200, 260, 400]


def _pair(spark, sf_dir, kind, n, gap, overlap, views, schemes, reps):
    costs, template, designs = _load(spark, sf_dir, kind, n, 60)
    if views is not None:  # designs without views stand beside the given ones
        bare = [frozenset(s for s in d if s.kind != "view") for d in designs[:30]]
        designs = designs[:30] + bare
        costs, template = W.matrix(spark, sf_dir, kind, n, designs)
    i, j = W.find_pair(costs, designs, gap, overlap, views)
    return curve(spark, costs[:, [i, j]], template, BUDGETS, schemes, reps)


def x01(spark, sf_dir, reps=40):
    """Easy pair: a gap near 7 %, index-only against views."""
    return _pair(spark, sf_dir, "star", 13_000, 0.07, "low", True, ["independent", "independent_strata", "paired", "paired_strata"], reps)


def x02(spark, sf_dir, reps=40):
    """Progressive against fine strata on the easy pair."""
    return _pair(spark, sf_dir, "star", 13_000, 0.07, "low", True, ["independent_strata", "independent_fine", "paired_strata", "paired_fine"], reps)


def x03(spark, sf_dir, reps=40):
    """Hard pair with shared structures."""
    return _pair(spark, sf_dir, "star", 13_000, 0.015, "high", False, ["independent", "independent_strata", "paired", "paired_strata"], reps)


def x04(spark, sf_dir, reps=40):
    """Hard pair on the trace with little overlap."""
    return _pair(spark, sf_dir, "trace", 6_000, 0.008, "low", None, ["independent", "independent_strata", "paired", "paired_strata"], reps)


PUBLISHED = SelectorOptions(elimination="published")


def _many(spark, sf_dir, kind, n, k, reps):
    """k designs with many near ties, the published level of elimination."""
    designs = W.near_pool(W.star_templates() if kind == "star" else W.trace_templates(), k)
    costs, template = W.matrix(spark, sf_dir, kind, n, designs)
    return multi(spark, costs, template, reps, PUBLISHED).withColumn("k", F.lit(k))


def x05(spark, sf_dir, k=50, reps=40):
    """Selector, no strata and equal allocation at equal sample size on the star load."""
    return _many(spark, sf_dir, "star", 13_000, k, reps)


def x06(spark, sf_dir, k=50, reps=40):
    """The same on the trace."""
    return _many(spark, sf_dir, "trace", 6_000, k, reps)


def intervals(spark, sf_dir, n: int | None = None, designs: list | None = None) -> DataFrame:
    """(id, template, low, high) of the star load: all useful structures against none.

    With ``designs`` to choose from: all structures that one of them has, against the base design that all of them share.
    """
    t = W.star_templates()
    ends = [frozenset(W.candidates(t)), frozenset()] if designs is None else [frozenset().union(*designs), designs[0].intersection(*designs)]
    got = W.costs(W.star(spark, sf_dir, n), W.coefficients(spark, t, ends))
    return got.select("id", "template", F.get("costs", F.lit(0)).alias("low"), F.get("costs", F.lit(1)).alias("high"))


def x07(spark, sf_dir, n=100_000, states=20_000):
    """Seconds, states and error of the variance bound for three grids in the ratio 10 : 1 : 0.1."""
    b = intervals(spark, sf_dir, n).cache()
    width = b.agg(F.sum(F.col("high") - F.col("low"))).first()[0]
    rows = []
    for factor in (10.0, 1.0, 0.1):
        rho = max(1.0, float(width) / states * factor)
        start = time.perf_counter()
        g = validity.interval_groups(b, rho).toPandas()
        value, count = validity.max_variance_groups(g.low_r.to_numpy(), g.width.to_numpy(), g.n.to_numpy(), rho)
        high = (g.low_r + g.width).to_numpy() * rho
        theta = float(2 / g.n.sum() * (g.n.to_numpy() * (rho * high + rho * rho / 4)).sum())
        rows.append((factor, rho, round(time.perf_counter() - start, 3), count, value, theta))
    b.unpersist()
    return spark.createDataFrame(rows, "factor double, rho double, seconds double, states long, max_variance double, theta double")


def x08(spark, sf_dir, sizes=(13_000, 131_000), loose=(0.0, 20.0), k=50):
    """Share of the load that the sample-size rule asks for, by the largest skew that the intervals allow.

    Intervals are those of k near-tied designs; ``loose`` widens them by so many percent.  Loads end where the table does.
    """
    rows, designs = [], W.near_pool(W.star_templates(), k)
    for n in sizes:
        exact = intervals(spark, sf_dir, n, designs).cache()
        for percent in loose:
            b = bounds.widen(exact, percent) if percent else exact
            top = b.agg(F.max("high"), F.count("high")).first()
            rho = max(1.0, float(top[0]) / 500)
            g = validity.interval_groups(b, rho).toPandas()  # at most 500 * 500 groups, whatever the load
            skew = validity.max_skew_groups(g.low_r.to_numpy(float), (g.low_r + g.width).to_numpy(float), g.n.to_numpy())
            rows.append((n, top[1], percent, len(g), skew, validity.n_required(skew), validity.n_required(skew) / top[1]))
        exact.unpersist()
    return spark.createDataFrame(rows, "asked long, n long, widened double, groups long, g1max double, required long, share double")


def x09(spark, sf_dir, n=2_000, percent=20.0, structures=8):
    """Design tuned on the costliest statements against designs tuned on random subsets of the same size."""
    t = W.star_templates()
    every = W.candidates(t)
    load = W.star(spark, sf_dir, n)
    base = W.costs(load, W.coefficients(spark, t, [frozenset()])).select("id", "template", F.get("costs", F.lit(0)).alias("cost")).cache()
    ids = {"top_cost": [r.id for r in baselines.top_cost(base.select("id", "cost"), percent).select("id").collect()]}
    rng, whole = np.random.default_rng(42), base.select("id").toPandas()["id"].to_numpy()
    for i in range(5):
        ids[f"random_{i}"] = rng.choice(whole, len(ids["top_cost"]), replace=False).tolist()
    rows, templates = [], load.select("id", "template").toPandas()
    statements = W.Statements(load)

    for name, own in ids.items():
        design = baselines.greedy_design(lambda ds, own=own: statements.totals(t, dict.fromkeys(own, 1), ds), every, structures)
        full = statements.totals(t, dict.fromkeys(whole, 1), [frozenset(), design])
        seen = templates[templates.id.isin(own)].template.nunique()
        rows.append((name, len(own), seen, round(seen / templates.template.nunique(), 4), round(float(1 - full[1] / full[0]), 4)))
    base.unpersist()
    return spark.createDataFrame(rows, "method string, n long, templates long, coverage double, improvement double")


def x12(spark, sf_dir, pools=20):
    """Sample share at the stop for different candidate sets: it varies, so it cannot be fixed up front."""
    t, rows = W.star_templates(), []
    for seed in range(pools):
        costs, template = W.matrix(spark, sf_dir, "star", 6_000, W.near_pool(t, 10, seed, 6 + seed % 12))
        r = Selector(ArrayFeed(costs, template, seed), SelectorOptions()).run()
        rows.append((seed, r.n_sampled, round(r.n_sampled / len(costs), 5), bool(costs.sum(0)[r.best] == costs.sum(0).min())))
    return spark.createDataFrame(rows, "pool int, n long, share double, correct boolean")


def _ablation(spark, sf_dir, k, reps, variants: dict[str, SelectorOptions], kind="star", n=13_000) -> DataFrame:
    costs, template = W.matrix(spark, sf_dir, kind, n, W.near_pool(W.star_templates() if kind == "star" else W.trace_templates(), k))
    out = [multi(spark, costs, template, reps, o).filter("method = 'selector'").withColumn("variant", F.lit(name)) for name, o in variants.items()]
    return reduce(DataFrame.union, out)


def x13(spark, sf_dir, k=50, reps=40):
    """Elimination: none, guarded by the union bound, and at the published level."""
    return _ablation(spark, sf_dir, k, reps, {"none": SelectorOptions(eliminate=None), "guarded": SelectorOptions(), "published": PUBLISHED})


def ablations(spark, sf_dir, k=20, reps=24):
    """Options of the selector one by one, beside the default."""
    base = SelectorOptions()
    variants = {"default": base, "hold 0": replace(base, hold=0), "between only": replace(base, stratum_var="between"), "rank by mean_abs": replace(base, ranking="mean_abs"), "rank by cost": replace(base, ranking="cost"), "worst case, delta 1 %": replace(base, prob_mode="worst_case"), "pilot by skew": replace(base, pilot="skew"), "no readmission": replace(base, readmit=False), "no strata": replace(base, strata="none"), "fine strata": replace(base, strata="per_template")}
    costs, template = W.matrix(spark, sf_dir, "star", 13_000, W.near_pool(W.star_templates(), k))
    variants["worst case, delta 1 %"] = replace(variants["worst case, delta 1 %"], delta=float(costs.sum(0).min() * 0.01))
    out = [multi(spark, costs, template, reps, o).filter("method = 'selector'").withColumn("variant", F.lit(name)) for name, o in variants.items()]
    return reduce(DataFrame.union, out)


def x15(spark, sf_dir, k=6, reps=24, n=2_000, percent=(1.0, 10.0)):
    """Sample against bounded variance, hold rule on and off: estimated and true probability, and calls.

    Each cost is known to lie within so many percent of its value; the greatest variances of differences follow from that.
    """
    costs, template = W.matrix(spark, sf_dir, "star", n, W.near_pool(W.star_templates(), k))
    best = costs.sum(0)

    def one(c, t, rep):
        held = {"sample": None} | {f"bounded, {p:g} %": validity.BoundedVariance(c * (1 - p / 100), c * (1 + p / 100), t) for p in percent}
        for variance, bound in held.items():
            for hold in (0, 10):
                r = Selector(ArrayFeed(c, t, rep), SelectorOptions(variance="bounded" if bound else "sample", hold=hold), bound=bound).run()
                yield {"variance": variance, "hold": hold, "estimate": r.prcs, "correct": float(best[r.best] == best.min()), "n": r.n_sampled, "calls": r.calls}

    got = simulate(spark, costs, template, reps, one, "variance string, hold long, estimate double, correct double, n long, calls long")
    return got.groupBy("variance", "hold").agg(F.round(F.avg("estimate"), 4).alias("estimate"), F.round(F.avg("correct"), 4).alias("true_prcs"), F.round(F.avg("n"), 1).alias("mean_n"), F.round(F.avg("calls"), 1).alias("mean_calls"))


def overhead(spark, sf_dir, k=50, reps=8):
    """Seconds of the selector for a step, beside the seconds of one call of Spark's optimizer."""
    costs, template, _ = _load(spark, sf_dir, "star", 13_000, k)

    def one(c, t, rep):
        r = Selector(ArrayFeed(c, t, rep), SelectorOptions()).run()
        yield {"steps": r.n_sampled, "seconds": r.seconds, "calls": r.calls}

    call = time.perf_counter()
    spark.read.parquet(f"{sf_dir}/orders.parquet").createOrReplaceTempView("bestpick_orders")
    for _ in range(5):
        spark.sql("EXPLAIN COST SELECT o_custkey, sum(o_totalprice) FROM bestpick_orders GROUP BY 1").first()
    call = (time.perf_counter() - call) / 5
    got = simulate(spark, costs, template, reps, one, "steps long, seconds double, calls long")
    return got.agg(F.sum("steps").alias("steps"), F.sum("calls").alias("calls"), (F.sum("seconds") / F.sum("steps")).alias("seconds_a_step")).withColumn("seconds_a_call", F.lit(call))


def elimination_curve(spark, sf_dir, k=50, seed=1):
    """Alternatives still active after every item."""
    costs, template = W.matrix(spark, sf_dir, "star", 13_000, W.near_pool(W.star_templates(), k))
    return Selector(ArrayFeed(costs, template, seed), PUBLISHED).run(keep_steps=True).trace_df(spark)


def sensitivity(spark, sf_dir, n=2_000):
    """Compression up front, by its parameter: what is kept of the load, of its templates and of its cost."""
    base = W.costs(W.star(spark, sf_dir, n), W.coefficients(spark, W.star_templates(), [frozenset()])).select("id", "template", F.get("costs", F.lit(0)).alias("cost"))
    every, out = base.agg(F.count(F.lit(1)).alias("all_n"), F.countDistinct("template").alias("all_templates"), F.sum("cost").alias("all_cost")), []
    for percent in (5.0, 10.0, 20.0, 40.0, 80.0):
        kept = baselines.top_cost(base, percent).agg(F.count(F.lit(1)).alias("n"), F.countDistinct("template").alias("templates"), F.sum("cost").alias("cost"))
        out.append(kept.crossJoin(every).select(F.lit(percent).alias("percent"), "n", "templates", F.round(F.col("n") / F.col("all_n"), 4).alias("share"), F.round(F.col("templates") / F.col("all_templates"), 4).alias("coverage"), F.round(F.col("cost") / F.col("all_cost"), 4).alias("cost_share")))
    return reduce(DataFrame.union, out)


def tightness(spark, sf_dir, states=20_000):
    """Greatest variance with its error, and by how much it exceeds the true variance of the costs between the bounds."""
    t = W.star_templates()
    got = W.costs(W.star(spark, sf_dir), W.coefficients(spark, t, [frozenset(W.candidates(t)), frozenset(), W.pool(t, 1)[0]])).select("id", "template", *(F.get("costs", F.lit(i)).alias(c) for i, c in enumerate(("low", "high", "cost"))))
    rho = validity.pick_rho(got, states)
    g = validity.interval_groups(got, rho).toPandas()
    value, _ = validity.max_variance_groups(g.low_r.to_numpy(), g.width.to_numpy(), g.n.to_numpy(), rho)
    high, n = (g.low_r + g.width).to_numpy() * rho, g.n.to_numpy()
    theta = float(2 / n.sum() * (n * (rho * high + rho * rho / 4)).sum())
    return got.agg(F.var_pop("cost").alias("variance")).select("variance", F.lit(value).alias("greatest"), F.lit(theta).alias("theta"), (F.lit(value) / F.col("variance")).alias("excess"))


def x10(spark, sf_dir, n=2_000, rise=0.05):
    """Clustering against a random sample of the same size: improvement over the whole load of the design tuned on each."""
    t = W.star_templates()
    every = W.candidates(t)
    probes = [frozenset(), frozenset(every), *W.pool(t, 4)]
    costs, template = W.matrix(spark, sf_dir, "star", n, probes)
    kept = baselines.cluster(costs, template, rise)
    statements, rng = W.Statements(W.star(spark, sf_dir, n)), np.random.default_rng(42)
    loads = {"cluster": {statements.ids[i]: w for i, w in kept.items()}, "sample": dict.fromkeys(rng.choice(statements.ids, len(kept), replace=False), 1), "all": dict.fromkeys(statements.ids, 1)}
    rows = []
    for name, own in loads.items():
        design = baselines.greedy_design(lambda ds, own=own: statements.totals(t, own, ds), every, 8)
        full = statements.totals(t, loads["all"], [frozenset(), design])
        rows.append((name, len(own), round(float(1 - full[1] / full[0]), 4)))
    return spark.createDataFrame(rows, "method string, n long, improvement double")


def x11(spark, sf_dir, sizes=(500, 1000, 2000)):
    """Preprocessing: pair distances and seconds of clustering against calls and seconds of the selector, by load size."""
    t, rows = W.star_templates(), []
    for n in sizes:
        costs, template = W.matrix(spark, sf_dir, "star", n, W.pool(t, 4))
        start = time.perf_counter()
        baselines.cluster(costs, template, 0.05)
        middle = time.perf_counter()
        r = Selector(ArrayFeed(costs, template, 0), SelectorOptions()).run()
        pairs = int(sum(c * (c - 1) // 2 for c in np.bincount(template)))
        rows.append((n, pairs, round(middle - start, 3), r.calls, round(time.perf_counter() - middle, 3)))
    return spark.createDataFrame(rows, "n long, distances long, cluster_seconds double, calls long, selector_seconds double")


def x14(spark, sf_dir):
    """Why pairing works: variance of the difference over the sum of variances, correlation, by overlap of the designs."""
    rows = []
    for kind, n, gap, overlap in (("star", 6_000, 0.07, "low"), ("star", 6_000, 0.015, "high"), ("trace", 6_000, 0.008, "low")):
        costs, _, designs = _load(spark, sf_dir, kind, n, 30)
        i, j = W.find_pair(costs, designs, gap, overlap)
        a, b = costs[:, i], costs[:, j]
        rows.append((kind, overlap, float(b.sum() / a.sum() - 1), float((a - b).var() / (a.var() + b.var())), float(np.corrcoef(a, b)[0, 1])))
    return spark.createDataFrame(rows, "load string, overlap string, gap double, variance_ratio double, correlation double")


def calibration(spark, sf_dir, reps=60, n=80):
    """Estimated against true probability, by tenth of the estimate, for the paired choice after n samples."""
    costs, template, _ = _load(spark, sf_dir, "star", 6_000, 6)
    best = costs.sum(0)

    def one(c, t, rep):
        r = Selector(ArrayFeed(c, t, rep), SelectorOptions(strata="none", eliminate=None)).run(budget=n)
        yield {"estimate": r.prcs, "correct": float(best[r.best] == best.min())}

    got = simulate(spark, costs, template, reps, one, "estimate double, correct double")
    return got.groupBy(F.floor(F.col("estimate") * 10).alias("tenth")).agg(F.round(F.avg("estimate"), 4).alias("estimate"), F.round(F.avg("correct"), 4).alias("true_prcs"), F.count(F.lit(1)).alias("reps"))
