"""All queries of the library's own operators by name, with their DuckDB statements."""

from __future__ import annotations

from collections.abc import Callable
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from bestpick.functions import prob
from bestpick.functions.keys import cutoff
from bestpick.operators import estimate as E
from bestpick.operators import bounds, extensions, relational, sampling, stratified, validity
from bestpick.options import SelectorOptions
from bestpick.plans import baselines, compare, experiments
from bestpick.plans.selector import cheapest
from bestpick.sources import cost, store
from bestpick.sources import populations as P
from bestpick.sources import workload as W
from bestpick.streaming import streams

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLES: dict[str, str] = {}
N = 200
_DESIGNS = W.pool(W.star_templates(), 4)
FX = P.TARIFFS_SQL
_KEYED = f"SELECT *, md5('42:' || id) AS perm_key FROM ({FX})"
_SAMPLE = f"SELECT * FROM ({_KEYED}) ORDER BY perm_key LIMIT {N}"
_R = "round({}, 4)"


def add(name: str, query: Query, sql: str | None = None) -> None:
    QUERIES[name] = query
    if sql:
        ORACLES[name] = sql


def _r(df: DataFrame, digits: int = 4) -> DataFrame:
    return df.select(*(F.round(c, digits).alias(c) if t == "double" else c for c, t in df.dtypes))


def _sample(s: SparkSession, d: str, seed: int | str = 42) -> DataFrame:
    return sampling.first_n(P.tariffs(s, d), N, seed=seed)


def _count(s: SparkSession, d: str) -> int:
    return s.read.parquet(f"{d}/orders.parquet").count()


# ------------------------------------------------------------------ totals and samples
_TOTALS = f"SELECT config, sum(cost)::BIGINT AS total FROM (UNPIVOT ({FX}) ON c0, c1, c2 INTO NAME config VALUE cost) GROUP BY config"
add("a02_totals", lambda s, d: E.totals(P.tariffs(s, d), P.NAMES), _TOTALS)
add("a03_sample", lambda s, d: _sample(s, d).select("id", "perm_key"), f"SELECT id, perm_key FROM ({_SAMPLE})")
add("a04_strat_sample", lambda s, d: sampling.first_n_per(P.tariffs(s, d), 10).select("id", "stratum"), f"SELECT id, stratum FROM (SELECT *, row_number() OVER (PARTITION BY stratum ORDER BY perm_key) AS r FROM ({_KEYED})) WHERE r <= 10")
add("a05_cutoff_sample", lambda s, d: sampling.below(P.tariffs(s, d), 1, 50).select("id"), f"SELECT id FROM ({_KEYED}) WHERE perm_key < '{cutoff(1, 50)}'")


def _a06(s, d):
    n, out = _count(s, d), None
    for i, c in enumerate(P.NAMES):
        own = sampling.first_n(P.tariffs(s, d), N, seed=f"42:{i}").agg(*E.moments(F.col(c)))
        one = own.select(F.lit(c).alias("config"), (F.col("mean") * n).alias("estimate"), E.total_variance(F.lit(n), F.col("n"), F.col("var")).alias("variance"))
        out = one if out is None else out.union(one)
    return out.select("config", F.round("estimate", 2).alias("estimate"), F.round(F.sqrt("variance"), 2).alias("se"))


def _ind_sql(i: int) -> str:
    c = f"c{i}"
    return f"SELECT '{c}' AS config, (SELECT count(*) FROM orders) * avg({c}) AS estimate, sqrt((SELECT count(*) FROM orders)::DOUBLE * (SELECT count(*) FROM orders) * var_samp({c}) * (1.0 / {N} - 1.0 / (SELECT count(*) FROM orders))) AS se, avg({c}) AS mean FROM (SELECT * FROM ({FX}) ORDER BY md5('42:{i}:' || id) LIMIT {N})"


add("a06_independent", _a06, "SELECT config, round(estimate, 2) AS estimate, round(se, 2) AS se FROM (" + " UNION ALL ".join(_ind_sql(i) for i in range(3)) + ")")


def _a10(mode: str, delta: float):
    def run(s, d):
        x, y = (sampling.first_n(P.tariffs(s, d), N, seed=f"42:{i}") for i in (0, 1))
        return _r(E.independent(x, y, "c0", "c1", _count(s, d), delta, mode), 6).select("chosen", F.round("gap", 2).alias("gap"), F.round("se", 2).alias("se"), "p")

    return run


def _a10_sql(mode: str, delta: float) -> str:
    top = f"(gap + {delta})" if mode == "observed" else f"{delta}::DOUBLE"
    return f"WITH x AS ({_ind_sql(0)}), y AS ({_ind_sql(1)}), z AS (SELECT CASE WHEN x.mean <= y.mean THEN 'c0' ELSE 'c1' END AS chosen, abs(x.estimate - y.estimate) AS gap, sqrt(x.se * x.se + y.se * y.se) AS se FROM x, y) SELECT chosen, round(gap, 2) AS gap, round(se, 2) AS se, round({prob.phi_sql(f'({top} / se)')}, 6) AS p FROM z"


add("a10_pair_independent", _a10("observed", 0.0), _a10_sql("observed", 0.0))
add("a11_pair_worst_case", _a10("worst_case", 1_000_000.0), _a10_sql("worst_case", 1_000_000.0))
_PAIRED = f"""WITH sm AS ({_SAMPLE}), cnt AS (SELECT count(*)::DOUBLE AS big FROM orders), t AS (SELECT sum(c0) AS t0, sum(c1) AS t1, sum(c2) AS t2 FROM sm),
 best AS (SELECT CASE WHEN t0 <= t1 AND t0 <= t2 THEN 'c0' WHEN t1 <= t2 THEN 'c1' ELSE 'c2' END AS b FROM t),
 l AS (SELECT id, config, cost FROM (UNPIVOT (SELECT id, c0, c1, c2 FROM sm) ON c0, c1, c2 INTO NAME config VALUE cost)),
 df AS (SELECT r.config AS rival, b.b AS chosen, (r.cost - c.cost)::DOUBLE AS x FROM best b JOIN l c ON c.config = b.b JOIN l r ON r.id = c.id AND r.config <> b.b),
 g AS (SELECT chosen, rival, count(*)::BIGINT AS n, avg(x) * any_value(big) AS gap, sqrt(any_value(big) * any_value(big) * var_samp(x) * (1.0 / count(*) - 1.0 / any_value(big))) AS se FROM df, cnt GROUP BY chosen, rival)"""
add("a13_paired", lambda s, d: E.paired(_sample(s, d), P.NAMES, _count(s, d)).select("chosen", "rival", "n", F.round("gap", 2).alias("gap"), F.round("se", 2).alias("se"), F.round("p", 6).alias("p")), f"{_PAIRED} SELECT chosen, rival, n, round(gap, 2) AS gap, round(se, 2) AS se, round({prob.phi_sql('(gap / se)')}, 6) AS p FROM g")
add("a12_union_bound", lambda s, d: _r(E.bound(E.paired(_sample(s, d), P.NAMES, _count(s, d))), 6), f"{_PAIRED} SELECT chosen, round(1 - sum(1 - p), 6) AS prcs_raw, round(least(1, greatest(0, 1 - sum(1 - p))), 6) AS prcs FROM (SELECT chosen, {prob.phi_sql('(gap / se)')} AS p FROM g) GROUP BY chosen")
add("a16_cov_identity", lambda s, d: _r(E.covariance_identity(P.tariffs(s, d), "c0", "c1"), 0).select("var_diff", "by_parts", "var_sum"), f"SELECT round(var_pop(c0 - c1), 0) AS var_diff, round(var_pop(c0) + var_pop(c1) - 2 * covar_pop(c0, c1), 0) AS by_parts, round(var_pop(c0) + var_pop(c1), 0) AS var_sum FROM ({FX})")
add("a17_rank_stability", lambda s, d: _r(E.same_side_share(P.tariffs(s, d), "c0", "c2"), 6), f"SELECT round(avg(CASE WHEN (c0 > ma) = (c2 > mb) THEN 1.0::DOUBLE ELSE 0.0 END), 6) AS same_side FROM ({FX}), (SELECT avg(c0) AS ma, avg(c2) AS mb FROM ({FX}))")
_RANKS = ", ".join(f"rank() OVER (ORDER BY {c}) + (count(*) OVER (PARTITION BY {c}) - 1) / 2.0::DOUBLE AS r{c}" for c in ("c0", "c2"))
add("a17_rank_correlation", lambda s, d: _r(E.rank_correlation(P.tariffs(s, d), "c0", "c2"), 6), f"SELECT round(corr(rc0, rc2), 6) AS spearman FROM (SELECT {_RANKS} FROM ({FX}))")
_PRODUCTS = [(a, b) for i, a in enumerate(P.NAMES) for b in P.NAMES[i:]]
add("a19_gram", lambda s, d: E.gram(P.tariffs(s, d), P.NAMES).select("stratum", "n", *(F.col(c).cast("string").alias(c) for c in (*P.NAMES, *(f"{a}_{b}" for a, b in _PRODUCTS)))), f"SELECT stratum, count(*) AS n, {', '.join(f'sum({c}::HUGEINT)::VARCHAR AS {c}' for c in P.NAMES)}, {', '.join(f'sum({a}::HUGEINT * {b})::VARCHAR AS {a}_{b}' for a, b in _PRODUCTS)} FROM ({FX}) GROUP BY stratum")
add("a03_systematic", lambda s, d: sampling.systematic(P.tariffs(s, d), 50).select("id"), f"SELECT id FROM ({FX}) WHERE id % 50 = 0")
add("a03_bootstrap", lambda s, d: sampling.bootstrap(P.tariffs(s, d), 20).groupBy("rep").agg(F.sum("weight").alias("n"), F.sum(F.col("weight") * F.col("c0")).alias("c0")), sampling.bootstrap_sql(FX, 20, "rep, sum(weight)::BIGINT AS n, sum(weight * c0)::BIGINT AS c0"))
_TRACE = f"""WITH cnt AS (SELECT count(*)::DOUBLE AS big FROM orders), x AS (SELECT row_number() OVER w AS n, sum(c1 - c0) OVER w AS s, sum((c1 - c0)::HUGEINT * (c1 - c0)) OVER w AS q FROM (SELECT * FROM ({_SAMPLE})) WINDOW w AS (ORDER BY perm_key ROWS UNBOUNDED PRECEDING)),
 v AS (SELECT n, CASE WHEN s >= 0 THEN 'c0' ELSE 'c1' END AS chosen, abs(s)::DOUBLE / n * big AS gap, sqrt(big * big * ((n * q - s * s)::DOUBLE / (n * (n - 1))) * (1.0 / n - 1.0 / big)) AS se FROM x, cnt WHERE n > 1),
 p AS (SELECT n, chosen, CASE WHEN se > 0 THEN {prob.phi_sql('(gap / se)')} ELSE 0.5 END AS p FROM v)"""
add("a20_prob_trace", lambda s, d: E.trace(_sample(s, d), "c0", "c1", _count(s, d)).select("n", "chosen", F.round("p", 5).alias("p")), f"{_TRACE} SELECT n::INT AS n, chosen, round(p, 5) AS p FROM p")
add("a21_first_stop", lambda s, d: E.first_stop(E.trace(_sample(s, d), "c0", "c1", _count(s, d)), 0.6), f"{_TRACE}, h AS (SELECT n, min(p) OVER w AS low, count(*) OVER w AS seen FROM p WHERE n >= 30 WINDOW w AS (ORDER BY n ROWS 10 PRECEDING)) SELECT min(n)::INT AS n_stop FROM h WHERE low > 0.6 AND seen = 11")


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The chosen tariff and its probability after every sampled order."""
    return E.trace(_sample(spark, sf_dir), "c0", "c1", _count(spark, sf_dir))


# ------------------------------------------------------------------ strata and allocation
_SIZES = f"SELECT stratum, count(*) AS population FROM ({FX}) GROUP BY stratum"
_STRATA = f"WITH sz AS ({_SIZES}), sm AS (SELECT * FROM (SELECT *, row_number() OVER (PARTITION BY stratum ORDER BY perm_key) AS r FROM ({_KEYED})) WHERE r <= 20), st AS (SELECT stratum, any_value(population)::DOUBLE AS population, count(*)::BIGINT AS n, avg({{v}}) AS mean, var_samp({{v}}) AS var FROM sm JOIN sz USING (stratum) GROUP BY stratum)"


def _strata(s, d, v):
    fx = P.tariffs(s, d)
    return stratified.strata_moments(sampling.first_n_per(fx, 20), fx.groupBy("stratum").agg(F.count(F.lit(1)).alias("population")), v)


_TOT = " SELECT round(sum(population * mean), 2) AS total, round(sqrt(sum(CASE WHEN n >= population THEN 0 ELSE population * population * var * (1.0 / n - 1.0 / population) END)), 2) AS se FROM st"
_tot = lambda df: stratified.total(df).select(F.round("total", 2).alias("total"), F.round(F.sqrt("variance"), 2).alias("se"))
add("e01_stratified_total", lambda s, d: _tot(_strata(s, d, F.col("c0"))), _STRATA.format(v="c0") + _TOT)
add("e02_stratified_diff", lambda s, d: _tot(_strata(s, d, F.col("c1") - F.col("c0"))), _STRATA.format(v="c1 - c0") + _TOT)
add("e03_template_stats", lambda s, d: _strata(s, d, F.col("c0")).select("stratum", F.col("population").cast("double").alias("population"), "n", F.round("mean", 3).alias("mean"), F.round("var", 1).alias("var")), _STRATA.format(v="c0") + " SELECT stratum, population, n, round(mean, 3) AS mean, round(var, 1) AS var FROM st")
add(
    "e04_split_variance",
    lambda s, d: stratified.split_variances(_strata(s, d, F.col("c0")).select(F.col("stratum").alias("template"), "population", "mean")).select("cut", "template", F.round(F.sqrt("left_var"), 2).alias("left_sd"), F.round(F.sqrt("right_var"), 2).alias("right_sd")),
    _STRATA.format(v="c0") + ", o AS (SELECT stratum, population AS w, mean AS m, row_number() OVER (ORDER BY mean, stratum) AS k FROM st), p AS (SELECT a.k, a.stratum, b.k <= a.k AS l, count(*) AS m, sum(b.w) AS n, sum(b.w * b.m) / sum(b.w) AS c, sum(b.w * b.m * b.m) AS q FROM o a, o b GROUP BY ALL), v AS (SELECT k, stratum, l, CASE WHEN n > 1 AND m > 1 THEN sqrt(greatest(0, q - n * c * c) / (n - 1)) ELSE 0 END AS sd FROM p) SELECT x.k::INT AS cut, x.stratum AS template, round(x.sd, 2) AS left_sd, round(y.sd, 2) AS right_sd FROM v x JOIN v y ON x.k = y.k WHERE x.l AND NOT y.l",
)
add("c04_next_stratum", lambda s, d: stratified.next_cell(_strata(s, d, F.col("c1") - F.col("c0")).withColumnRenamed("stratum", "cell")).select("cell", F.round("gain", 0).alias("gain")), _STRATA.format(v="c1 - c0") + " SELECT arg_max(stratum, g) AS cell, round(max(g), 0) AS gain FROM (SELECT stratum, CASE WHEN n < population THEN population * population * var / (n * (n + 1)) ELSE 0 END AS g FROM st)")
_CFG = " UNION ALL ".join(f"SELECT '{c}' AS cell, (SELECT count(*)::DOUBLE FROM orders) AS population, count(*) AS n, var_samp({c}) AS var FROM (SELECT * FROM ({_SAMPLE}) ORDER BY perm_key LIMIT {60 + 40 * i})" for i, c in enumerate(P.NAMES))


def _c01(s, d):
    big, out = _count(s, d), None
    for i, c in enumerate(P.NAMES):
        one = sampling.first_n(P.tariffs(s, d), 60 + 40 * i).agg(*E.moments(F.col(c))).select(F.lit(c).alias("cell"), F.lit(big).alias("population"), "n", "var")
        out = one if out is None else out.union(one)
    return stratified.next_cell(out).select("cell", F.round(F.sqrt("gain"), 2).alias("gain"))


add("c01_next_config", _c01, f"SELECT arg_max(cell, g) AS cell, round(sqrt(max(g)), 2) AS gain FROM (SELECT cell, population * population * var / (n * (n + 1)) AS g FROM ({_CFG}))")
_CELLS = " UNION ALL ".join(f"SELECT '{c}|' || stratum AS cell, any_value(population)::DOUBLE AS population, count(*) AS n, var_samp({c}) AS var FROM (SELECT * FROM (SELECT *, row_number() OVER (PARTITION BY stratum ORDER BY perm_key) AS r FROM ({_KEYED})) WHERE r <= 20) JOIN ({_SIZES}) USING (stratum) GROUP BY stratum" for c in P.NAMES)


def _c02(s, d):
    out = None
    for c in P.NAMES:
        one = _strata(s, d, F.col(c)).select(F.concat(F.lit(f"{c}|"), "stratum").alias("cell"), "population", "n", "var")
        out = one if out is None else out.union(one)
    return stratified.next_cell(out).select("cell", F.round(F.sqrt("gain"), 2).alias("gain"))


add("c02_next_cell", _c02, f"SELECT arg_max(cell, g) AS cell, round(sqrt(max(g)), 2) AS gain FROM (SELECT cell, population * population * var / (n * (n + 1)) AS g FROM ({_CELLS}))")


def _e05(s, d):
    rows = _strata(s, d, F.col("c0")).select("stratum", "population", "var").toPandas().sort_values("stratum")  # one row for each stratum
    n = stratified.neyman(rows.population.to_numpy(), rows["var"].to_numpy() ** 0.5, 600, rows.population.to_numpy() * 0)
    return s.createDataFrame([(a, int(b)) for a, b in zip(rows.stratum, n, strict=True)], "stratum string, n long")


add("e05_neyman", _e05, _STRATA.format(v="c0") + ", w AS (SELECT stratum, 600 * population * sqrt(var) / sum(population * sqrt(var)) OVER () AS x FROM st), r AS (SELECT stratum, floor(x) AS f, row_number() OVER (ORDER BY x - floor(x) DESC, stratum) AS k, 600 - sum(floor(x)) OVER () AS rest FROM w) SELECT stratum, (f + CASE WHEN k <= rest THEN 1 ELSE 0 END)::BIGINT AS n FROM r")


def _e06(s, d):
    rows = _strata(s, d, F.col("c0")).select("stratum", "population", "var").toPandas().sort_values("stratum")
    size, var = rows.population.to_numpy(), rows["var"].to_numpy()
    out = []
    for share in (0.02, 0.01, 0.005):
        target = (share * size.sum() * 1e5) ** 2
        n, _ = stratified.samples_needed(size, var, target, size * 0 + 2)
        out.append((share, int(n)))
    return s.createDataFrame(out, "share double, n long")


add("e06_samples_needed", _e06)

# ------------------------------------------------------------------ selector and populations


def _selected(name: str):
    def run(s, d):
        rows = P.tariffs(s, d) if name == "orders" else P.population(s, d, name)
        best, r = cheapest(rows, {n: F.col(n) for n in P.NAMES}, "id", "stratum" if name in ("orders", "events", "documents") else None)
        return s.createDataFrame([(best, r.stopped_by, r.n_sampled, r.calls, float(r.prcs))], "best string, stopped_by string, n_sampled long, calls long, prcs double")

    return run


for _name in ("orders", "events", "documents", "nation", "region", "benchmark", "pages"):
    add(f"pop_select_{_name}", _selected(_name))
for _name in P.OTHERS:
    add(f"pop_{_name}_totals", lambda s, d, n=_name: E.totals(P.population(s, d, n), P.NAMES), f"SELECT config, sum(cost)::BIGINT AS total FROM (UNPIVOT ({P.population_sql(_name)}) ON c0, c1, c2 INTO NAME config VALUE cost) GROUP BY config")
    add(f"pop_{_name}_strata", lambda s, d, n=_name: P.population(s, d, n).groupBy("stratum").agg(F.count(F.lit(1)).alias("population"), F.min_by("id", F.struct("c0", "id")).alias("cheapest"), F.sum("c2").alias("c2")), f"SELECT stratum, count(*) AS population, arg_min(id, (c0, id)) AS cheapest, sum(c2)::BIGINT AS c2 FROM ({P.population_sql(_name)}) GROUP BY stratum")



def _medoids(s, d):
    rows = P.medoids(s, d)
    names = [c for c in rows.columns if c.startswith("c")]
    best, r = cheapest(rows, {n: F.col(n) for n in names}, "id", "stratum")
    return s.createDataFrame([(best, r.stopped_by, r.n_sampled, r.calls, float(r.prcs))], "best string, stopped_by string, n_sampled long, calls long, prcs double")


add("pop_select_embeddings", _medoids)
add("pop_embeddings_totals", lambda s, d: E.totals(P.medoids(s, d), [f"c{i}" for i in range(8)]))


def _overheads(s, d):
    """Urgent orders cost five times as much to price as the others."""
    rows = P.tariffs(s, d).withColumn("urgent", F.col("stratum").rlike("1-|2-").cast("string"))
    out = []
    for name, weights in (("flat", None), ("weighted", {"true": 5.0, "false": 1.0})):
        best, r = cheapest(rows, {n: F.col(n) for n in P.NAMES}, "id", "urgent", SelectorOptions(strata="per_template"), weights)
        out.append((name, best, r.n_sampled, r.calls))
    return s.createDataFrame(out, "overhead string, best string, n_sampled long, calls long")


add("b12_overhead", _overheads)


def _model_population(s, d):
    return W.star(s, d).withColumn("template", F.col("template").cast("string"))


def _compared(s, d):
    source = cost.ModelSource(W.star_templates(), _DESIGNS)
    r = compare.compare(_model_population(s, d), source, 0, 1, 0.0, SelectorOptions(strata="none"))
    return r.to_df(s)


def _tournament(s, d):
    source = cost.ModelSource(W.star_templates(), _DESIGNS)
    best, p, rounds = compare.tournament(_model_population(s, d), source, [0, 1, 2], opts=SelectorOptions(strata="none", n_min=20))
    return s.createDataFrame([(best, float(p), sum(r.calls for r in rounds))], "best int, prcs double, calls long")


def _catalyst(s, d):
    full, thin = ({"orders": s.read.parquet(f"{d}/{t}.parquet")} for t in ("orders", "customer"))
    source = cost.CatalystSource(s, [full, thin])
    got = source.costs(["SELECT count(*) FROM orders", "SELECT * FROM orders"])
    return s.createDataFrame([(q, i, float(c)) for q, row in enumerate(got) for i, c in enumerate(row)], "statement int, config int, cost double")


def _fixed(s, d):
    return compare.fixed(_model_population(s, d), cost.ModelSource(W.star_templates(), _DESIGNS), 200, SelectorOptions(strata="none")).to_df(s).select("best_config", "n_sampled", "stopped_by")


_FIXED = "SELECT s.id, config, cost FROM cost JOIN (SELECT id FROM wl ORDER BY md5('42:' || id) LIMIT 200) s USING (id)"
add("b11_fixed", _fixed, f"WITH wl AS ({W.star_sql()}), {W.costs_sql('wl', W.star_templates(), _DESIGNS)} SELECT arg_min(config, (total, config))::INT AS best_config, 200::BIGINT AS n_sampled, 'budget' AS stopped_by FROM (SELECT config, sum(cost) AS total FROM ({_FIXED}) GROUP BY config)")
add("b13_compare", _compared)
add("b14_tournament", _tournament)
add("w04_catalyst", _catalyst)


def _stored(s, d):
    rows = P.tariffs(s, d).withColumnRenamed("stratum", "template")
    path = store.shared_folder(s, "store")
    store.save(rows, path, 16)
    return s.read.parquet(path)


def _from_store(s, d):
    """A selection over the store: the same as over the table, with thresholds that prune its files."""
    rows = _stored(s, d).select("id", "template", "perm_key", *(F.col(c).cast("double").alias(c) for c in P.NAMES))
    r = compare.run(rows, cost.ColumnSource({c: F.col(c) for c in P.NAMES}))
    return s.createDataFrame([(P.NAMES[r.best], r.stopped_by, r.n_sampled, r.calls, float(r.prcs))], "best string, stopped_by string, n_sampled long, calls long, prcs double")


add("w08_store", lambda s, d: store.first_n(_stored(s, d), N, _count(s, d)).select("id", "perm_key"), f"SELECT id, perm_key FROM ({_SAMPLE})")
add("w08_selection", _from_store)


def _histogram(s, d):
    o = s.read.parquet(f"{d}/orders.parquet")
    hist = store.histogram(o, "o_orderdate")
    return store.selectivity(o.select("o_orderkey", F.datediff("o_orderdate", F.lit("1970-01-01")).cast("long").alias("day")), "day", hist).select("o_orderkey", "sel_ppm")


add("w12_histogram", _histogram, "SELECT o_orderkey, (count(*) OVER (ORDER BY o_orderdate::DATE) * 1000000 // count(*) OVER ())::BIGINT AS sel_ppm FROM orders")

# ------------------------------------------------------------------ validity


def _bounds(s, d):
    fx = P.tariffs(s, d)
    return fx.select("id", "stratum", F.least(*P.NAMES).alias("low"), F.greatest(*P.NAMES).alias("high"))


_BOUNDS = f"SELECT id, stratum, least(c0, c1, c2) AS low, greatest(c0, c1, c2) AS high FROM ({FX})"
add("g02_round", lambda s, d: validity.interval_groups(_bounds(s, d), 5000.0), f"SELECT floor(low / 5000.0::DOUBLE + 0.5)::BIGINT AS low_r, floor(high / 5000.0::DOUBLE + 0.5)::BIGINT - floor(low / 5000.0::DOUBLE + 0.5)::BIGINT AS width, count(*) AS n FROM ({_BOUNDS}) GROUP BY ALL")
add("g03_states", lambda s, d: validity.interval_groups(_bounds(s, d), 5000.0).agg((F.sum(F.col("width") * F.col("n")) + 1).alias("states")), f"SELECT (sum(floor(high / 5000.0::DOUBLE + 0.5)::BIGINT - floor(low / 5000.0::DOUBLE + 0.5)::BIGINT) + 1)::BIGINT AS states FROM ({_BOUNDS})")
add("g08_theta", lambda s, d: _bounds(s, d).select((F.floor(F.col("high") / 5000.0 + 0.5) * 5000.0).alias("h")).agg(F.round(F.lit(2.0) / F.count("h") * F.sum(F.lit(5000.0) * F.col("h") + 5000.0 * 5000.0 / 4), 0).alias("theta")), f"SELECT round(2.0::DOUBLE / count(*) * sum(5000.0::DOUBLE * h + 5000.0::DOUBLE * 5000 / 4), 0) AS theta FROM (SELECT floor(high / 5000.0::DOUBLE + 0.5) * 5000.0::DOUBLE AS h FROM ({_BOUNDS}))")
add("g11_relaxed", lambda s, d: validity.relaxed_max_variance(_bounds(s, d)).select(F.round(F.sqrt("upper"), 1).alias("upper_sd"), F.round(F.sqrt("lower"), 1).alias("lower_sd")), f"WITH g AS (SELECT (low + high)::DOUBLE AS d, count(*) AS n, sum((high - low)::DOUBLE) AS w, sum(low::DOUBLE) AS s, sum(low::DOUBLE * low) AS q FROM ({_BOUNDS}) GROUP BY 1), r AS (SELECT d, w, sum(n) OVER ()::DOUBLE AS n, sum(s) OVER () + coalesce(sum(w) OVER b, 0) AS s, sum(q) OVER () + coalesce(sum(w * d) OVER b, 0) AS q FROM g WINDOW b AS (ORDER BY d DESC ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING)), f AS (SELECT *, greatest(0, least(w, n * d / 2 - s)) AS f FROM r) SELECT round(sqrt(max((q + d * f - (s + f) * (s + f) / n) / n)), 1) AS upper_sd, round(sqrt(max(greatest((q - s * s / n) / n, (q + d * w - (s + w) * (s + w) / n) / n))), 1) AS lower_sd FROM f")


def _g05(s, d):
    rows = []
    for rho in (50_000.0, 5_000.0):
        g = validity.interval_groups(_bounds(s, d), rho).toPandas()
        value, states = validity.max_variance_settled(g.low_r.to_numpy(), g.width.to_numpy(), g.n.to_numpy(), rho)
        rows.append((rho, value, states))
    return s.createDataFrame(rows, "rho double, max_variance double, states long")


add("g05_max_variance", _g05)


def _g1_sql(rows: str, v: str) -> str:
    return f"SELECT count(*) AS n, avg({v}) AS m, avg({v} * {v}) AS q, avg({v} * {v} * {v}) AS k FROM (SELECT x::DOUBLE / 1000 AS x FROM ({rows}))"


_SKEW = f"WITH a AS ({_g1_sql('SELECT n_chars AS x FROM documents', 'x')}), g AS (SELECT n, (k - 3 * m * q + 2 * m * m * m) / pow(q - m * m, 1.5) AS g1 FROM a)"
add("h04_skew", lambda s, d: s.read.parquet(f"{d}/documents.parquet").agg(F.round(F.skewness(F.col("n_chars") / 1000), 5).alias("g1")), f"{_SKEW} SELECT round(g1, 5) AS g1 FROM g")
add("h02_cochran", lambda s, d: s.read.parquet(f"{d}/documents.parquet").agg(F.skewness("n_chars").alias("g")).select((F.floor(25 * F.col("g") * F.col("g")) + 1).alias("cochran"), (F.floor(28 + 25 * F.col("g") * F.col("g")) + 1).alias("modified")), f"{_SKEW} SELECT (floor(25 * g1 * g1) + 1)::BIGINT AS cochran, (floor(28 + 25 * g1 * g1) + 1)::BIGINT AS modified FROM g")
add("h09_fraction", lambda s, d: s.read.parquet(f"{d}/documents.parquet").agg(F.skewness("n_chars").alias("g"), F.count(F.lit(1)).alias("n")).select(F.round((F.floor(28 + 25 * F.col("g") * F.col("g")) + 1) / F.col("n"), 6).alias("share")), f"{_SKEW} SELECT round((floor(28 + 25 * g1 * g1) + 1) / n, 6) AS share FROM g")


def _h03(s, d):
    rows = s.read.parquet(f"{d}/events.parquet")
    return _r(reduce(DataFrame.union, (validity.coverage(rows, "value", "event_id", n) for n in (30, 60, 120))), 6)


def _h03_sql(n: int) -> str:
    return f"SELECT {n}::BIGINT AS n, count(*) AS reps, round(avg(CASE WHEN abs((mean - mu) / sqrt(var / {n} * (1 - {n} / big))) <= 1.96 THEN 1.0::DOUBLE ELSE 0 END), 6) AS coverage FROM (SELECT avg(value) AS mean FROM (SELECT value, row_number() OVER (ORDER BY md5('42:' || event_id)) - 1 AS r, count(*) OVER () // {n} AS most FROM events) WHERE r // {n} < least(2000, most) GROUP BY r // {n}), (SELECT avg(value) AS mu, var_samp(value) AS var, count(*)::DOUBLE AS big FROM events)"


add("h03_coverage", _h03, " UNION ALL ".join(_h03_sql(n) for n in (30, 60, 120)))
_G1 = "(avg(x * x * x) - 3 * avg(x) * avg(x * x) + 2 * avg(x) * avg(x) * avg(x)) / pow(avg(x * x) - avg(x) * avg(x), 1.5)"
add("h10_by_stratum", lambda s, d: validity.by_stratum(s.read.parquet(f"{d}/documents.parquet").withColumn("x", F.col("n_chars") / 1000), "x", "lang").select("lang", "n", F.round("g1", 4).alias("g1"), "required"), f"SELECT lang, n, round(g1, 4) AS g1, least(n, floor(28 + 25 * g1 * g1) + 1)::BIGINT AS required FROM (SELECT lang, count(*) AS n, {_G1} AS g1 FROM (SELECT lang, n_chars::DOUBLE / 1000 AS x FROM documents) GROUP BY lang)")
add("g12_pick_rho", lambda s, d: s.createDataFrame([(n, round(validity.pick_rho(_bounds(s, d), n), 4)) for n in (1_000, 20_000)], "states long, rho double"), f"SELECT states, round(greatest(1, w / states), 4) AS rho FROM (VALUES (1000::BIGINT), (20000::BIGINT)) t(states), (SELECT sum(high - low)::DOUBLE AS w FROM ({_BOUNDS}))")


def _h06(s, d):
    b = experiments.intervals(s, d)
    g = validity.interval_groups(b, max(1.0, b.agg(F.max("high")).first()[0] / 300)).toPandas()  # at most 300 * 300 groups
    low, high, n = g.low_r.to_numpy(float), (g.low_r + g.width).to_numpy(float), g.n.to_numpy()
    found, size = validity.max_skew_groups(low, high, n), int(n.sum())
    return s.createDataFrame([(size, found, validity.skew_cap(size), validity.n_required(found))], "n long, g1max double, cap double, required long")


add("h06_max_skew", _h06)
add("g09_bounded", lambda s, d: experiments.x15(s, d, reps=6, n=600))

# ------------------------------------------------------------------ workload tools and baselines
_COST = f"WITH wl AS ({W.star_sql()}), {W.costs_sql('wl', W.star_templates(), _DESIGNS)}"


def _costs(s, d):
    got = W.costs(W.star(s, d), W.coefficients(s, W.star_templates(), _DESIGNS))
    return got.select("id", "template", F.posexplode("costs").alias("config", "cost"))


add("w02_costs", _costs, f"{_COST} SELECT id, template, config, cost FROM cost")
add("w11_zipf", lambda s, d: W.star(s, d).groupBy("template").agg(F.count(F.lit(1)).alias("n"), F.sum(F.element_at("sel_ppm", 1)).alias("sel")), f"WITH wl AS ({W.star_sql()}) SELECT template, count(*) AS n, sum(sel_ppm[1])::BIGINT AS sel FROM wl GROUP BY template")
add("p01_exhaustive", lambda s, d: _costs(s, d).groupBy("config").agg(F.sum("cost").alias("total")).agg(F.min_by("config", F.struct("total", "config")).alias("best"), F.min("total").alias("total")), f"{_COST} SELECT arg_min(config, total) AS best, min(total)::BIGINT AS total FROM (SELECT config, sum(cost) AS total FROM cost GROUP BY config)")
def _first_costs(s, d):
    got = W.costs(W.star(s, d), W.coefficients(s, W.star_templates(), _DESIGNS[:1]))
    path = store.shared_folder(s, "priced")  # compression scans the costs several times
    got.select("id", "template", F.get("costs", F.lit(0)).alias("cost")).write.parquet(path)
    return s.read.parquet(path)


add("p06_top_cost", lambda s, d: baselines.top_cost(_first_costs(s, d), 20.0).select("id", "cost"), f"{_COST}, r AS (SELECT id, cost, coalesce(sum(cost) OVER (ORDER BY cost DESC, id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS prior, sum(cost) OVER () AS total FROM cost WHERE config = 0) SELECT id, cost FROM r WHERE prior < total * 0.2")
add("p08_random_subset", lambda s, d: sampling.first_n(W.star(s, d), 100, seed=7).select("id", "template"), f"WITH wl AS ({W.star_sql()}) SELECT id, template FROM wl ORDER BY md5('7:' || id) LIMIT 100")
add("m10_coverage", lambda s, d: baselines.top_cost(_first_costs(s, d), 20.0).agg(F.countDistinct("template").alias("kept")), f"{_COST}, r AS (SELECT template, coalesce(sum(cost) OVER (ORDER BY cost DESC, id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS prior, sum(cost) OVER () AS total FROM cost WHERE config = 0) SELECT count(DISTINCT template) AS kept FROM r WHERE prior < total * 0.2")
_REPS = 40


def _m02(s, d):
    """True probability and worst excess of the paired choice at n = 60 over repetitions, in DataFrame form."""
    fx, reps = P.tariffs(s, d), F.explode(F.sequence(F.lit(1), F.lit(_REPS)))
    own = sampling.first_n_per(fx.withColumn("rep", reps).withColumn("pair", F.concat_ws(":", "rep", F.col("id").cast("string"))), 60, "rep", "pair")
    pick = own.groupBy("rep").agg(*(F.sum(c).alias(c) for c in P.NAMES)).select("rep", F.least(*(F.struct(F.col(c).alias("total"), F.lit(c).alias("config")) for c in P.NAMES))["config"].alias("config"))
    total = E.totals(fx, P.NAMES)
    best = total.agg(F.min("total").alias("least"))
    return pick.join(total, "config").crossJoin(best).agg(F.round(F.avg(F.when(F.col("total") == F.col("least"), 1.0).otherwise(0.0)), 6).alias("true_prcs"), F.round(F.max(F.col("total") / F.col("least") - 1), 6).alias("max_delta"))


add("m02_true_prcs", _m02, f"WITH fx AS (SELECT * FROM ({FX})), k AS (SELECT *, row_number() OVER (PARTITION BY rep ORDER BY md5('42:' || rep || ':' || id)) AS r FROM fx, range(1, {_REPS + 1}) t(rep)), p AS (SELECT rep, sum(c0) AS c0, sum(c1) AS c1, sum(c2) AS c2 FROM k WHERE r <= 60 GROUP BY rep), pick AS (SELECT CASE WHEN c0 <= c1 AND c0 <= c2 THEN 'c0' WHEN c1 <= c2 THEN 'c1' ELSE 'c2' END AS config FROM p), t AS (SELECT config, sum(cost) AS total FROM (UNPIVOT fx ON c0, c1, c2 INTO NAME config VALUE cost) GROUP BY config) SELECT round(avg(CASE WHEN total = least THEN 1.0::DOUBLE ELSE 0 END), 6) AS true_prcs, round(max(total / least - 1), 6) AS max_delta FROM pick JOIN t USING (config), (SELECT min(total) AS least FROM t)")

# ------------------------------------------------------------------ bounds of statements


def _interval(s, d):
    return experiments.intervals(s, d)


_IV_DESIGNS = [frozenset(W.candidates(W.star_templates())), frozenset()]


def _margins(rows, low, high, costs):
    """By alternative: statements, those outside their interval, and the least distance to either end."""
    out = rows.select(low.alias("low"), high.alias("high"), F.posexplode(costs).alias("config", "cost"))
    outside = F.count(F.when((F.col("cost") < F.col("low")) | (F.col("cost") > F.col("high")), 1))
    return out.groupBy("config").agg(F.count(F.lit(1)).alias("n"), outside.alias("violations"), F.min(F.col("cost") - F.col("low")).alias("over_low"), F.min(F.col("high") - F.col("cost")).alias("under_high"), F.sum(F.col("high") - F.col("low")).alias("width"))


_MARGINS = "count(*) AS n, count(*) FILTER (cost < low OR cost > high) AS violations, min(cost - low) AS over_low, min(high - cost) AS under_high, sum(high - low)::BIGINT AS width"


def _violations(s, d):
    got = W.costs(W.star(s, d), W.coefficients(s, W.star_templates(), [*_IV_DESIGNS, *_DESIGNS]))
    return _margins(got, F.get("costs", F.lit(0)), F.get("costs", F.lit(1)), F.slice("costs", 3, len(_DESIGNS)))


_ENDS = f"WITH wl AS ({W.star_sql()}), {W.costs_sql('wl', W.star_templates(), _IV_DESIGNS, 'ends')}, iv AS (SELECT id, template, min(cost) FILTER (config = 0) AS low, min(cost) FILTER (config = 1) AS high FROM ends GROUP BY ALL)"
add("f01_select_bounds", _interval, f"{_ENDS} SELECT id, template, low, high FROM iv")
_REQUESTS = ", ".join(map(str, bounds.requests(W.star_templates())))
_USEFUL = f"WITH wl AS ({W.star_sql()}), rq(template, structure, \"table\", \"column\", ref, fixed, per, scan) AS (VALUES {_REQUESTS}), ask AS (SELECT id, template, structure, \"table\", \"column\", bool_or(fixed + floor(per * sel_ppm[ref + 1] / 1000000)::BIGINT < scan) AS less FROM wl JOIN rq USING (template) GROUP BY ALL)"
add("f03_useful", lambda s, d: bounds.useful(W.star(s, d), W.star_templates()), f"{_USEFUL} SELECT template, structure AS kind, \"table\", \"column\", count(*) AS statements, count(*) FILTER (less) AS cheaper FROM ask GROUP BY ALL")
add("f07_violations", _violations, f"{_ENDS}, {W.costs_sql('wl', W.star_templates(), _DESIGNS)} SELECT config, {_MARGINS} FROM cost JOIN iv USING (id) GROUP BY config")

_TRACE_TEMPLATES = W.trace_templates()
_TRACE_DESIGNS = W.pool(_TRACE_TEMPLATES, 2)


def _trace_load(s, d):
    return W.trace(s, d)


def _trace_costs(s, d):
    got = W.costs(_trace_load(s, d), W.coefficients(s, _TRACE_TEMPLATES, _TRACE_DESIGNS))
    return got.select("id", F.posexplode("costs").alias("config", "cost"))


def _trace_margins(s, d):
    both = bounds.intervals(_trace_load(s, d), _TRACE_TEMPLATES, _TRACE_DESIGNS).join(_trace_costs(s, d), ["id", "config"])
    outside = F.count(F.when((F.col("cost") < F.col("low")) | (F.col("cost") > F.col("high")), 1))
    return both.groupBy("config").agg(F.count(F.lit(1)).alias("n"), outside.alias("violations"), F.min(F.col("cost") - F.col("low")).alias("over_low"), F.min(F.col("high") - F.col("cost")).alias("under_high"), F.sum(F.col("high") - F.col("low")).alias("width"))


_UPKEEP = ", ".join(str((i, c, W.upkeep(t, x))) for i, t in enumerate(_TRACE_TEMPLATES) for c, x in enumerate(_TRACE_DESIGNS))
_PURE = [W.Template(t.refs, t.join_ppm, t.view) for t in _TRACE_TEMPLATES]
_LOAD = f"WITH wl AS ({W.trace_sql()}), wr AS (SELECT id, template, kind <> 'I' AS reads, CASE WHEN kind <> 'S' THEN set_rows ELSE 0 END AS written FROM wl)"
_UPDATES = f"{_LOAD}, u(template, config, by_row) AS (VALUES {_UPKEEP}), e AS (SELECT template, min(written) AS low, max(written) AS high FROM wr GROUP BY template), up AS (SELECT template, config, by_row * low AS update_low, by_row * high AS update_high FROM e JOIN u USING (template))"
_INTERVALS = f"{_UPDATES}, {W.costs_sql('wl', _PURE, [frozenset(W.candidates(_TRACE_TEMPLATES)), frozenset()], 'ends')}, se AS (SELECT id, template, min(cost) FILTER (config = 0) AS low, min(cost) FILTER (config = 1) AS high FROM ends GROUP BY ALL), iv AS (SELECT id, template, config, low + update_low AS low, high + update_high AS high FROM se JOIN up USING (template)), {W.costs_sql('wl', _TRACE_TEMPLATES, _TRACE_DESIGNS)}"
_intervals = lambda s, d: bounds.intervals(_trace_load(s, d), _TRACE_TEMPLATES, _TRACE_DESIGNS)
add("f04_split_dml", lambda s, d: bounds.split_dml(_trace_load(s, d)).select("id", "template", "reads", "written"), f"{_LOAD} SELECT id, template, reads, written FROM wr")
add("f05_update_bounds", lambda s, d: bounds.update_part(_trace_load(s, d), _TRACE_TEMPLATES, _TRACE_DESIGNS), f"{_UPDATES} SELECT template, config, update_low, update_high FROM up")
add("f06_intervals", lambda s, d: bounds.intervals(_trace_load(s, d), _TRACE_TEMPLATES, _TRACE_DESIGNS, sampling.bernoulli(_trace_costs(s, d), 25_000)), f"{_INTERVALS}, k AS (SELECT id, config, cost FROM cost WHERE ('0x' || substr(md5('42:bernoulli:' || id), 1, 15))::BIGINT % 1000000 < 25000) SELECT id, template, config, coalesce(cost, low) AS low, coalesce(cost, high) AS high FROM iv LEFT JOIN k USING (id, config)")
add("f07_trace_violations", _trace_margins, f"{_INTERVALS} SELECT config, {_MARGINS} FROM iv JOIN cost USING (id, config) GROUP BY config")
add("f08_diff_intervals", lambda s, d: bounds.diff_intervals(_intervals(s, d), 0, 1), f"{_INTERVALS} SELECT a.id, a.low - b.high AS low, a.high - b.low AS high FROM iv a JOIN iv b USING (id) WHERE a.config = 0 AND b.config = 1")
add("f09_ledger", lambda s, d: bounds.ledger(_trace_load(s, d), 2), f"{_LOAD} SELECT kind, calls FROM (SELECT 'base' AS kind, count(*) AS calls FROM wl WHERE kind <> 'I' UNION ALL SELECT 'all structures', count(*) FROM wl WHERE kind <> 'I' UNION ALL SELECT 'updates', 2 * 2 * count(DISTINCT template) FROM wl WHERE kind <> 'S')")
add("f10_widened", lambda s, d: bounds.widen(_intervals(s, d), 10.0), f"{_INTERVALS} SELECT id, template, config, floor(low * 0.9::DOUBLE)::BIGINT AS low, ceil(high * 1.1::DOUBLE)::BIGINT AS high FROM iv")

# ------------------------------------------------------------------ experiments
for _name in ("x01", "x02", "x03", "x04", "x08", "x09", "x10", "x11", "x12", "x13", "x14", "x15"):
    add(_name, getattr(experiments, _name))
for _k, _reps in ((50, 40), (100, 24), (500, 8)):
    add("x05" if _k == 50 else f"x05_k{_k}", lambda s, d, k=_k, reps=_reps: experiments.x05(s, d, k, reps))
    add("x06" if _k == 50 else f"x06_k{_k}", lambda s, d, k=_k, reps=_reps: experiments.x06(s, d, k, reps))
add("m07_overhead", experiments.overhead)
add("m08_calibration", experiments.calibration)
add("m13_tightness", experiments.tightness)
add("m14_elimination", experiments.elimination_curve)
add("p09_sensitivity", experiments.sensitivity)
add("p10_ablations", experiments.ablations)
add("x07", lambda s, d: experiments.x07(s, d))

relational.register(add)
extensions.register(add)
streams.register(add)
