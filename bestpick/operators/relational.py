"""Surrounding relational operators, each as one named query over the given tables."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from bestpick.operators import sampling


def table(s: SparkSession, d: str, name: str) -> DataFrame:
    return s.read.parquet(f"{d}/{name}.parquet")


def range_join(points: DataFrame, ranges: DataFrame, value: str, low: str, high: str, width: int) -> DataFrame:
    """Points with the ranges [low, high) that hold them: an equi-join on buckets of ``width`` with a residual filter.

    A range is sent once for each bucket that it touches, so no side is compared with all of the other.
    """
    p = points.withColumn("bucket_", F.floor(F.col(value) / width))
    r = ranges.withColumn("bucket_", F.explode(F.sequence(F.floor(F.col(low) / width), F.floor((F.col(high) - 1) / width))))
    return p.join(r, "bucket_").filter((F.col(value) >= F.col(low)) & (F.col(value) < F.col(high))).drop("bucket_")


def as_of_join(left: DataFrame, right: DataFrame, key: str, left_time: str, right_time: str, value: str) -> DataFrame:
    """Each left row with the last right value at or before its time: one union and one window, no range of pairs."""
    both = left.select(key, F.col(left_time).alias("t_"), F.lit(None).cast(right.schema[value].dataType).alias(value), F.lit(1).alias("side_"), F.struct(*left.columns).alias("row_")).unionByName(right.select(key, F.col(right_time).alias("t_"), value, F.lit(0).alias("side_")), allowMissingColumns=True)
    w = Window.partitionBy(key).orderBy("t_", "side_").rowsBetween(Window.unboundedPreceding, 0)
    return both.withColumn(value, F.last(value, ignorenulls=True).over(w)).filter("side_ = 1").select("row_.*", value)


def salted_sum(df: DataFrame, key: str, value: str, salts: int = 16) -> DataFrame:
    """Two-level sum for hot keys: partial sums by (key, salt) first."""
    salted = df.withColumn("salt_", F.pmod(F.monotonically_increasing_id(), F.lit(salts)))
    return salted.groupBy(key, "salt_").agg(F.sum(value).alias("part_")).groupBy(key).agg(F.sum("part_").alias(f"sum_{value}"))


def signature(text: Column) -> Column:
    """Template of a statement: literals to ?, one case, single blanks."""
    out = F.regexp_replace(text, "'[^']*'", "?")
    out = F.regexp_replace(out, r"\b[0-9]+(\.[0-9]+)?\b", "?")
    return F.lower(F.trim(F.regexp_replace(out, r"\s+", " ")))


def _statements(s, d):
    o = table(s, d, "orders")
    return o.select("o_orderkey", F.concat(F.lit("SELECT *  FROM orders WHERE o_custkey = "), F.col("o_custkey").cast("string"), F.lit(" AND o_orderpriority = '"), "o_orderpriority", F.lit("'")).alias("sql_text"))


def register(add) -> None:
    day = lambda c: F.date_format(c, "yyyy-MM-dd")
    li, o, e = (lambda n: lambda s, d: table(s, d, n))("lineitem"), (lambda n: lambda s, d: table(s, d, n))("orders"), (lambda n: lambda s, d: table(s, d, n))("events")

    add("op_scan_prune", lambda s, d: li(s, d).filter("l_quantity < 10").select("l_orderkey", "l_quantity"), "SELECT l_orderkey, l_quantity FROM lineitem WHERE l_quantity < 10")
    add("op_project_case", lambda s, d: o(s, d).select("o_orderkey", F.when(F.col("o_totalprice") > 100000, "high").when(F.col("o_totalprice") > 20000, "mid").otherwise("low").alias("band"), F.col("o_orderpriority").rlike("^[12]").alias("urgent")), "SELECT o_orderkey, CASE WHEN o_totalprice > 100000 THEN 'high' WHEN o_totalprice > 20000 THEN 'mid' ELSE 'low' END AS band, regexp_matches(o_orderpriority, '^[12]') AS urgent FROM orders")
    add("op_filter_kinds", lambda s, d: e(s, d).filter(F.col("event_type").isin("purchase", "signup") & F.col("value").between(10, 20)).select("event_id"), "SELECT event_id FROM events WHERE event_type IN ('purchase', 'signup') AND value BETWEEN 10 AND 20")
    add("op_join_broadcast", lambda s, d: table(s, d, "customer").join(F.broadcast(table(s, d, "nation")), F.col("c_nationkey") == F.col("n_nationkey")).groupBy("n_name").agg(F.count(F.lit(1)).alias("n")), "SELECT n_name, count(*) AS n FROM customer JOIN nation ON c_nationkey = n_nationkey GROUP BY n_name")
    add("op_join_merge", lambda s, d: o(s, d).hint("merge").join(li(s, d), F.col("o_orderkey") == F.col("l_orderkey")).groupBy("o_orderpriority").agg(F.count(F.lit(1)).alias("n"), F.min("l_partkey").alias("part")), "SELECT o_orderpriority, count(*) AS n, min(l_partkey) AS part FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY 1")
    add("op_join_hash", lambda s, d: o(s, d).hint("shuffle_hash").join(table(s, d, "customer"), F.col("o_custkey") == F.col("c_custkey")).groupBy("c_mktsegment").agg(F.count(F.lit(1)).alias("n")), "SELECT c_mktsegment, count(*) AS n FROM orders JOIN customer ON o_custkey = c_custkey GROUP BY 1")
    add("op_join_left", lambda s, d: table(s, d, "customer").join(o(s, d), F.col("c_custkey") == F.col("o_custkey"), "left").groupBy("c_custkey").agg(F.count("o_orderkey").alias("n")), "SELECT c_custkey, count(o_orderkey) AS n FROM customer LEFT JOIN orders ON c_custkey = o_custkey GROUP BY 1")
    add("op_join_full", lambda s, d: table(s, d, "documents").select("doc_id").join(table(s, d, "labels").select(F.col("doc_id").alias("label_id"), "quality"), F.col("doc_id") == F.col("label_id"), "full").agg(F.count("doc_id").alias("docs"), F.count("label_id").alias("labels"), F.count(F.lit(1)).alias("n")), "SELECT count(d.doc_id) AS docs, count(l.doc_id) AS labels, count(*) AS n FROM documents d FULL JOIN labels l ON d.doc_id = l.doc_id")
    add("op_semi", lambda s, d: table(s, d, "documents").join(table(s, d, "labels"), "doc_id", "left_semi").select("doc_id", "lang"), "SELECT doc_id, lang FROM documents WHERE doc_id IN (SELECT doc_id FROM labels)")
    add("op_anti", lambda s, d: table(s, d, "documents").join(table(s, d, "labels"), "doc_id", "left_anti").select("doc_id", "lang"), "SELECT doc_id, lang FROM documents d WHERE NOT EXISTS (SELECT 1 FROM labels l WHERE l.doc_id = d.doc_id)")
    add("op_theta_pairs", lambda s, d: table(s, d, "nation").alias("a").join(table(s, d, "nation").alias("b"), (F.col("a.n_regionkey") == F.col("b.n_regionkey")) & (F.col("a.n_nationkey") < F.col("b.n_nationkey"))).select(F.col("a.n_nationkey").alias("i"), F.col("b.n_nationkey").alias("j")), "SELECT a.n_nationkey AS i, b.n_nationkey AS j FROM nation a JOIN nation b ON a.n_regionkey = b.n_regionkey AND a.n_nationkey < b.n_nationkey")
    bands = lambda s: s.range(0, 500).select((F.col("id") * 700).alias("low"), (F.col("id") * 700 + 1500).alias("high"), F.col("id").alias("band"))
    add("op_range_join", lambda s, d: range_join(o(s, d).select("o_orderkey", "o_totalprice"), bands(s), "o_totalprice", "low", "high", 1000).select("o_orderkey", "band"), "SELECT o_orderkey, band FROM orders JOIN (SELECT range AS band, range * 700 AS low, range * 700 + 1500 AS high FROM range(500)) ON o_totalprice >= low AND o_totalprice < high")
    add("op_as_of_join", lambda s, d: as_of_join(e(s, d).filter("event_type = 'purchase'").select("user_id", "event_id", "ts"), e(s, d).filter("event_type = 'view'").groupBy("user_id", "ts").agg(F.max("event_id").alias("seen")), "user_id", "ts", "ts", "seen").select("event_id", "seen"), "SELECT p.event_id, v.seen FROM (SELECT * FROM events WHERE event_type = 'purchase') p ASOF LEFT JOIN (SELECT user_id, ts, max(event_id) AS seen FROM events WHERE event_type = 'view' GROUP BY ALL) v ON p.user_id = v.user_id AND p.ts >= v.ts")
    add("op_interval_join", lambda s, d: e(s, d).filter("event_type = 'purchase'").select("user_id", F.col("ts").alias("t"), "event_id").join(e(s, d).filter("event_type = 'click'").select("user_id", F.col("ts").alias("u"), F.col("event_id").alias("click_id")), "user_id").filter("u <= t and u > t - interval 6 hours").select("event_id", "click_id"), "SELECT p.event_id, c.event_id AS click_id FROM events p JOIN events c ON p.user_id = c.user_id AND c.ts <= p.ts AND c.ts > p.ts - INTERVAL 6 HOURS WHERE p.event_type = 'purchase' AND c.event_type = 'click'")
    add("op_aggregates", lambda s, d: e(s, d).groupBy("event_type").agg(F.count(F.lit(1)).alias("n"), F.round(F.avg("value"), 6).alias("mean"), F.min("value").alias("low"), F.max("value").alias("high"), F.round(F.var_samp("value"), 4).alias("var"), F.round(F.stddev_pop("value"), 5).alias("sd"), F.min_by("event_id", F.struct("value", "event_id")).alias("cheapest"), F.countDistinct("user_id").alias("users"), F.count(F.when(F.col("value") > 50, 1)).alias("large")), "SELECT event_type, count(*) AS n, round(avg(value), 6) AS mean, min(value) AS low, max(value) AS high, round(var_samp(value), 4) AS var, round(stddev_pop(value), 5) AS sd, arg_min(event_id, (value, event_id)) AS cheapest, count(DISTINCT user_id) AS users, count(*) FILTER (value > 50) AS large FROM events GROUP BY 1")
    add("op_percentile", lambda s, d: li(s, d).groupBy("l_returnflag").agg(F.round(F.percentile("l_extendedprice", 0.5), 4).alias("median")), "SELECT l_returnflag, round(quantile_cont(l_extendedprice, 0.5), 4) AS median FROM lineitem GROUP BY 1")
    add("op_covariance", lambda s, d: li(s, d).agg(F.round(F.covar_pop("l_quantity", "l_extendedprice"), 2).alias("cov"), F.round(F.corr("l_quantity", "l_extendedprice"), 6).alias("corr")), "SELECT round(covar_pop(l_quantity, l_extendedprice), 2) AS cov, round(corr(l_quantity, l_extendedprice), 6) AS corr FROM lineitem")
    add("op_salted_sum", lambda s, d: salted_sum(li(s, d), "l_returnflag", "l_linenumber"), "SELECT l_returnflag, sum(l_linenumber)::BIGINT AS sum_l_linenumber FROM lineitem GROUP BY 1")
    add("op_collect", lambda s, d: table(s, d, "nation").groupBy("n_regionkey").agg(F.array_join(F.array_sort(F.collect_set("n_name")), ",").alias("names")), "SELECT n_regionkey, string_agg(DISTINCT n_name, ',' ORDER BY n_name) AS names FROM nation GROUP BY 1")
    add("op_grouping_sets", lambda s, d: o(s, d).rollup("o_orderstatus", "o_orderpriority").agg(F.count(F.lit(1)).alias("n"), F.grouping_id().cast("int").alias("g")), "SELECT o_orderstatus, o_orderpriority, count(*) AS n, grouping(o_orderstatus, o_orderpriority)::INT AS g FROM orders GROUP BY ROLLUP (o_orderstatus, o_orderpriority)")
    add("op_cube", lambda s, d: li(s, d).cube("l_returnflag", "l_linestatus").agg(F.count(F.lit(1)).alias("n")), "SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY CUBE (l_returnflag, l_linestatus)")
    add("op_pivot", lambda s, d: o(s, d).groupBy("o_orderpriority").pivot("o_orderstatus", ["F", "O", "P"]).count().na.fill(0), "SELECT o_orderpriority, count(*) FILTER (o_orderstatus = 'F') AS F, count(*) FILTER (o_orderstatus = 'O') AS O, count(*) FILTER (o_orderstatus = 'P') AS P FROM orders GROUP BY 1")
    add("op_unpivot", lambda s, d: li(s, d).agg(F.sum("l_quantity").alias("q"), F.sum("l_linenumber").cast("double").alias("l")).unpivot([], ["q", "l"], "name", "value"), "UNPIVOT (SELECT sum(l_quantity) AS q, sum(l_linenumber)::DOUBLE AS l FROM lineitem) ON q, l INTO NAME name VALUE value")
    w = lambda: Window.partitionBy("user_id").orderBy("ts", "event_id")
    add("op_window", lambda s, d: e(s, d).select("event_id", F.row_number().over(w()).alias("r"), F.lag("event_id").over(w()).alias("before"), F.lead("event_id").over(w()).alias("after"), F.count("event_id").over(w().rowsBetween(-3, 0)).alias("moving"), F.ntile(4).over(w()).alias("q")), "SELECT event_id, row_number() OVER w::INT AS r, lag(event_id) OVER w AS before, lead(event_id) OVER w AS after, count(event_id) OVER (w ROWS 3 PRECEDING) AS moving, ntile(4) OVER w::INT AS q FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)".replace("row_number() OVER w::INT", "(row_number() OVER w)::INT").replace("ntile(4) OVER w::INT", "(ntile(4) OVER w)::INT"))
    p = lambda: Window.partitionBy("p_brand").orderBy("p_size")
    add("op_window_ranks", lambda s, d: table(s, d, "part").select("p_partkey", F.rank().over(p()).alias("r"), F.dense_rank().over(p()).alias("dr"), F.round(F.percent_rank().over(p()), 6).alias("pr"), F.round(F.cume_dist().over(p()), 6).alias("cd")), "SELECT p_partkey, (rank() OVER w)::INT AS r, (dense_rank() OVER w)::INT AS dr, round(percent_rank() OVER w, 6) AS pr, round(cume_dist() OVER w, 6) AS cd FROM part WINDOW w AS (PARTITION BY p_brand ORDER BY p_size)")
    add("op_top_k", lambda s, d: o(s, d).orderBy(F.desc("o_totalprice"), "o_orderkey").limit(20).select("o_orderkey"), "SELECT o_orderkey FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 20")
    k = lambda: Window.partitionBy("o_orderpriority").orderBy(F.desc("o_totalprice"), "o_orderkey")
    add("op_top_k_per_group", lambda s, d: o(s, d).withColumn("r", F.row_number().over(k())).filter("r <= 3").select("o_orderpriority", "o_orderkey", "r"), "SELECT o_orderpriority, o_orderkey, r::INT AS r FROM (SELECT *, row_number() OVER (PARTITION BY o_orderpriority ORDER BY o_totalprice DESC, o_orderkey) AS r FROM orders) WHERE r <= 3")
    add("op_set_ops", lambda s, d: o(s, d).select(F.col("o_custkey").alias("k")).intersect(table(s, d, "customer").filter("c_acctbal > 0").select(F.col("c_custkey").alias("k"))).exceptAll(s.range(0, 100).select(F.col("id").alias("k"))), "SELECT k FROM (SELECT o_custkey AS k FROM orders INTERSECT SELECT c_custkey FROM customer WHERE c_acctbal > 0) EXCEPT ALL SELECT range FROM range(100)")
    add("op_distinct", lambda s, d: li(s, d).select("l_returnflag", "l_linestatus").distinct(), "SELECT DISTINCT l_returnflag, l_linestatus FROM lineitem")
    add("op_bernoulli", lambda s, d: sampling.bernoulli(o(s, d), 50_000, "o_orderkey").select("o_orderkey"), "SELECT o_orderkey FROM orders WHERE ('0x' || substr(md5('42:bernoulli:' || o_orderkey), 1, 15))::BIGINT % 1000000 < 50000")
    add("w07_signature", lambda s, d: _statements(s, d).groupBy(signature(F.col("sql_text")).alias("signature")).agg(F.count(F.lit(1)).alias("n")), r"SELECT lower(trim(regexp_replace(regexp_replace(regexp_replace('SELECT *  FROM orders WHERE o_custkey = ' || o_custkey || ' AND o_orderpriority = ''' || o_orderpriority || '''', '''[^'']*''', '?', 'g'), '\b[0-9]+(\.[0-9]+)?\b', '?', 'g'), '\s+', ' ', 'g'))) AS signature, count(*) AS n FROM orders GROUP BY 1")
    add("op_string", lambda s, d: table(s, d, "part").select("p_partkey", F.upper("p_name").alias("u"), F.length("p_name").alias("l"), F.split("p_name", " ").getItem(0).alias("first"), F.md5("p_name").alias("m"), F.levenshtein("p_brand", F.lit("Brand#11")).alias("lev")), "SELECT p_partkey, upper(p_name) AS u, length(p_name)::INT AS l, split_part(p_name, ' ', 1) AS first, md5(p_name) AS m, levenshtein(p_brand, 'Brand#11')::INT AS lev FROM part")
    add("op_date", lambda s, d: o(s, d).select("o_orderkey", day(F.date_trunc("month", "o_orderdate")).alias("month"), F.year("o_orderdate").alias("y"), F.datediff("o_orderdate", F.lit("1995-01-01")).alias("days"), day(F.add_months("o_orderdate", 1)).alias("next")), "SELECT o_orderkey, strftime(date_trunc('month', o_orderdate), '%Y-%m-%d') AS month, year(o_orderdate)::INT AS y, date_diff('day', DATE '1995-01-01', o_orderdate::DATE)::INT AS days, strftime(o_orderdate::DATE + INTERVAL 1 MONTH, '%Y-%m-%d') AS next FROM orders")
    add("op_math", lambda s, d: o(s, d).select("o_orderkey", F.round(F.sqrt("o_totalprice"), 6).alias("r"), F.round(F.ln("o_totalprice"), 6).alias("l"), F.expr("o_orderkey div 7").alias("q"), F.pmod("o_orderkey", F.lit(7)).alias("m"), F.greatest(F.col("o_orderkey"), F.col("o_custkey")).alias("g")), "SELECT o_orderkey, round(sqrt(o_totalprice), 6) AS r, round(ln(o_totalprice), 6) AS l, o_orderkey // 7 AS q, o_orderkey % 7 AS m, greatest(o_orderkey, o_custkey) AS g FROM orders")
    add("op_array", lambda s, d: table(s, d, "embeddings").select("vec_id", F.size(F.filter("embedding", lambda x: x > 0)).alias("positive"), F.array_position(F.col("embedding"), F.array_max("embedding")).cast("int").alias("peak")), "SELECT vec_id, len(list_filter(embedding, lambda x: x > 0))::INT AS positive, list_position(embedding, list_max(embedding))::INT AS peak FROM embeddings")
    add("op_json", lambda s, d: e(s, d).select("event_id", F.from_json("props", "k int")["k"].alias("k")).groupBy("k").agg(F.count(F.lit(1)).alias("n")), "SELECT (props->>'$.k')::INT AS k, count(*) AS n FROM events GROUP BY 1")
    add("op_subquery", lambda s, d: o(s, d).crossJoin(F.broadcast(o(s, d).agg(F.avg("o_totalprice").alias("m")))).filter("o_totalprice > 1.9 * m").select("o_orderkey"), "SELECT o_orderkey FROM orders WHERE o_totalprice > 1.9 * (SELECT avg(o_totalprice) FROM orders)")
    add("op_approx", lambda s, d: e(s, d).agg(F.approx_count_distinct("user_id").alias("users"), F.percentile_approx("value", 0.5).alias("median")))
