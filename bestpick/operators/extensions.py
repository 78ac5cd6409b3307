"""Sinks, user-defined functions, recursive queries and sketches, each as one named query."""

from __future__ import annotations

from functools import reduce

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from bestpick.sources import store


def formats(s: SparkSession, d: str) -> DataFrame:
    """Statements written to every file sink and read back: rows and a checksum by format."""
    folder = store.shared_folder(s, "formats")
    rows = s.read.parquet(f"{d}/orders.parquet").select("o_orderkey", "o_custkey", "o_orderstatus", "o_orderpriority")
    rows.write.partitionBy("o_orderstatus").parquet(f"{folder}/partitioned")
    rows.write.option("header", "true").csv(f"{folder}/csv")
    rows.write.json(f"{folder}/json")
    rows.write.orc(f"{folder}/orc")
    rows.select(F.to_json(F.struct("*")).alias("value")).write.text(f"{folder}/text")
    back = {
        "partitioned": s.read.parquet(f"{folder}/partitioned"),
        "csv": s.read.schema(rows.schema).option("header", "true").csv(f"{folder}/csv"),
        "json": s.read.schema(rows.schema).json(f"{folder}/json"),
        "orc": s.read.orc(f"{folder}/orc"),
        "text": s.read.text(f"{folder}/text").select(F.from_json("value", rows.schema).alias("x")).select("x.*"),
    }
    sums = [x.agg(F.lit(name).alias("format"), F.count(F.lit(1)).alias("n"), F.sum(F.col("o_orderkey") * 31 + F.col("o_custkey")).alias("checksum"), F.countDistinct("o_orderpriority", "o_orderstatus").alias("kinds")) for name, x in back.items()]
    return reduce(DataFrame.union, sums)


class BlockPlan:
    """The doubling blocks that a sample of n items is fetched in."""

    def eval(self, n: int, block: int):
        number, at = 0, 0
        while at < n:
            size = min(block, n - at)
            yield number, at, size
            number, at, block = number + 1, at + size, 2 * block


def block_plan(s: SparkSession, d: str) -> DataFrame:
    n = s.read.parquet(f"{d}/orders.parquet").count()
    return F.udtf(BlockPlan, returnType="block int, first long, size long")(F.lit(n), F.lit(32))


def block_plan_sql(s: SparkSession, d: str) -> DataFrame:
    """The same plan by a recursive query."""
    n = s.read.parquet(f"{d}/orders.parquet").count()
    return s.sql(f"WITH RECURSIVE p(block, first, size) AS (SELECT 0, 0L, least(32L, {n}L) UNION ALL SELECT block + 1, first + size, least(shiftleft(32L, block + 1), {n} - first - size) FROM p WHERE first + size < {n}) SELECT block, first, size FROM p")


def _skew(x: pd.Series) -> float:
    d = x - x.mean()
    return float((d**3).mean() / (d * d).mean() ** 1.5)


def skew_by_type(s: SparkSession, d: str) -> DataFrame:
    """Grouped-aggregate function in Python beside Spark's own skewness; meant for groups that fit a task."""
    e = s.read.parquet(f"{d}/events.parquet")
    own = e.groupBy("event_type").agg(F.round(F.pandas_udf(_skew, "double")("value"), 5).alias("g1"))
    return own.join(e.groupBy("event_type").agg(F.round(F.skewness("value"), 5).alias("built_in")), "event_type")


def lateral(s: SparkSession, d: str) -> DataFrame:
    """Nations with their two richest customers, by a lateral subquery."""
    for t in ("nation", "customer"):
        s.read.parquet(f"{d}/{t}.parquet").createOrReplaceTempView(f"bestpick_{t}")
    return s.sql("SELECT n_name, c_custkey FROM bestpick_nation, LATERAL (SELECT c_custkey FROM bestpick_customer WHERE c_nationkey = n_nationkey ORDER BY c_acctbal DESC, c_custkey LIMIT 2)")


def sketches(s: SparkSession, d: str) -> DataFrame:
    """Mergeable sketches beside the exact figures: distinct users, the median, and the count of the busiest user."""
    e = s.read.parquet(f"{d}/events.parquet")
    busiest = e.groupBy("user_id").agg(F.count(F.lit(1)).alias("n")).agg(F.max("n").alias("busiest"))
    by_day = e.groupBy(F.to_date("ts").alias("day")).agg(F.hll_sketch_agg("user_id").alias("h"))
    users = by_day.agg(F.hll_sketch_estimate(F.hll_union_agg("h")).alias("users_sketch"))
    exact = e.agg(F.countDistinct("user_id").alias("users"), F.percentile("value", 0.5).alias("median"), F.percentile_approx("value", 0.5, 10000).alias("median_sketch"))
    return exact.crossJoin(users).crossJoin(busiest)  # one row each


def register(add) -> None:
    one = "SELECT '{0}' AS format, count(*) AS n, sum(o_orderkey * 31 + o_custkey)::BIGINT AS checksum, count(DISTINCT (o_orderpriority, o_orderstatus)) AS kinds FROM orders"
    add("op_formats", formats, " UNION ALL ".join(one.format(x) for x in ("partitioned", "csv", "json", "orc", "text")))
    plan = "WITH RECURSIVE n AS (SELECT count(*) AS n FROM orders), p(block, first, size) AS (SELECT 0, 0::BIGINT, least(32::BIGINT, n) FROM n UNION ALL SELECT block + 1, first + size, least(32::BIGINT << (block + 1), n - first - size) FROM p, n WHERE first + size < n) SELECT block, first, size FROM p"
    add("op_udtf", block_plan, plan)
    add("op_recursive", block_plan_sql, plan)
    g1 = "(avg(x * x * x) - 3 * avg(x) * avg(x * x) + 2 * avg(x) * avg(x) * avg(x)) / pow(avg(x * x) - avg(x) * avg(x), 1.5)"
    add("op_udaf", skew_by_type, f"SELECT event_type, round({g1}, 5) AS g1, round({g1}, 5) AS built_in FROM (SELECT event_type, value AS x FROM events) GROUP BY 1")
    add("op_lateral", lateral, "SELECT n_name, c_custkey FROM nation, LATERAL (SELECT c_custkey FROM customer WHERE c_nationkey = n_nationkey ORDER BY c_acctbal DESC, c_custkey LIMIT 2)")
    add("op_sketches", sketches)
