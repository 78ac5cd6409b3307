"""Populations of the general operator on the given tables: id, stratum and integer costs of the alternatives."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

NAMES = ["c0", "c1", "c2"]


def tariffs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Orders under three shipping tariffs, in cents; strata are status and priority."""
    o = spark.read.parquet(f"{sf_dir}/orders.parquet")
    cents = F.floor(F.col("o_totalprice") * 100 + F.lit(0.5)).cast("long")
    part = lambda c, ppt: F.floor(c * ppt / 1000).cast("long")
    rows = o.select(F.col("o_orderkey").alias("id"), F.concat_ws("|", "o_orderstatus", "o_orderpriority").alias("stratum"), "o_orderstatus", cents.alias("cents"))
    c = F.col("cents")
    return rows.select("id", "stratum", (part(c, 30) + 500).alias("c0"), (part(c, 28) + 90_000).alias("c1"), F.when(F.col("o_orderstatus") == "F", part(c, 31) + 300).otherwise(part(c, 27) + 150_000).alias("c2"))


TARIFFS_SQL = """SELECT id, stratum, floor(cents * 30 / 1000)::BIGINT + 500 AS c0, floor(cents * 28 / 1000)::BIGINT + 90000 AS c1,
 CASE WHEN o_orderstatus = 'F' THEN floor(cents * 31 / 1000)::BIGINT + 300 ELSE floor(cents * 27 / 1000)::BIGINT + 150000 END AS c2
 FROM (SELECT o_orderkey AS id, o_orderstatus || '|' || o_orderpriority AS stratum, o_orderstatus, floor(o_totalprice * 100 + 0.5)::BIGINT AS cents FROM orders)"""


def _hashed(*columns: str) -> tuple[str, str]:
    """A 60-bit key of rows without an id, in Spark's and DuckDB's SQL."""
    text = "md5(concat_ws('|', " + ", ".join(f"CAST({c} AS VARCHAR(20))" for c in columns) + "))"
    return f"CAST(conv(substring({text}, 1, 15), 16, 10) AS BIGINT)", f"('0x' || substr({text}, 1, 15))::BIGINT"


#: (table, id, stratum, cost expressions) of further populations; the expressions are the same in Spark's and DuckDB's SQL.
OTHERS = {
    "events": ("events", "event_id", "event_type", ["CAST(floor(value * 100) AS BIGINT)", "CAST(floor(value * 80) AS BIGINT) + 900", "CAST(floor(value * value) AS BIGINT) + 300"]),
    "documents": ("documents", "doc_id", "lang", ["n_chars * 3 + 100", "n_chars * 2 + 2500", "CASE WHEN lang = 'en' THEN n_chars ELSE n_chars * 4 END + 500"]),
    "pages": ("pages", "page_id", "CAST(page_id % 5 AS VARCHAR(9))", ["CAST(length(html) AS BIGINT) * 2", "CAST(length(html) AS BIGINT) + 3000", "CAST(length(url) AS BIGINT) * 150"]),
    "conversations": ("conversations", _hashed("conv_id", "turn"), "role", ["CAST(length(text) AS BIGINT) + 10", "CASE WHEN role = 'user' THEN CAST(length(text) AS BIGINT) * 2 ELSE 90 END", "CAST(300 AS BIGINT)"]),
    "customer": ("customer", "c_custkey", "c_mktsegment", ["CAST(floor(c_acctbal) AS BIGINT) + 2000", "CAST(floor(c_acctbal * 0.5) AS BIGINT) + 4000", "CAST(6400 AS BIGINT)"]),
    "supplier": ("supplier", "s_suppkey", "CAST(s_nationkey AS VARCHAR(9))", ["CAST(floor(s_acctbal) AS BIGINT) + 2000", "CAST(floor(s_acctbal * 0.5) AS BIGINT) + 4000", "CAST(6400 AS BIGINT)"]),
    "part": ("part", "p_partkey", "p_brand", ["CAST(floor(p_retailprice) AS BIGINT)", "CAST(p_size AS BIGINT) * 40", "CAST(1000 AS BIGINT)"]),
    "nation": ("nation", "n_nationkey", "CAST(n_regionkey AS VARCHAR(9))", ["CAST(n_nationkey AS BIGINT) + 5", "CAST(20 AS BIGINT)", "CAST(n_nationkey AS BIGINT) * 2"]),
    "labels": ("labels", "doc_id", "CAST(toxic AS VARCHAR(9))", ["CAST(quality AS BIGINT) * 10 + 1", "CAST(toxic AS BIGINT) * 20 + 3", "CAST(8 AS BIGINT)"]),
    "region": ("region", "r_regionkey", "r_name", ["CAST(r_regionkey AS BIGINT) * 3 + 1", "CAST(9 AS BIGINT)", "CAST(12 - r_regionkey * 2 AS BIGINT)"]),
    "benchmark": ("benchmark", "item_id", "CAST(item_id % 4 AS VARCHAR(9))", ["CAST(length(text) AS BIGINT) * 2", "CAST(length(text) AS BIGINT) + 120", "CAST(300 AS BIGINT)"]),
    "lineitem": ("lineitem", _hashed("l_orderkey", "l_partkey", "l_suppkey", "l_linenumber"), "l_returnflag || l_linestatus", ["CAST(floor(l_extendedprice * (1 - l_discount)) AS BIGINT)", "CAST(floor(l_extendedprice * 0.95) AS BIGINT)", "CAST(floor(l_extendedprice * (1 + l_tax) * 0.9) AS BIGINT)"]),
}


def population(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    table, key, stratum, costs = OTHERS[name]
    rows = spark.read.parquet(f"{sf_dir}/{table}.parquet")
    key = key if isinstance(key, str) else key[0]
    return rows.select(F.expr(key).cast("long").alias("id"), F.expr(stratum).alias("stratum"), *(F.expr(c).alias(n) for n, c in zip(NAMES, costs, strict=True)))


def population_sql(name: str) -> str:
    table, key, stratum, costs = OTHERS[name]
    key = key if isinstance(key, str) else key[1]
    return f"SELECT ({key})::BIGINT AS id, {stratum} AS stratum, {', '.join(f'{c} AS {n}' for n, c in zip(NAMES, costs, strict=True))} FROM {table}"


def medoids(spark: SparkSession, sf_dir: str, k: int = 8) -> DataFrame:
    """Embeddings under k candidate medoids (the vectors first by hash): squared distances in millionths; strata are labels."""
    rows = spark.read.parquet(f"{sf_dir}/embeddings.parquet").select(F.col("vec_id").cast("long").alias("id"), F.col("label").cast("string").alias("stratum"), "embedding")
    centres = rows.orderBy(F.md5(F.concat(F.lit("42:"), F.col("id").cast("string")))).limit(k).agg(F.collect_list("embedding").alias("centres"))  # k vectors
    apart = lambda c: F.aggregate(F.zip_with("embedding", c, lambda x, y: (x - y) * (x - y)), F.lit(0.0), lambda a, x: a + x.cast("double"))
    held = rows.crossJoin(F.broadcast(centres)).withColumn("costs", F.transform("centres", lambda c: F.floor(apart(c) * 1_000_000).cast("long")))
    return held.select("id", "stratum", *(F.get("costs", F.lit(i)).alias(f"c{i}") for i in range(k)))
