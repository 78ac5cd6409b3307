"""Store of statements in the order of their permutation: a sample of any size is one scan of the first files.

Statements are written with their key (a hash of the id), range-partitioned and sorted by it, so the first n by the key lie in
the first row groups and a key threshold is a filter that Parquet prunes by.
"""

from __future__ import annotations

import atexit
import tempfile
import uuid
from contextlib import suppress

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from bestpick.functions.keys import cutoff, perm_key


def shared_folder(spark: SparkSession, name: str) -> str:
    """A new folder that all executors reach; a machine's own one serves local sessions only."""
    base = spark.conf.get("spark.checkpoint.dir", None)
    if not base:
        if not spark.sparkContext.master.startswith("local["):
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        base = f"file://{tempfile.gettempdir()}"
    path = f"{base.rstrip('/')}/{name}-{uuid.uuid4().hex}"
    atexit.register(_remove, spark, path)
    return path


def _remove(spark: SparkSession, path: str) -> None:
    if spark.sparkContext._jsc is not None:
        with suppress(Exception):  # the session may be gone at exit; the folder is then the cluster's to clear
            at = spark._jvm.org.apache.hadoop.fs.Path(path)
            at.getFileSystem(spark._jsc.hadoopConfiguration()).delete(at, True)


def save(statements: DataFrame, path: str, files: int, id_col: str = "id", seed: int | str = 42) -> None:
    """Writes ``statements`` with ``perm_key`` in about so many files."""
    keyed = statements.withColumn("perm_key", perm_key(F.col(id_col), seed))
    keyed.repartitionByRange(files, "perm_key").sortWithinPartitions("perm_key").write.mode("overwrite").parquet(path)


def first_n(stored: DataFrame, n: int, total: int) -> DataFrame:
    """The first n of ``total`` statements by their key.

    The threshold lets through slightly more than n (six standard deviations of the binomial number), so in effect never
    fewer; the surplus is cut by the key.
    """
    return stored.filter(F.col("perm_key") < cutoff(n + int(6 * n**0.5) + 10, total)).orderBy("perm_key").limit(n)


def histogram(table: DataFrame, column: str) -> DataFrame:
    """(value, upto_ppm): share of the rows at or below each value of an integer or date column, in ppm."""
    from pyspark.sql.types import DateType, TimestampNTZType, TimestampType

    from bestpick.operators.estimate import prefixed

    dated = isinstance(table.schema[column].dataType, (DateType, TimestampType, TimestampNTZType))
    value = F.datediff(F.col(column), F.lit("1970-01-01")) if dated else F.col(column)
    counts = table.groupBy(value.cast("long").alias("value")).agg(F.count(F.lit(1)).alias("n")).filter("value is not null")
    total = counts.agg(F.sum("n").alias("total"))
    return prefixed(counts, "value", ["n"]).crossJoin(F.broadcast(total)).select("value", F.expr("(before_n + n) * 1000000 div total").alias("upto_ppm"))


def selectivity(bindings: DataFrame, column: str, hist: DataFrame) -> DataFrame:
    """``bindings`` with ``sel_ppm`` of the predicate "at or below the bound value", by an equi-join with the histogram."""
    return bindings.join(hist.withColumnRenamed("value", column), column, "left").withColumn("sel_ppm", F.coalesce("upto_ppm", F.lit(0).cast("long"))).drop("upto_ppm")
