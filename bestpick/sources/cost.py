"""Sources of costs: each adds ``costs`` (one number for each active alternative) to the rows it is asked for and counts calls.

A call is one item under one alternative.  Sources are lazy: only the rows of a fetched block are ever priced.
"""

from __future__ import annotations

import re
from collections.abc import Callable
from concurrent.futures import ThreadPoolExecutor
from typing import Protocol

import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from bestpick.sources import workload as W


class CostSource(Protocol):
    k: int

    def __call__(self, rows: DataFrame, active: list[int]) -> DataFrame: ...


class ColumnSource:
    """Any k column expressions over the rows."""

    def __init__(self, measures: dict[str, Column]):
        self.names, self.columns, self.k = list(measures), list(measures.values()), len(measures)

    def __call__(self, rows: DataFrame, active: list[int]) -> DataFrame:
        return rows.withColumn("costs", F.array(*(self.columns[i].cast("double") for i in active)))


class MatrixSource:
    """Rows that carry an array column with the costs of all alternatives."""

    def __init__(self, k: int, column: str = "all_costs"):
        self.k, self.column = k, column

    def __call__(self, rows: DataFrame, active: list[int]) -> DataFrame:
        return rows.withColumn("costs", F.array(*(F.get(self.column, F.lit(i)).cast("double") for i in active)))


class ModelSource:
    """The analytic model over a workload's statements; only the active designs' coefficients are sent."""

    def __init__(self, templates: list[W.Template], designs: list[frozenset[W.Structure]]):
        self.templates, self.designs, self.k = templates, designs, len(designs)

    def __call__(self, rows: DataFrame, active: list[int]) -> DataFrame:
        coefs = W.coefficients(rows.sparkSession, self.templates, [self.designs[i] for i in active])
        named = rows.withColumn("template", F.col("template").cast("int"))
        return W.costs(named, coefs).withColumn("costs", F.col("costs").cast("array<double>"))


class UdfSource:
    """A Python cost function of (rows as pandas, alternative) giving a series; Arrow batches, never row by row."""

    def __init__(self, fn: Callable[[pd.DataFrame, int], pd.Series], k: int, inputs: list[str]):
        self.fn, self.k, self.inputs = fn, k, inputs

    def __call__(self, rows: DataFrame, active: list[int]) -> DataFrame:
        fn, inputs = self.fn, self.inputs

        @F.pandas_udf("array<double>")
        def priced(own: pd.DataFrame) -> pd.Series:
            table = pd.concat([fn(own[inputs], i) for i in active], axis=1)
            return pd.Series(list(table.to_numpy(float)))

        return rows.withColumn("costs", priced(F.struct(*inputs)))


class CatalystSource:
    """Spark's own optimizer as the what-if source: size estimates of each statement under each set of temporary views.

    ``views`` maps view names to tables for each alternative.  A call explains one statement with costs and reads the
    root's size estimate, so this suits small loads; statements are explained by a few driver threads.
    """

    def __init__(self, spark: SparkSession, views: list[dict[str, DataFrame]], threads: int = 4):
        self.spark, self.views, self.k, self.threads, self.calls = spark, views, len(views), threads, 0

    @staticmethod
    def size_of(plan: str) -> float:
        """Bytes at the root of an explained plan."""
        unit = {"B": 1, "KIB": 2**10, "MIB": 2**20, "GIB": 2**30, "TIB": 2**40, "PIB": 2**50, "EIB": 2**60}
        found = re.search(r"sizeInBytes=([\d.E+]+) ([KMGTPE]?i?B)", plan)
        return float(found[1]) * unit[found[2].upper()] if found else float("nan")

    def cost(self, statement: str, alternative: int) -> float:
        session = self.spark.newSession()  # its temporary views are its own
        for name, df in self.views[alternative].items():
            session.read.parquet(*df.inputFiles()).createOrReplaceTempView(name)
        self.calls += 1
        return self.size_of(session.sql(f"EXPLAIN COST {statement}").first()[0])

    def costs(self, statements: list[str]) -> list[list[float]]:
        with ThreadPoolExecutor(self.threads) as pool:
            return [list(pool.map(lambda i, q=q: self.cost(q, i), range(self.k))) for q in statements]
