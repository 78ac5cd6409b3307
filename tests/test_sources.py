"""Cost sources agree with each other; comparisons and tournaments choose the cheapest."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import functions as F

from bestpick.operators import validity
from bestpick.options import SelectorOptions
from bestpick.plans import compare
from bestpick.sources import cost


def rows(spark):
    rng = np.random.default_rng(4)
    base = rng.integers(100, 1000, 400)
    return spark.createDataFrame([(i, "t" + str(i % 3), int(x), [float(x), float(x * 1.3), float(x * 1.5)]) for i, x in enumerate(base)], "id long, template string, x long, all_costs array<double>")


def test_sources_agree(spark):
    df, active = rows(spark), [0, 2]
    columns = cost.ColumnSource({"a": F.col("x"), "b": F.col("x") * 1.3, "c": F.col("x") * 1.5})
    udf = cost.UdfSource(lambda own, i: own["x"] * pd.Series([1.0, 1.3, 1.5])[i], 3, ["x"])
    got = [[r.costs for r in s(df, active).orderBy("id").collect()] for s in (columns, cost.MatrixSource(3), udf)]
    assert np.allclose(got[0], got[1]) and np.allclose(got[0], got[2])


def test_compare_and_tournament(spark):
    df, source, opts = rows(spark), cost.MatrixSource(3), SelectorOptions(strata="none", n_min=10)
    assert compare.run(df, source, opts).best == 0
    assert compare.compare(df, source, 2, 1, 10.0, opts).best == 1
    best, p, results = compare.tournament(df, source, [2, 1, 0], opts=opts)
    assert best == 0 and p >= 0.9 and len(results) == 2
    assert compare.fixed(df, source, 30, opts).n_sampled >= 30


def test_explained_size():
    assert cost.CatalystSource.size_of("Relation x, Statistics(sizeInBytes=3.0 KiB)") == 3072.0


def test_skew_program():
    low, high = np.array([0.0, 1.0, 2.0, 0.0]), np.array([3.0, 4.0, 2.0, 6.0])
    assert abs(validity.max_skew_dp(low, high, 1.0) - validity.brute_max_skew(low, high, 7)) < 0.2
