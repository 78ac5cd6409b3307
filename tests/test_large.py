"""Queries whose tables grow with the input keep nothing that grows on the driver."""

import time

import duckdb
import numpy as np
import pytest
from oracle import difference
from pyspark.sql import functions as F

from bestpick.operators import validity
from bestpick.registry import ORACLES, QUERIES
from bestpick.sources import workload as W


def test_sessions_are_written_by_executors(spark, sf):
    got = QUERIES["st_sessions"](spark, sf)
    assert got.inputFiles()  # a memory sink has none: its rows lie on the driver
    c = duckdb.connect()
    c.execute(f"CREATE VIEW events AS SELECT * FROM '{sf}/events.parquet'")
    assert difference(spark, c, lambda *_: got, ORACLES["st_sessions"], sf) == ""


def test_variance_of_a_large_load(spark, sf, monkeypatch):
    groups = validity.interval_groups
    small = QUERIES["g05_max_variance"](spark, sf).filter("rho = 5000").first()
    monkeypatch.setattr(validity, "interval_groups", lambda bounds, rho: groups(bounds, rho).withColumn("n", F.col("n") * 60))
    start = time.perf_counter()
    large = QUERIES["g05_max_variance"](spark, sf).filter("rho = 5000").first()
    assert time.perf_counter() - start < 30  # the program over all sums takes minutes
    assert large.max_variance == pytest.approx(small.max_variance, rel=1e-6) and large.states > 60 * small.states


def test_settled_groups():
    draw, settled = np.random.default_rng(5), 0
    for _ in range(400):
        k, top = int(draw.integers(1, 8)), int(draw.choice([3, 8, 60]))
        level = draw.choice([20, 21, 40, 47], k)  # few levels, so groups that are left open come in several widths
        width = draw.integers(0, 10, k) * 2 + level % 2
        rows = ((level - width) // 2, width, draw.integers(1, top, k), 3.0)
        settled += rows[2].sum() > 2 * width.max()
        value, states = validity.max_variance_groups(*rows)
        assert validity.max_variance_settled(*rows) == (pytest.approx(value), states)
    assert 100 < settled < 400


def test_useful_structures_of_the_orders(spark, sf):
    orders, templates = spark.read.parquet(f"{sf}/orders.parquet").count(), W.star_templates()
    got = QUERIES["f03_useful"](spark, sf)
    assert [f.rsplit("/", 1)[1] for f in got.inputFiles()] == ["orders.parquet"]
    rows = got.collect()
    asked = {(i, x.kind, x.table, x.column) for i, t in enumerate(templates) for x in W.candidates(templates) if W.paths(t, frozenset([x])) != W.paths(t, frozenset())}
    assert len(rows) == len(asked) == 85 and {tuple(r[:4]) for r in rows} == asked
    assert sum({r.template: r.statements for r in rows}.values()) == orders
    one = next(r for r in rows if 0 < r.cheaper < r.statements)  # a structure alone makes just these statements cheaper
    x = W.Structure(one.kind, one.table, one.column)
    both = W.costs(W.star(spark, sf).filter(F.col("template") == one.template), W.coefficients(spark, templates, [frozenset(), frozenset([x])]))
    assert both.filter("costs[1] < costs[0]").count() == one.cheaper
    c = duckdb.connect()
    c.execute(f"CREATE VIEW orders AS SELECT * FROM '{sf}/orders.parquet'")
    assert difference(spark, c, lambda *_: got, ORACLES["f03_useful"], sf) == ""
