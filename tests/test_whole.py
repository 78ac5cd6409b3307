"""Queries over whole tables: no statement is cut to some ids, and bounds cover every row."""

import re

import pytest

from bestpick.registry import ORACLES, QUERIES

LIMIT = re.compile(r"WHERE (o_orderkey|l_orderkey|event_id|id) < \d+")


def test_no_statement_is_cut():
    assert [n for n, sql in ORACLES.items() if LIMIT.search(sql)] == []


def test_max_variance_of_the_table(spark, sf):
    exact, upper = QUERIES["g05_max_variance"](spark, sf).filter("rho = 5000").first(), QUERIES["g11_relaxed"](spark, sf).first()
    assert exact.max_variance**0.5 == pytest.approx(upper.upper_sd, rel=0.01)


def test_trace_bounds(spark, sf):
    events = spark.read.parquet(f"{sf}/events.parquet").count()
    assert QUERIES["f08_diff_intervals"](spark, sf).count() == events and QUERIES["f10_widened"](spark, sf).count() == 2 * events
    assert {r.violations for r in QUERIES["f07_trace_violations"](spark, sf).collect()} == {0}
    bounds = QUERIES["f06_intervals"](spark, sf)
    known = bounds.filter("low = high").select("id").distinct()
    assert bounds.count() == 2 * events and known.filter("id % 40 <> 0").count() > 0
