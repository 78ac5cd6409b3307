"""Cost intervals of statements that were not sampled, from few what-if calls.

Selects: the base design (no extra structure) gives the upper end, the design with every useful structure the lower one.
Writes are split into a select part and a pure update part; the update part of a template is bounded by its statements
with the fewest and the most affected rows, two calls for each template and alternative.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from bestpick.sources import workload as W


def split_dml(load: DataFrame) -> DataFrame:
    """Adds what each statement's select and update parts are: reads (not for inserts) and rows written (not for selects)."""
    return load.withColumns({"reads": F.col("kind") != "I", "written": F.when(F.col("kind").isin("U", "D", "I"), F.col("set_rows")).otherwise(F.lit(0).cast("long"))})


def select_bounds(load: DataFrame, templates: list[W.Template]) -> DataFrame:
    """(id, template, written, select_low, select_high)."""
    spark = load.sparkSession
    pure = [W.Template(t.refs, t.join_ppm, t.view) for t in templates]  # without upkeep: the select part alone
    got = W.costs(split_dml(load), W.coefficients(spark, pure, [frozenset(W.candidates(templates)), frozenset()]))
    return got.select("id", "template", "written", F.get("costs", F.lit(0)).alias("select_low"), F.get("costs", F.lit(1)).alias("select_high"))


def requests(templates: list[W.Template]) -> list[tuple[int, str, str, str, int, int, int, int]]:
    """(template, kind, table, column, ref, fixed, per_ppm, scan) of the structures that each template's access paths ask for,
    by request instead of by guessing.

    A design is offered every structure of every template; a structure is useful to a template if one of its references
    has a path that only this structure opens.  ``scan`` is what the reference costs without it.
    """
    every, rows = W.candidates(templates), []
    for i, t in enumerate(templates):
        for x in every:
            for r, (own, bare) in enumerate(zip(W.paths(t, frozenset([x])), W.paths(t, frozenset()), strict=True)):
                rows += [(i, x.kind, x.table, x.column, r, fixed, per, bare[0][0]) for fixed, per in own if (fixed, per) not in bare]
    return rows


def useful(load: DataFrame, templates: list[W.Template]) -> DataFrame:
    """(template, kind, table, column, statements, cheaper) of the structures useful to the templates of a load: how many of
    its statements ask for one, and for how many of these it alone opens a path that costs less than the scan."""
    asked: dict[tuple, list[dict]] = {}
    for *key, ref, fixed, per, scan in requests(templates):
        asked.setdefault(tuple(key), []).append({"ref": ref, "fixed": fixed, "per_ppm": per, "scan": scan})
    schema = "template int, structure string, table string, column string, paths array<struct<ref:int,fixed:long,per_ppm:long,scan:long>>"
    opened = load.sparkSession.createDataFrame([(*key, paths) for key, paths in asked.items()], schema)
    alike = load.filter("kind <> 'I'").groupBy("template", "sel_ppm").agg(F.count(F.lit(1)).alias("n"))  # an insert has no select part
    both = alike.join(F.broadcast(opened), "template")
    less = F.exists("paths", lambda p: p["fixed"] + F.floor(p["per_ppm"] * F.get("sel_ppm", p["ref"]) / 1_000_000).cast("long") < p["scan"])
    return both.groupBy("template", F.col("structure").alias("kind"), "table", "column").agg(F.sum("n").alias("statements"), F.sum(F.when(less, F.col("n")).otherwise(F.lit(0).cast("long"))).alias("cheaper"))


def ledger(load: DataFrame, alternatives: int) -> DataFrame:
    """What-if calls of the intervals by purpose, apart from the selector's own: two for each statement that reads (a tuner makes
    them anyway), and two for each writing template and alternative."""
    reads = F.count(F.when(F.col("kind") != "I", 1))
    updates = F.countDistinct(F.when(F.col("kind") != "S", F.col("template"))) * 2 * alternatives
    one = load.agg(reads.alias("base"), reads.alias("all structures"), updates.alias("updates"))
    return one.unpivot([], one.columns, "kind", "calls")


def update_part(load: DataFrame, templates: list[W.Template], designs: list[frozenset[W.Structure]]) -> DataFrame:
    """(template, config, update_low, update_high) from each template's least and largest statement."""
    spark = load.sparkSession
    calls = spark.createDataFrame([(i, c, W.upkeep(t, d)) for i, t in enumerate(templates) for c, d in enumerate(designs)], "template int, config int, by_row long")
    ends = split_dml(load).groupBy("template").agg(F.min("written").alias("low"), F.max("written").alias("high"))
    return ends.join(F.broadcast(calls), "template").select("template", "config", (F.col("by_row") * F.col("low")).alias("update_low"), (F.col("by_row") * F.col("high")).alias("update_high"))


def intervals(load: DataFrame, templates: list[W.Template], designs: list[frozenset[W.Structure]], sampled: DataFrame | None = None) -> DataFrame:
    """(id, template, config, low, high); statements of ``sampled(id, config, cost)`` collapse to their known cost."""
    both = select_bounds(load, templates).join(F.broadcast(update_part(load, templates, designs)), "template")
    out = both.select("id", "template", "config", (F.col("select_low") + F.col("update_low")).alias("low"), (F.col("select_high") + F.col("update_high")).alias("high"))
    if sampled is None:
        return out
    known = sampled.select("id", "config", F.col("cost").alias("known"))
    return out.join(known, ["id", "config"], "left").select("id", "template", "config", F.coalesce("known", "low").alias("low"), F.coalesce("known", "high").alias("high"))


def widen(bounds: DataFrame, percent: float) -> DataFrame:
    """Deliberately loose bounds."""
    return bounds.withColumns({"low": F.floor(F.col("low") * (1 - percent / 100)).cast("long"), "high": F.ceil(F.col("high") * (1 + percent / 100)).cast("long")})


def diff_intervals(bounds: DataFrame, a: int, b: int) -> DataFrame:
    """Intervals of the difference of alternative a to alternative b, for the paired scheme."""
    of = lambda c, n: bounds.filter(F.col("config") == c).select("id", F.col("low").alias(f"low_{n}"), F.col("high").alias(f"high_{n}"))
    return of(a, "a").join(of(b, "b"), "id").select("id", (F.col("low_a") - F.col("high_b")).alias("low"), (F.col("high_a") - F.col("low_b")).alias("high"))


def violations(bounds: DataFrame, costs: DataFrame) -> DataFrame:
    """Statements whose cost lies outside its interval; none for a well-behaved cost model."""
    cost: Column = F.col("cost")
    return bounds.join(costs.select("id", "config", "cost"), ["id", "config"]).filter((cost < F.col("low")) | (cost > F.col("high")))
