"""Statement workloads rebuilt from the given tables, alternatives (sets of structures) and an integer cost model.

``star``: one statement for each order, 22 templates, parameters skewed by Zipf ranks.  ``trace``: one statement for each
event, 125 templates of selects and writes over 500 virtual tables.  All draws are md5 values of ids, so any engine can
rebuild them.  Costs are integers (thousandths of a page read), so sums are exact in any order.
"""

from __future__ import annotations

import hashlib
from dataclasses import dataclass
from functools import cache

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from bestpick.functions.keys import draw, draw_sql

#: Rows and bytes of a row of the star schema at about 1 GB.
TABLES = {"lineitem": (6_000_000, 110), "orders": (1_500_000, 100), "customer": (150_000, 160), "part": (200_000, 150), "supplier": (10_000, 140), "nation": (25, 100), "region": (5, 100)}

#: (name, references as (table, predicate column), join factor ppm, has a view) by template.
STAR = [
    ("pricing summary", [("lineitem", "l_shipdate")], 0, True),
    ("order lookup", [("orders", "o_orderkey")], 0, False),
    ("orders of a customer", [("orders", "o_custkey")], 0, False),
    ("segment and date", [("customer", "c_mktsegment"), ("orders", "o_orderdate")], 40, False),
    ("region revenue", [("orders", "o_orderdate"), ("lineitem", "l_orderkey")], 90, True),
    ("discount band", [("lineitem", "l_discount")], 0, False),
    ("nation pair volume", [("lineitem", "l_shipdate"), ("customer", "c_nationkey")], 80, True),
    ("market share", [("part", "p_type"), ("orders", "o_orderdate")], 70, True),
    ("profit by nation", [("part", "p_name"), ("lineitem", "l_partkey")], 90, True),
    ("returned items", [("orders", "o_orderdate"), ("lineitem", "l_returnflag")], 60, False),
    ("part lookup", [("part", "p_partkey")], 0, False),
    ("priority counts", [("orders", "o_orderdate"), ("lineitem", "l_orderkey")], 30, False),
    ("order distribution", [("customer", "c_custkey"), ("orders", "o_custkey")], 30, True),
    ("promotion share", [("lineitem", "l_shipdate"), ("part", "p_type")], 20, True),
    ("top supplier", [("lineitem", "l_shipdate"), ("supplier", "s_suppkey")], 10, False),
    ("brand counts", [("part", "p_brand"), ("lineitem", "l_partkey")], 20, False),
    ("small quantity", [("lineitem", "l_partkey"), ("part", "p_brand")], 10, False),
    ("large orders", [("orders", "o_totalprice"), ("lineitem", "l_orderkey")], 50, False),
    ("disjunction", [("part", "p_size"), ("lineitem", "l_quantity")], 20, False),
    ("supplier of parts", [("part", "p_name"), ("lineitem", "l_suppkey")], 20, False),
    ("late supplier", [("supplier", "s_nationkey"), ("lineitem", "l_orderkey")], 60, False),
    ("idle customers", [("customer", "c_acctbal"), ("orders", "o_custkey")], 10, False),
]

RANKS = 100


def zipf_cumulative(m: int, theta: float = 1.0) -> list[int]:
    """Cumulative weights of the ranks 1..m in ppm, the last being 1,000,000."""
    w = 1.0 / np.arange(1, m + 1) ** theta
    return [*np.floor(np.cumsum(w / w.sum())[:-1] * 1e6).astype(int).tolist(), 1_000_000]


def zipf_rank(u: Column, m: int, theta: float = 1.0) -> Column:
    """Rank from 0 for a uniform draw in 0..999,999: how many cumulative weights it has passed.

    A tree of comparisons, so it stays in generated code; ``u`` should be a plain column, for every node names it.
    """
    edges = zipf_cumulative(m, theta)

    def among(low: int, high: int) -> Column:
        if low == high:
            return F.lit(low)
        mid = (low + high) // 2
        return F.when(u < edges[mid], among(low, mid)).otherwise(among(mid + 1, high))

    return among(0, m - 1)


def _ranked(rows: DataFrame, theta: float = 1.0) -> DataFrame:
    """``rows(id, ...)`` with ``sel_ppm``, the squares of two ranks: small selectivities are frequent, large ones rare."""
    tags = ("first", "second")
    drawn = rows.select("*", *(draw(F.col("id"), t).alias(f"u_{t}") for t in tags))
    ranked = drawn.select("*", *((zipf_rank(F.col(f"u_{t}"), RANKS, theta) + 1).cast("long").alias(f"r_{t}") for t in tags))
    return ranked.select(*rows.columns, F.array(*(F.col(f"r_{t}") * F.col(f"r_{t}") * 100 for t in tags)).alias("sel_ppm"))


def zipf_rank_sql(u: str, m: int, theta: float = 1.0) -> str:
    return f"len(list_filter({zipf_cumulative(m, theta)}, lambda c: c <= {u}))"


def star(spark: SparkSession, sf_dir: str, n: int | None = None, theta: float = 1.0) -> DataFrame:
    """(id, template, kind, sel_ppm of two references) of all orders, or of those under ``n``: small selectivities are frequent, large ones rare."""
    orders = spark.read.parquet(f"{sf_dir}/orders.parquet").select(F.col("o_orderkey").alias("id"))
    orders = orders if n is None else orders.filter(F.col("id") < n)
    drawn = orders.select("id", draw(F.col("id"), "template").alias("u"))
    return _ranked(drawn.select("id", zipf_rank(F.col("u"), len(STAR), theta).alias("template"), F.lit("S").alias("kind"), F.lit(0).cast("long").alias("set_rows")), theta)


def _sel_sql(key: str, theta: float = 1.0) -> str:
    one = lambda tag: f"({zipf_rank_sql(draw_sql(key, tag), RANKS, theta)} + 1)::BIGINT"
    return ", ".join(f"{one(t)} * {one(t)} * 100" for t in ("first", "second"))


def star_sql(theta: float = 1.0) -> str:
    return f"SELECT o_orderkey AS id, {zipf_rank_sql(draw_sql('o_orderkey', 'template'), len(STAR), theta)}::INT AS template, 'S' AS kind, 0::BIGINT AS set_rows, [{_sel_sql('o_orderkey', theta)}] AS sel_ppm FROM orders"


def trace_sql() -> str:
    return f"SELECT event_id AS id, ((list_position(['click', 'error', 'purchase', 'signup', 'view'], event_type) - 1) * 25 + (props->>'$.k')::INT // 4)::INT AS template, CASE event_type WHEN 'signup' THEN 'I' WHEN 'purchase' THEN 'U' WHEN 'error' THEN 'D' ELSE 'S' END AS kind, greatest(1, floor(value))::BIGINT AS set_rows, [{_sel_sql('event_id')}] AS sel_ppm FROM events"


def costs_sql(load: str, templates: list[Template], designs: list[frozenset[Structure]], name: str = "cost") -> str:
    """Named subqueries that end in ``name(id, template, config, cost)``; ``load`` names a subquery of statements."""
    coef = ", ".join(str((i, k, r, a, b)) for i, t in enumerate(templates) for k, d in enumerate(designs) for r, p in enumerate(paths(t, d)) for a, b in p)
    rest = ", ".join(str((i, k, sum(x[2] for x in t.refs) * t.join_ppm // 1000, upkeep(t, d))) for i, t in enumerate(templates) for k, d in enumerate(designs))
    return f"""cf_{name}(template, config, ref, fixed, per) AS (VALUES {coef}), jn_{name}(template, config, factor, by_row) AS (VALUES {rest}),
 pr_{name} AS (SELECT id, config, sum(c) AS c FROM (SELECT id, config, ref, min(fixed + floor(per * sel_ppm[ref + 1] / 1000000)::BIGINT) AS c FROM {load} JOIN cf_{name} USING (template) GROUP BY ALL) GROUP BY ALL),
 {name} AS (SELECT id, {load}.template, config, (CASE WHEN kind <> 'I' THEN c + floor(factor * sel_ppm[1] / 1000000) ELSE 0 END + by_row * set_rows)::BIGINT AS cost FROM pr_{name} JOIN {load} USING (id) JOIN jn_{name} USING (config) WHERE jn_{name}.template = {load}.template)"""


def trace(spark: SparkSession, sf_dir: str, n: int | None = None) -> DataFrame:
    """One statement for each event, or for those under ``n``: template from type and parameter group, kind from type, affected rows from value."""
    kinds = {"view": "S", "click": "S", "signup": "I", "purchase": "U", "error": "D"}
    order = F.array(*(F.lit(x) for x in sorted(kinds)))
    e = spark.read.parquet(f"{sf_dir}/events.parquet")
    e = e if n is None else e.filter(F.col("event_id") < n)
    k = F.get_json_object("props", "$.k").cast("int")
    kind = F.lit("S")
    for name, x in kinds.items():
        kind = F.when(F.col("event_type") == name, F.lit(x)).otherwise(kind)
    template = (F.array_position(order, F.col("event_type")).cast("int") - 1) * 25 + F.floor(k / 4).cast("int")
    return _ranked(e.select(F.col("event_id").alias("id"), template.alias("template"), kind.alias("kind"), F.greatest(F.lit(1), F.floor("value")).cast("long").alias("set_rows")))


# ------------------------------------------------------------------ structures and coefficients


@dataclass(frozen=True)
class Structure:
    """sorted or covering on (table, column), or a view for a template."""

    kind: str
    table: str
    column: str


@dataclass(frozen=True)
class Template:
    refs: tuple[tuple[str, str, int, int], ...]  # table, column, rows, pages
    join_ppm: int
    view: str | None
    writes: bool = False


def _md5(text: str) -> int:
    return int(hashlib.md5(text.encode()).hexdigest()[:15], 16)


def star_templates() -> list[Template]:
    pages = {t: r * w // 8192 + 1 for t, (r, w) in TABLES.items()}
    return [Template(tuple((t, c, TABLES[t][0], pages[t]) for t, c in refs), join, name if view else None) for name, refs, join, view in STAR]


def trace_templates() -> list[Template]:
    """125 templates over 500 virtual tables of Zipf-like sizes; the error, purchase and signup ones write."""
    out = []
    for t in range(125):
        refs = []
        for r in range(2):
            table = _md5(f"42:table:{t}:{r}") % 500
            rows = 2_000_000 // (table + 1) + 1000
            refs.append((f"v{table}", f"c{_md5(f'42:column:{t}:{r}') % 4}", rows, rows * 120 // 8192 + 1))
        kind = ("click", "error", "purchase", "signup", "view")[t // 25]
        out.append(Template(tuple(refs), 20, f"view{t}" if t % 10 == 0 and kind in ("click", "view") else None, kind in ("error", "purchase", "signup")))
    return out


def candidates(templates: list[Template]) -> list[Structure]:
    """Structures that some template's access paths ask for."""
    found = {Structure(kind, t, c) for x in templates for t, c, _, _ in x.refs for kind in ("sorted", "covering")}
    return sorted(found | {Structure("view", x.view, "") for x in templates if x.view}, key=lambda s: (s.kind, s.table, s.column))


#: A reference's paths: (fixed, per ppm of selectivity) in thousandths of a page.
Paths = list[tuple[int, int]]


def paths(template: Template, design: frozenset[Structure]) -> list[Paths]:
    out = []
    for i, (t, c, rows, pages) in enumerate(template.refs):
        own = [(1000 * pages, 0)]
        if Structure("sorted", t, c) in design:
            own.append((3000, 1000 * pages + 2 * rows))
        if Structure("covering", t, c) in design:
            own.append((3000, 250 * pages))
        if i == 0 and template.view and Structure("view", template.view, "") in design:
            own.append((20_000, 50 * pages))
        out.append(own)
    return out


def upkeep(template: Template, design: frozenset[Structure]) -> int:
    """Cost of a written row: itself and every structure on the first table."""
    return 1000 + 300 * sum(s.table == template.refs[0][0] for s in design) if template.writes else 0


def coefficients(spark: SparkSession, templates: list[Template], designs: list[frozenset[Structure]]) -> DataFrame:
    """(template, join_factor, coef, upkeep): coef[config][reference] are the paths.  One row for each template: small."""
    rows = [(i, sum(r[2] for r in t.refs) * t.join_ppm // 1000, [[[{"fixed": a, "per_ppm": b} for a, b in p] for p in paths(t, d)] for d in designs], [upkeep(t, d) for d in designs]) for i, t in enumerate(templates)]
    return spark.createDataFrame(rows, "template int, join_factor long, coef array<array<array<struct<fixed:long,per_ppm:long>>>>, upkeep array<long>")


def costs(workload: DataFrame, coefs: DataFrame) -> DataFrame:
    """``workload`` with ``costs``, one integer for each alternative: cheapest path by reference, joins, writes."""
    one = lambda p, s: F.array_min(F.transform(p, lambda x: x["fixed"] + F.floor(x["per_ppm"] * s / 1_000_000).cast("long")))
    reads = F.col("kind") != "I"  # an insert has no select part
    total = lambda refs: F.aggregate(F.zip_with(refs, F.slice("sel_ppm", 1, F.size(refs)), one), F.lit(0).cast("long"), lambda a, b: a + b)
    read = F.transform("coef", lambda refs, i: F.when(reads, total(refs)).otherwise(F.lit(0).cast("long")) + F.get("upkeep", i) * F.col("set_rows"))
    join = F.when(reads, F.floor(F.col("join_factor") * F.element_at("sel_ppm", 1) / 1_000_000)).otherwise(F.lit(0)).cast("long")
    return workload.join(F.broadcast(coefs), "template").withColumn("costs", F.transform(read, lambda x: x + join)).drop("coef", "join_factor", "upkeep")


def expected_total(templates: list[Template], design: frozenset[Structure]) -> float:
    """Mean cost of a statement's paths over the Zipf-distributed templates and ranks."""
    weight = np.diff([0, *zipf_cumulative(len(templates))]) if len(templates) <= len(STAR) else np.full(len(templates), 1.0)
    by_table: dict[str, set[Structure]] = {}
    for s in design:
        by_table.setdefault(s.table, set()).add(s)
    of = {table: frozenset(own) for table, own in by_table.items()}
    nothing: frozenset[Structure] = frozenset()
    one = [_mean_cost(t, tuple(of.get(r[0], nothing) for r in t.refs), of.get(t.view, nothing)) for t in templates]
    return float((np.array(one) * weight).sum() / weight.sum())


@cache
def _mean_cost(template: Template, on_tables: tuple[frozenset[Structure], ...], on_view: frozenset[Structure]) -> float:
    """Mean cost of a template's statements by the structures on its tables."""
    own = frozenset().union(*on_tables, on_view)
    return sum(_mean_path(tuple(path)) for path in paths(template, own)) + upkeep(template, own) * 50


@cache
def _mean_path(path: tuple[tuple[int, int], ...]) -> float:
    """Mean cost of a reference with these paths over the ranks."""
    p, sel = np.diff([0, *zipf_cumulative(RANKS)]) / 1e6, np.arange(1, RANKS + 1) ** 2 * 100
    return float((np.min([a + b * sel / 1e6 for a, b in path], 0) * p).sum())


def pool(templates: list[Template], k: int, seed: int = 42) -> list[frozenset[Structure]]:
    """k designs around one good design: up to three structures dropped and up to three added by md5 draws.

    Designs of equal expected cost count once; the best one found is among them.
    """
    every = candidates(templates)
    base = [s for s in every if s.kind != "sorted" and _md5(f"{seed}:base:{s}") % 3 > 0]
    found = _around(templates, base, every, seed, 3, lambda found, i: len(found) > k and i > 3 * k or i >= 40 * k + 200)
    return _first(found, k)


def near_pool(templates: list[Template], k: int, seed: int = 42, structures: int = 14, within: float = 0.15) -> list[frozenset[Structure]]:
    """k designs with many near ties: neighbours of a tuned design (up to two structures dropped, up to two added) whose
    expected cost is within a share of the best one's.  A tuned design with too few such neighbours is given more structures,
    and its neighbours a third change."""
    every, base = candidates(templates), frozenset()
    for _ in range(structures):
        base = min((base | {s} for s in every if s not in base), key=lambda d: (expected_total(templates, d), sorted(map(str, d))))

    def near(found: dict) -> dict:
        most = min(found, default=0.0) * (1 + within)
        return {c: d for c, d in found.items() if c <= most}

    for most in (2, 3):
        found = near(_around(templates, sorted(base, key=str), every, seed, most, lambda found, i: i % 200 == 0 and len(near(found)) > k or i >= 60 * k + 2000))
        if len(found) >= k:
            return _first(found, k)
    if structures >= len(every):
        raise ValueError(f"only {len(found)} designs are that near")
    return near_pool(templates, k, seed, min(structures + 6, len(every)), within)


def _around(templates, base, every, seed, most, enough) -> dict[float, frozenset[Structure]]:
    rest, found, i = [s for s in every if s not in base], {}, 0
    while not enough(found, i):
        drop = {base[_md5(f"{seed}:{i}:drop:{j}") % len(base)] for j in range(_md5(f"{seed}:{i}:drops") % (most + 1))}
        add = {rest[_md5(f"{seed}:{i}:add:{j}") % len(rest)] for j in range(_md5(f"{seed}:{i}:adds") % (most + 1))}
        design = frozenset((set(base) - drop) | add)
        found.setdefault(round(expected_total(templates, design), 3), design)
        i += 1
    return found


def _first(found: dict[float, frozenset[Structure]], k: int) -> list[frozenset[Structure]]:
    """The first k designs, the last of which gives way to the best one if that is not among them."""
    kept, best = list(found.values()), found[min(found)]
    return kept[:k] if best in kept[:k] else [*kept[: k - 1], best]


def matrix(spark: SparkSession, sf_dir: str, kind: str, n: int, designs: list[frozenset[Structure]]) -> tuple[np.ndarray, np.ndarray]:
    """(costs[N, k], template) for simulations; refused over 200 MB, since it goes to the driver and to every executor."""
    if n * len(designs) * 8 > 200 << 20:
        raise ValueError("the cost matrix is too large for a simulation")
    templates, load = (star_templates(), star(spark, sf_dir, n)) if kind == "star" else (trace_templates(), trace(spark, sf_dir, n))
    got = costs(load, coefficients(spark, templates, designs)).select("id", "template", "costs").toPandas().sort_values("id")
    return np.stack(got["costs"].to_numpy()).astype(float), got["template"].to_numpy()


class Statements:
    """A small load on the driver for the tuner, which asks for hundreds of designs: totals as ``costs`` gives them (tested).

    Refused over 200,000 statements; larger loads are priced by ``costs``.
    """

    def __init__(self, load: DataFrame, most: int = 200_000):
        rows = load.select("id", "template", "kind", "set_rows", "sel_ppm").limit(most + 1).toPandas()
        if len(rows) > most:
            raise ValueError("the load is too large for the driver")
        rows = rows.sort_values("id")
        self.ids = rows["id"].tolist()
        self.rows = rows.set_index("id")

    def totals(self, templates: list[Template], weights: dict[int, int], designs: list[frozenset[Structure]]) -> list[int]:
        """Weighted cost of these statements under each design."""
        out = [0] * len(designs)
        for number, own in self.rows.loc[list(weights)].groupby("template"):
            t, sel = templates[number], np.stack(own["sel_ppm"].to_numpy())
            w, reads = np.array([weights[i] for i in own.index]), (own["kind"] != "I").to_numpy()
            join = sum(r[2] for r in t.refs) * t.join_ppm // 1000 * sel[:, 0] // 1_000_000
            for d, design in enumerate(designs):
                select = join + sum(np.min([a + b * sel[:, i] // 1_000_000 for a, b in path], 0) for i, path in enumerate(paths(t, design)))
                out[d] += int((w * (reads * select + upkeep(t, design) * own["set_rows"].to_numpy())).sum())
        return out


def find_pair(costs_: np.ndarray, designs: list[frozenset[Structure]], gap: float, overlap: str, views: bool | None = None) -> tuple[int, int]:
    """The pair of designs whose relative gap is nearest to ``gap`` with high or low overlap (Jaccard) of structures.

    ``views`` True asks for views in the dearer one only, False for none in both, None for any.
    """
    total, has = costs_.sum(0), [any(s.kind == "view" for s in d) for d in designs]
    best, found = np.inf, (0, 1)
    for i in range(len(designs)):
        for j in range(len(designs)):
            if i == j or total[j] < total[i] or (total[j] == total[i] and j < i):
                continue
            if views is True and (has[i] or not has[j]) or views is False and (has[i] or has[j]):
                continue
            jac = len(designs[i] & designs[j]) / max(1, len(designs[i] | designs[j]))
            off = abs(total[j] / total[i] - 1 - gap) + 0.05 * ((1 - jac) if overlap == "high" else jac)
            if total[j] > total[i] and off < best:
                best, found = off, (i, j)
    return found
