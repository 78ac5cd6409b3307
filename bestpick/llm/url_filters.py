"""URL filters: explicit rules, and a path-template tree that learns which parts of a host to reject.

In DataFrame operations only.  A rule is a host and a path prefix; it fits the host and all its subdomains, the longest
fitting rule decides.  URLs that no rule fits are judged by templates:

1. *Tree.*  Per host, paths descend a tree segment by segment.  A segment is variable if it is a number or holds digits,
   or if its node has many children with few pages each; variable segments become a wildcard.  The levels go on until no
   path has a further segment; a path alone in its node is named to its end at once, with what its levels would give.
2. *Merging.*  Literal siblings whose children have the same shapes are one branch unless their evidence differs: a
   two-proportion test tells a sibling's block rate from the pooled rate of these siblings.  Siblings without evidence
   join the branch, so that labels reach pages that no rule fits.
3. *Purity.*  Pages that explicit rules judge are the labels: block is 1, allow is 0.  A template's purity is its smoothed
   share of allowed labels; under ``PURITY`` the template is rejected and blocks its other pages.

Counts are taken of distinct (host, path) pairs first, so a hot URL is one row from there on; all counts of a hot host
are sums by (host, template, segment) with map-side partial sums, and in joins back to them its rows are dealt over cells.

Defined cases: a null URL, or one without ``://``, has an empty host and path and is allowed unless its template (the empty
host's) is rejected; hosts are lower-cased in A-Z only; repeated rows are judged row by row; other columns are ignored.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from bestpick.llm import common as C

PURITY = 0.5

#: Fixed values: (host, path prefix, verdict) of the query's explicit rules.
RULES = [("com", "/en/", "block"), ("example.com", "/en/7", "allow"), ("net", "/de/", "allow"), ("example.net", "/de/8", "block"), ("org", "/es/", "block")]


def parts(url: Column) -> tuple[Column, Column]:
    """Host and path."""
    url = F.coalesce(url, F.lit(""))
    at = F.locate("://", url)
    rest = F.when(at > 0, F.substr(url, at + 3)).otherwise(F.lit(""))
    host = F.regexp_extract(rest, "^[^/?#]*", 0)
    path = F.regexp_extract(F.substr(rest, F.length(host) + 1), "^[^?#]*", 0)
    return F.translate(host, "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"), path


def rule_of(host: Column, path: Column, rules: list[tuple[str, str, str]]) -> tuple[Column, Column]:
    """The longest rule that fits and its verdict, both null without one."""
    name, verdict = F.lit(None).cast("string"), F.lit(None).cast("string")
    for h, p, v in sorted(rules, key=lambda r: (len(r[0] + r[1]), r)):  # the longest is tried first, so it is put outermost
        fits = ((host == h) | host.endswith(f".{h}")) & path.startswith(p)
        name, verdict = F.when(fits, F.lit(h + p)).otherwise(name), F.when(fits, F.lit(v)).otherwise(verdict)
    return name, verdict


def shape(segment: Column) -> Column:
    return F.when(segment.isNull(), "end").when(segment == "", "slash").when(segment.rlike("^[0-9]+$"), "number").when(segment.rlike("[0-9]"), "mixed").otherwise("word")


def templates(urls: DataFrame) -> DataFrame:
    """(host, path, template) for the distinct ``urls(host, path, pages, good, bad)``."""
    scratch = C.Scratch(urls.sparkSession)
    segments = F.split(F.regexp_replace("path", "^/", ""), "/")
    now = urls.withColumn("seg", F.when(F.col("path") == "", F.array().cast("array<string>")).otherwise(segments)).withColumn("template", F.lit(""))
    done, level = [], 0
    while True:
        now = now.withColumns({"s": F.get("seg", F.lit(level)), "next": shape(F.get("seg", F.lit(level + 1)))})
        children = scratch.write(now.groupBy("host", "template", "s").agg(F.sum("pages").alias("pages"), F.sum("good").alias("good"), F.sum("bad").alias("bad"), F.count(F.lit(1)).alias("paths"), F.array_join(F.array_sort(F.collect_set("next")), "+").alias("shapes")), f"children-{level}")
        node = children.groupBy("host", "template").agg(F.count("s").alias("n_children"), F.sum("pages").alias("n_pages"), F.sum("paths").alias("n_paths"))
        crowded = (F.col("n_children") >= 8) & (F.col("n_pages") < 4 * F.col("n_children"))
        kinds = scratch.write(C.spread_join(children, node, ["host", "template"], "s").withColumn("wild", F.col("s").isNotNull() & (shape(F.col("s")).isin("number", "mixed") | crowded)), f"kinds-{level}")
        pool = kinds.filter("not wild and s is not null").groupBy("host", "template", "shapes").agg(F.sum("good").alias("all_good"), F.sum("bad").alias("all_bad"))
        told = F.col("good") + F.col("bad")
        all_told = F.col("all_good") + F.col("all_bad")
        rate = (F.col("all_bad") + 1.0) / (all_told + 2.0)
        alike = F.abs(F.col("bad") / F.nullif(told, F.lit(0)) - rate) <= 1.96 * F.sqrt(rate * (1 - rate) / F.nullif(told, F.lit(0)))
        name = (
            F.when(F.col("s").isNull(), F.lit(""))
            .when(F.col("wild"), F.lit("/*"))
            .when((told == 0) | alike, F.concat(F.lit("/<"), "shapes", F.lit(">")))
            .otherwise(F.concat(F.lit("/"), "s"))
        )
        named = C.spread_join(kinds, pool, ["host", "template", "shapes"], "s", "left").select("host", "template", F.coalesce("s", F.lit("\0")).alias("k"), name.alias("step"), "n_paths")
        now = C.spread_join(now.withColumn("k", F.coalesce("s", F.lit("\0"))), named, ["host", "template", "k"], "path").withColumn("template", F.concat("template", "step"))
        level += 1
        alone = F.col("n_paths") == 1
        rest = F.transform(F.sequence(F.lit(level), F.size("seg") - 1), lambda i: F.when(shape(F.get("seg", i)).isin("number", "mixed"), "/*").otherwise(F.concat(F.lit("/<"), shape(F.get("seg", i + 1)), F.lit(">"))))
        now = now.withColumn("template", F.when(alone & (F.size("seg") > level), F.concat("template", F.array_join(rest, ""))).otherwise(F.col("template")))
        now = scratch.write(now.withColumn("open", ~alone & (F.size("seg") >= level)).drop("k", "step", "s", "next", "n_paths"), f"level-{level}")  # the next level reads it twice
        done.append(now.filter("not open"))
        now = now.filter("open").drop("open")
        if now.filter(F.size("seg") > level).isEmpty():  # the others have ended
            done.append(now.withColumn("open", F.lit(True)))
            break
    return reduce(DataFrame.unionByName, done).drop("seg", "open")


def judge(pages: DataFrame, rules: list[tuple[str, str, str]] | None = None, purity: float = PURITY) -> DataFrame:
    """page_id, host, path, rule, verdict, and the template with its purity for pages without a rule."""
    host, path = parts(F.col("url"))
    split = pages.select("page_id", "url").withColumns({"host": host, "path": path})
    name, verdict = rule_of(F.col("host"), F.col("path"), RULES if rules is None else rules)
    ruled = split.withColumns({"rule": name, "by_rule": verdict}).drop("url")
    urls = ruled.groupBy("host", "path").agg(F.count(F.lit(1)).alias("pages"), F.sum(F.when(F.col("by_rule") == "allow", 1).otherwise(0)).alias("good"), F.sum(F.when(F.col("by_rule") == "block", 1).otherwise(0)).alias("bad"))
    tree = templates(C.Scratch(pages.sparkSession).write(urls, "urls"))
    pure = tree.groupBy("host", "template").agg(((F.sum("good") + 2.0) / (F.sum("good") + F.sum("bad") + 3.0)).alias("purity"))
    known = C.spread_join(tree.select("host", "path", "template"), pure, ["host", "template"], "path")
    judged = C.spread_join(ruled, known, ["host", "path"], "page_id")
    return judged.select("page_id", "host", "path", "rule", F.coalesce("by_rule", F.when(F.col("purity") < purity, "block").otherwise("allow")).alias("verdict"), "template", "purity")


def op5_url_filters(spark, sf_dir: str) -> DataFrame:
    return judge(spark.read.parquet(f"{sf_dir}/pages.parquet")).select("page_id", "host", "path", "rule", "verdict")
