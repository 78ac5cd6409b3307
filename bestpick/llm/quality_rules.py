"""Quality rules as a short-circuit cascade, in DataFrame expressions only.

Base measures are taken of every whole text.  The rules after them form one CASE expression: a row leaves at the first rule
that rejects it and later rules are not evaluated for it.  Their order is estimated on a random sample of the rows that
pass the base rule.  A rule's cost is the time of one evaluation, measured over as many evaluations of each row as the
clock needs.  Its selectivity is the share that it rejects of the rows that the rules before it leave.  The next rule is
always the one with the highest rejection per cost.  The order changes what is computed, never the verdict.

Defined cases: a null text counts as empty and fails the base rule (under 10 words); repeated rows are judged row by row;
null ids are kept; an empty table gives an empty result; other columns are ignored by the query and kept by ``judge``, but
for those with the names of its results, which the results replace.
"""

from __future__ import annotations

import time
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from bestpick.llm import common as C

WINDOW = 5
_WORDS = "bestpick_words"
_CLOCK = 0.05  # seconds that a measured pass takes at least


def _whole(text: Column) -> Column:
    return F.coalesce(text, F.lit(""))


def words_of(text: Column) -> Column:
    return F.filter(F.split(F.translate(_whole(text), "\t\n\x0b\f\r", "     "), " "), lambda w: w != "")


def _bound(value: Column, body) -> Column:
    """``body`` of a value that is computed once, however often the body names it."""
    return F.element_at(F.transform(F.array(value), body), 1)


def repeated_words(words: Column, window: int = WINDOW) -> Column:
    """Words inside windows that occur at least twice in the text, the first occurrence included.

    Windows are compared by 64-bit hash.  Most texts repeat none, which the number of distinct hashes shows; only the
    others sort their windows with their places, which keeps long repetitive texts at n log n.
    """

    def covered(hashes: Column) -> Column:
        ordered = F.array_sort(F.transform(hashes, lambda x, i: F.struct(x.alias("h"), i.alias("i"))))

        def places(s: Column) -> Column:
            h = lambda k: F.get(s, k)["h"]
            twice = F.filter(F.sequence(F.lit(0), F.size(s) - 1), lambda k: F.coalesce(h(k) == h(k - 1), F.lit(False)) | F.coalesce(h(k) == h(k + 1), F.lit(False)))
            return F.array_sort(F.transform(twice, lambda k: F.get(s, k)["i"]))

        start = F.struct(F.lit(0).cast("long").alias("n"), F.lit(-window).cast("long").alias("last"))
        step = lambda acc, p: F.struct((acc["n"] + F.least(F.lit(window), p - acc["last"])).alias("n"), p.cast("long").alias("last"))
        return F.aggregate(_bound(ordered, places), start, step, lambda acc: acc["n"])

    def of_words(w: Column) -> Column:
        single = F.transform(w, lambda x: F.xxhash64(x))
        windows = _bound(single, lambda h: F.transform(F.sequence(F.lit(0), F.size(h) - window), lambda i: F.xxhash64(*(F.get(h, i + k) for k in range(window)))))
        return _bound(windows, lambda g: F.when(F.size(F.array_distinct(g)) < F.size(g), covered(g)).otherwise(F.lit(0).cast("long")))

    return F.when(F.size(words) > window, _bound(words, of_words)).otherwise(F.lit(0).cast("long"))


def measures(docs: DataFrame, text: str = "text") -> DataFrame:
    """``docs`` with the base measures and the column of words."""
    t = _whole(F.col(text))
    signs = "#*$%&|<>"
    lines = F.filter(F.split(t, "\n"), lambda x: F.length(F.translate(x, " \t\n\x0b\f\r", "")) > 0)
    return docs.withColumn(_WORDS, words_of(F.col(text))).withColumns({
        "n_words": F.size(_WORDS).cast("long"),
        "word_chars": F.length(F.translate(t, " \t\n\x0b\f\r", "")).cast("long"),
        "n_symbols": (F.length(t) - F.length(F.translate(t, signs, ""))).cast("long"),
        "n_dup_lines": _bound(lines, lambda x: F.size(x) - F.size(F.array_distinct(x))).cast("long"),
        "n_repeat_words": repeated_words(F.col(_WORDS)),
    })


def base_failed() -> Column:
    return (F.col("n_words") < 10) | (100 * F.col("n_repeat_words") > 20 * F.col("n_words"))


@dataclass(frozen=True)
class Rule:
    """Rejects a row when ``rejects`` holds."""

    name: str
    rejects: Column


def default_rules(text: str = "text") -> list[Rule]:
    t = _whole(F.col(text))
    count = lambda signs: F.length(t) - F.length(F.translate(t, signs, ""))
    return [
        Rule("symbols", 100 * F.col("n_symbols") > 30 * F.col("n_words")),
        Rule("long_words", F.col("word_chars") > 20 * F.col("n_words")),
        Rule("few_letters", 100 * F.regexp_count(t, F.lit(_LETTERED)) < 55 * F.col("n_words")),
        Rule("few_marks", 100 * count(".,;:!?") < 3 * F.col("n_words")),
        Rule("capitals", 100 * count("ABCDEFGHIJKLMNOPQRSTUVWXYZ") > 40 * F.col("word_chars")),
        Rule("dup_lines", 100 * F.col("n_dup_lines") > 30 * (F.size(F.split(t, "\n")))),
        Rule("digits", 100 * count("0123456789") > 40 * F.col("word_chars")),
        Rule("few_distinct", 100 * F.size(F.array_distinct(_WORDS)) < 5 * F.col("n_words")),
    ]


#: A word with a letter in it.
_LETTERED = r"[^\x20\x09-\x0D\p{L}]*+\p{L}[^\x20\x09-\x0D]*+"


def greedy_order(patterns: dict[tuple[bool, ...], int], costs: list[float]) -> list[tuple[int, float]]:
    """(rule, share that it rejects of the rows left by the rules before it), by rejection per cost.

    ``patterns`` counts sampled rows by which rules reject them.
    """
    left, todo, out = dict(patterns), list(range(len(costs))), []
    while todo:
        n = max(1, sum(left.values()))
        share = {i: sum(k for p, k in left.items() if p[i]) / n for i in todo}
        best = max(todo, key=lambda i: (share[i] / costs[i], -costs[i], -i))
        out.append((best, share[best]))
        todo.remove(best)
        left = {p: k for p, k in left.items() if not p[best]}
    return out


def order_rules(sample: DataFrame, rules: list[Rule]) -> list[tuple[Rule, float, float]]:
    """Rules by rejection per cost, each with its conditional share of rejected rows and its seconds for a row."""
    rejects = [F.coalesce(r.rejects, F.lit(False)) for r in rules]
    sample = sample.cache()
    try:
        n = max(1, sample.count())
        told = sample.groupBy(*(c.alias(f"r{i}") for i, c in enumerate(rejects))).count().collect()  # at most as many as sampled rows

        def passed(c: Column, times: int) -> float:
            again = F.aggregate(F.sequence(F.lit(1), F.lit(times)), F.lit(0), lambda acc, _: acc + F.when(c, 1).otherwise(0))
            start = time.perf_counter()
            sample.agg(F.sum(again)).first()
            return time.perf_counter() - start

        def cost(c: Column) -> float:
            times = 1
            while (took := passed(c, times) - idle) < _CLOCK and times < 4096:
                times *= 8
            return max(took, 1e-9) / times / n

        idle = min(passed(F.lit(False), 1) for _ in range(3))
        costs = [cost(c) for c in rejects]
    finally:
        sample.unpersist()
    ranked = greedy_order({tuple(r[:-1]): r[-1] for r in told}, costs)
    return [(rules[i], share, costs[i]) for i, share in ranked]


def sampled(docs: DataFrame, rows: int) -> DataFrame:
    """About this many rows of the whole table (all rows of a smaller one), drawn by a seed."""
    n = docs.count()
    return docs.sample(rows / n, seed=17) if n > rows else docs


def judge(docs: DataFrame, rules: list[Rule] | None = None, sample_rows: int = 500) -> DataFrame:
    """``docs`` with base measures, ``base_failed``, ``kept`` and ``rejected_by`` (null if kept)."""
    rules = default_rules() if rules is None else rules
    rows = measures(docs).withColumn("base_failed", base_failed())
    ranked = order_rules(measures(sampled(docs, sample_rows)).filter(~base_failed()), rules)
    by = F.when(F.col("base_failed"), F.lit("base"))
    for rule, _, _ in ranked:
        by = by.when(rule.rejects, F.lit(rule.name))
    return rows.withColumn("rejected_by", by).withColumn("kept", F.col("rejected_by").isNull()).drop(_WORDS)


def op3_quality_rules(spark, sf_dir: str) -> DataFrame:
    return judge(C.documents(spark, sf_dir).select("doc_id", "text")).select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept")


OP3_SQL = r"""
WITH d AS (SELECT doc_id, coalesce(text, '') AS t, regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') AS w,
                  list_filter(string_split(coalesce(text, ''), chr(10)), lambda x: regexp_matches(x, '[^\x20\x09-\x0D]')) AS lines FROM documents),
     pos AS (SELECT doc_id, w, unnest(range(1, len(w) - 3)) AS i FROM d),
     win AS (SELECT doc_id, i, count(*) OVER (PARTITION BY doc_id, w[i], w[i+1], w[i+2], w[i+3], w[i+4]) AS n FROM pos),
     rep AS (SELECT doc_id, count(DISTINCT j) AS n FROM (SELECT doc_id, unnest(range(i, i + 5)) AS j FROM win WHERE n > 1) GROUP BY doc_id),
     base AS (SELECT d.doc_id, len(w)::BIGINT AS n_words, length(array_to_string(w, ''))::BIGINT AS word_chars,
                     length(regexp_replace(t, '[^#*$%&|<>]', '', 'g'))::BIGINT AS n_symbols,
                     (len(lines) - len(list_distinct(lines)))::BIGINT AS n_dup_lines, coalesce(rep.n, 0)::BIGINT AS n_repeat_words,
                     length(regexp_replace(t, '[^0-9]', '', 'g')) AS digits, length(regexp_replace(t, '[^A-Z]', '', 'g')) AS capitals,
                     length(regexp_replace(t, '[^.,;:!?]', '', 'g')) AS marks, len(list_filter(w, lambda x: regexp_matches(x, '\p{L}'))) AS lettered,
                     len(string_split(t, chr(10))) AS n_lines,
                     len(list_distinct(w)) AS n_distinct FROM d LEFT JOIN rep USING (doc_id)),
     judged AS (SELECT *, n_words < 10 OR 100 * n_repeat_words > 20 * n_words AS base_failed FROM base)
SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed,
       NOT (base_failed OR 100 * n_symbols > 30 * n_words OR word_chars > 20 * n_words OR 100 * lettered < 55 * n_words
            OR 100 * marks < 3 * n_words OR 100 * capitals > 40 * word_chars OR 100 * n_dup_lines > 30 * n_lines OR 100 * digits > 40 * word_chars OR 100 * n_distinct < 5 * n_words) AS kept
FROM judged
"""
