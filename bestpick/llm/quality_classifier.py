"""Quality score of documents by a sparse ensemble of rules over text statistics.

Small trees are grown on a bounded sample of labelled rows; every path from a root to a node becomes a conjunctive rule
over statistics; a lasso-penalised logistic regression keeps few of the rules and weighs them; the kept rules are compiled
to one Spark column expression, so scoring runs inside code generation over whole texts.

The sample holds the ``limit`` labelled rows with the smallest hash of their id (all of them if there are fewer), the bound
is a parameter.  Labels, language, source and id are never inputs of a score, only statistics of the text are.

Defined cases: null and empty texts have all statistics 0 and are scored like any other; labels without document, with
null quality, or repeated count once or not at all; without both labels in the sample every document gets the smoothed
share of label 1; ids that repeat are scored row by row; other columns are kept by ``score`` as they are.
"""

from __future__ import annotations

from dataclasses import dataclass
from functools import reduce

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from bestpick.llm import common as C

LIMIT = 12_000


NAMES = ("words", "distinct_words", "word_length", "symbols", "bars", "stops", "commas", "digits", "line_words", "repeated_lines")
_P = "bestpick_"


def with_statistics(docs: DataFrame) -> DataFrame:
    """``docs`` with the statistics of ``text`` as doubles named with a prefix; texts are split once for all of them."""
    text = F.coalesce(docs["text"], F.lit(""))
    split = docs.withColumns({
        f"{_P}w": F.filter(F.split(F.translate(text, "\t\n\x0b\f\r", "     "), " "), lambda w: w != ""),
        f"{_P}l": F.filter(F.split(text, "\n"), lambda x: F.trim(x) != ""),
    })
    words, lines = F.col(f"{_P}w"), F.col(f"{_P}l")
    n, chars, rows = F.size(words), F.length(text), F.size(lines)
    share = lambda a, b: F.when(b > 0, a / b).otherwise(0.0).cast("double")
    without = lambda signs: chars - F.length(F.translate(text, signs, ""))
    values = (
        n.cast("double"),
        share(F.size(F.array_distinct(words)), n),
        share(chars - without(" \t\n\x0b\f\r"), n),
        share(without("#*$%&<>"), n),
        share(without("|"), n),
        share(without(".!?"), n),
        share(without(",;:"), n),
        share(without("0123456789"), chars),
        share(n, rows),
        share(rows - F.size(F.array_distinct(lines)), rows),
    )
    return split.withColumns({f"{_P}{name}": v for name, v in zip(NAMES, values, strict=True)}).drop(f"{_P}w", f"{_P}l")


# ------------------------------------------------------------------ rules

#: (statistic, is it over the cut, cut): a rule is a sorted tuple of these.
Condition = tuple[str, bool, float]


def _grow(x: np.ndarray, y: np.ndarray, names: list[str], depth: int, path: tuple[Condition, ...], cuts: list[np.ndarray], rules: set, rng: np.random.Generator) -> None:
    if path:
        rules.add(tuple(sorted(path)))
    if depth == 0 or len(y) < 40 or y.min() == y.max():
        return
    base, best = y.mean() * (1 - y.mean()), (1e-4, None)
    for f in rng.permutation(len(names))[: max(3, len(names) * 2 // 3)]:
        for cut in cuts[f]:
            over = x[:, f] > cut
            k = int(over.sum())
            if 10 <= k <= len(y) - 10:
                p, q = y[over].mean(), y[~over].mean()
                gain = base - (k * p * (1 - p) + (len(y) - k) * q * (1 - q)) / len(y)
                if gain > best[0]:
                    best = (gain, (f, float(cut)))
    if best[1] is None:
        return
    f, cut = best[1]
    over = x[:, f] > cut
    for side in (True, False):
        _grow(x[over == side], y[over == side], names, depth - 1, (*path, (names[f], side, cut)), cuts, rules, rng)


def grow_rules(x: np.ndarray, y: np.ndarray, names: list[str], trees: int = 40, depth: int = 3, rows: int = 1500, seed: int = 7) -> list[tuple[Condition, ...]]:
    """Rules from the paths of trees over bootstrap samples."""
    rng, rules = np.random.default_rng(seed), set()
    for _ in range(trees):
        own = rng.integers(0, len(y), min(rows, len(y)))
        cuts = [np.unique(np.quantile(x[own, f], np.linspace(0.03, 0.97, 24)).round(4)) for f in range(len(names))]
        _grow(x[own], y[own], names, depth, (), cuts, rules, rng)
    return sorted(rules)


def fires(x: np.ndarray, names: list[str], rules: list[tuple[Condition, ...]]) -> np.ndarray:
    at = {n: i for i, n in enumerate(names)}
    out = np.ones((len(x), len(rules)), np.float32)
    for j, rule in enumerate(rules):
        for name, over, cut in rule:
            out[:, j] *= (x[:, at[name]] > cut) == over
    return out


def lasso_logistic(x: np.ndarray, y: np.ndarray, penalty: float, steps: int = 400) -> tuple[np.ndarray, float]:
    """Weights and intercept by accelerated proximal gradient steps; the intercept is not penalised.

    Rows with the same rules and label count as one row with their number as weight, which leaves the problem unchanged.
    """
    keys = np.column_stack((np.packbits(x > 0, axis=1), (y > 0).astype(np.uint8)))
    _, at, count = np.unique(keys, axis=0, return_index=True, return_counts=True)
    x, y, share_of = x[at].astype(float), y[at], count / count.sum()
    mean = share_of @ x
    spread = np.maximum(np.sqrt(np.maximum(share_of @ (x * x) - mean * mean, 0)), 0.05)
    z = (x - mean) / spread
    rate = 4.0 / (np.linalg.norm(z.T @ (share_of[:, None] * z), 2) + 1)
    share = float(np.clip(share_of @ y, 0.01, 0.99))
    w, b = np.zeros(x.shape[1]), float(np.log(share / (1 - share)))
    v, c, t = w, b, 1.0
    for _ in range(steps):
        r = share_of * (1 / (1 + np.exp(-(z @ v + c))) - y)
        new = v - rate * (z.T @ r)
        new = np.sign(new) * np.maximum(np.abs(new) - rate * penalty, 0)
        nb = c - rate * r.sum()
        s = (1 + np.sqrt(1 + 4 * t * t)) / 2
        v, c = new + (t - 1) / s * (new - w), nb + (t - 1) / s * (nb - b)
        w, b, t = new, nb, s
    w = np.where(np.abs(w) > 1e-4, w / spread, 0.0)
    return w, float(b - (w * mean).sum())


@dataclass(frozen=True)
class RuleModel:
    """Intercept and weighted rules; ``column`` gives the score as a Spark expression over the statistics."""

    intercept: float
    rules: tuple[tuple[float, tuple[Condition, ...]], ...]

    def column(self, stats: dict[str, Column]) -> Column:
        parts = []
        for weight, rule in self.rules:
            holds = reduce(lambda a, b: a & b, [(stats[n] > cut) if over else (stats[n] <= cut) for n, over, cut in rule])
            parts.append(F.when(holds, F.lit(weight)).otherwise(F.lit(0.0)))
        total = reduce(lambda a, b: a + b, parts, F.lit(self.intercept))
        return F.lit(1.0) / (F.lit(1.0) + F.exp(-total))


def held_out(doc_id: Column) -> Column:
    return F.coalesce(F.crc32(doc_id.cast("string").cast("binary")) % 4 == 2, F.lit(False))


def fit(docs: DataFrame, labels: DataFrame, limit: int = LIMIT, penalty: float = 0.002) -> RuleModel:
    """A model of ``labels.quality`` from labelled rows that are not held out."""
    labels = labels.select(F.col("doc_id").cast("long").alias("label_id"), F.col("quality").cast("int").alias("label")).filter("label in (0, 1) and label_id is not null").filter(~held_out(F.col("label_id")))
    sample = labels.groupBy("label_id").agg(F.max("label").alias("label")).orderBy(F.xxhash64("label_id"), "label_id").limit(limit)
    own = docs.select("doc_id", "text").join(F.broadcast(sample), F.col("doc_id") == F.col("label_id"))
    rows = with_statistics(own).select("label", *(F.col(f"{_P}{n}").alias(n) for n in NAMES)).toPandas()
    y = rows["label"].to_numpy(float)
    if len(y) < 50 or y.min() == y.max():
        share = (y.sum() + 1) / (len(y) + 2)
        return RuleModel(float(np.log(share / (1 - share))), ())
    names = list(NAMES)
    x = rows[names].to_numpy(float)
    order = np.lexsort((*x.T, y))  # the same model whatever the order of the rows was
    x, y = x[order], y[order]
    rules = grow_rules(x, y, names)
    weight, intercept = lasso_logistic(fires(x, names, rules), y, penalty)
    return RuleModel(intercept, tuple((float(w), r) for w, r in zip(weight, rules, strict=True) if w))


def score(docs: DataFrame, model: RuleModel, name: str = "score") -> DataFrame:
    """``docs`` with the score; statistics are computed once for each row.

    The score leaves through a generator of one row: a filter on it then stays above, instead of being pushed down with
    a copy of every statistic for every rule.
    """
    total = model.column({n: F.col(f"{_P}{n}") for n in NAMES})
    return with_statistics(docs).select(*docs.columns, F.explode(F.array(total)).alias(name))


def op8_quality_classifier(spark, sf_dir: str) -> DataFrame:
    docs = C.documents(spark, sf_dir).select("doc_id", "text")
    model = fit(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"))
    return score(docs, model).select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "score", (F.col("score") >= 0.7).cast("int").alias("predicted"))
