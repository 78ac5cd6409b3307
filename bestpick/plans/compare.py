"""The selector as a primitive: interactive comparison with the current design, and tournaments inside a search."""

from __future__ import annotations

from dataclasses import replace

from pyspark.sql import DataFrame

from bestpick.options import SelectorOptions
from bestpick.plans.selector import Result, Selector, SparkFeed, select


class _Of:
    """Some of a source's alternatives under new numbers."""

    def __init__(self, source, own: list[int]):
        self.source, self.own = source, own

    def __call__(self, rows: DataFrame, active: list[int]) -> DataFrame:
        return self.source(rows, [self.own[i] for i in active])


def run(population: DataFrame, source, opts: SelectorOptions | None = None, configs: list[int] | None = None) -> Result:
    """Selects among the source's alternatives over ``population(id, template, ...)``."""
    opts, own = opts or SelectorOptions(), configs or list(range(source.k))
    result = select(population, _Of(source, own), len(own), opts)
    result.best = own[result.best]
    return result


def fixed(population: DataFrame, source, n: int, opts: SelectorOptions | None = None) -> Result:
    """The choice after n samples, without a stopping rule."""
    opts = opts or SelectorOptions()
    return Selector(SparkFeed(population, source, source.k, opts), opts).run(budget=n)


def compare(population: DataFrame, source, current: int, candidate: int, change_cost: float, opts: SelectorOptions | None = None) -> Result:
    """Candidate against current; differences under the cost of the change need not be told apart."""
    return run(population, source, replace(opts or SelectorOptions(), delta=change_cost), [current, candidate])


def tournament(population: DataFrame, source, rounds: list[int], alpha: float = 0.9, opts: SelectorOptions | None = None) -> tuple[int, float, list[Result]]:
    """Winner of successive comparisons; each round gets an equal share of the allowed error, so the union bound holds."""
    opts = opts or SelectorOptions()
    each = 1 - (1 - alpha) / max(1, len(rounds) - 1)
    best, results = rounds[0], []
    for rival in rounds[1:]:
        results.append(run(population, source, replace(opts, alpha=each), [best, rival]))
        best = results[-1].best
    return best, max(0.0, 1 - sum(1 - r.prcs for r in results)), results
