"""The selector: samples items until the cheapest alternative is known with the wanted probability.

Logical steps are single items, physical fetches are blocks: Spark delivers the next items of each stratum in the order of
the permutation (with the costs of the alternatives still active), the driver replays them one at a time.  Stopping points,
hold streaks and eliminations therefore do not depend on the size of the blocks.

State is kept by template (counts, sums, sums of squared differences to the incumbent), so a new stratification only
regroups templates and needs no scan.  A step changes one stratum and costs O(k); squared differences are summed anew
only when the incumbent changes.
"""

from __future__ import annotations

import math
import time
from collections.abc import Callable, Iterator
from dataclasses import dataclass, field
from typing import Protocol

import numpy as np
from pyspark.sql import DataFrame, SparkSession

from bestpick.functions import prob
from bestpick.operators.stratified import best_split
from bestpick.operators.validity import g1, n_required
from bestpick.options import SelectorOptions

#: Greatest variance of (alternative minus incumbent, or alternative if it is None) over whole templates.
Bound = Callable[[int, int | None, tuple[int, ...]], float]


class Feed(Protocol):
    """Items of a population: sizes by template, and each template's items in the order of the permutation."""

    sizes: np.ndarray
    k: int

    def take(self, template: int, start: int, active: np.ndarray, config: int | None) -> tuple[np.ndarray, np.ndarray]:
        """(permutation ranks, costs of all k alternatives) of the template's next items from ``start`` on."""

    def fill(self, config: int) -> None:
        """Prices an alternative that is active again for the items taken without it, in the arrays given out."""


@dataclass
class Result:
    best: int
    prcs: float
    prcs_raw: float
    n_sampled: int
    calls: int
    stopped_by: str
    strata: int
    active: int
    steps: list[tuple[int, int, float, int]] = field(default_factory=list)
    ledger: dict[str, int] = field(default_factory=dict)
    seconds: float = 0.0

    def to_df(self, spark: SparkSession) -> DataFrame:
        row = (int(self.best), float(self.prcs), float(self.prcs_raw), int(self.n_sampled), int(self.calls), self.stopped_by)
        return spark.createDataFrame([row], "best_config int, prcs double, prcs_raw double, n_sampled long, calls long, stopped_by string")

    def trace_df(self, spark: SparkSession) -> DataFrame:
        """Incumbent, bound and alternatives still active after every step of a run that kept its steps."""
        return spark.createDataFrame(self.steps, "n long, best_config int, prcs double, active int")

    def ledger_df(self, spark: SparkSession) -> DataFrame:
        """Calls by what they were made for."""
        return spark.createDataFrame(sorted(self.ledger.items()), "kind string, calls long")


class _Shared:
    """One shared sample: sums by template and stratum, and of squared differences to the incumbent."""

    def __init__(self, sizes: np.ndarray, k: int):
        self.sizes, self.k, self.t = sizes, k, len(sizes)
        self.n_t, self.s_t = np.zeros(self.t, int), np.zeros((self.t, k))
        self.rows: list[np.ndarray] = []
        self.of: list[int] = []
        self.best, self.squares = 0, {}  # incumbent -> (sums of squared differences by template, rows that are in them)
        self.bound: Bound | None = None

    def add(self, template: int, x: np.ndarray, stratum: int) -> None:
        self.rows.append(x)
        self.of.append(template)
        d = x - x[self.best]
        d *= d
        self.n_t[template] += 1
        self.s_t[template] += x
        self.squares[self.best][0][template] += d
        self.squares[self.best][1] += 1
        self.n[stratum] += 1
        self.s[stratum] += x
        self.q[stratum] += d
        before = self.part[stratum].copy(), self.var_part[stratum].copy()
        self._derive(stratum)
        self.total += self.part[stratum] - before[0]
        self.var += self.var_part[stratum] - before[1]

    def _derive(self, h: int) -> None:
        n, size = self.n[h], self.size[h]
        if not n:
            return
        self.part[h] = self.s[h] * (size / n)
        if self.bound is not None:
            self.v[h] = [self.bound(j, self.best, self.groups[h]) if j != self.best else 0.0 for j in range(self.k)]
        elif n > 1:
            d = self.s[h] - self.s[h, self.best]
            self.v[h] = np.maximum(self.q[h] - d * d / n, 0) / (n - 1)
        self.var_part[h] = size * size * (1 / n - 1 / size) * self.v[h] if n < size else 0.0

    def _squares(self) -> np.ndarray:
        held = self.squares.setdefault(self.best, [np.zeros((self.t, self.k)), 0])
        if held[1] < len(self.rows):
            x = np.array(self.rows[held[1] :])
            member = np.zeros((self.t, len(x)))
            member[self.of[held[1] :], np.arange(len(x))] = 1
            x -= x[:, [self.best]]
            held[0] += member @ (x * x)
            held[1] = len(self.rows)
        return held[0]

    def regroup(self, strata: list[tuple[int, ...]]) -> None:
        """Strata, or the incumbent, have changed."""
        m = np.zeros((len(strata), self.t))
        for h, group in enumerate(strata):
            m[h, list(group)] = 1
        self.groups = strata
        self.size, self.n, self.s, self.q = m @ self.sizes, (m @ self.n_t).astype(int), m @ self.s_t, m @ self._squares()
        self.part, self.v, self.var_part = (np.zeros_like(self.s) for _ in range(3))
        for h in range(len(strata)):
            self._derive(h)
        self.total, self.var = self.part.sum(0), self.var_part.sum(0)

    def refilled(self) -> None:
        """Rows have got costs that they did not have before."""
        self.squares.clear()
        x = np.array(self.rows).reshape(-1, self.k)
        self.s_t = np.zeros((self.t, self.k))
        np.add.at(self.s_t, self.of, x)
        self.regroup(self.groups)


class Selector:
    """One run over a feed.  In the independent scheme every alternative has its own sample and its own strata.

    ``overhead`` is the cost of a call by sample and template (one sample in the paired scheme); ``bound`` gives the greatest
    variances that intervals of costs allow, which replace the sample variances if the options ask for it.
    """

    def __init__(self, feed: Feed, opts: SelectorOptions, overhead: np.ndarray | None = None, bound: Bound | None = None):
        self.feed, self.opts, self.k, self.t = feed, opts, feed.k, len(feed.sizes)
        if opts.variance == "bounded" and bound is None:
            raise ValueError("bounded variance needs a bound")
        self.sizes = np.asarray(feed.sizes, float)
        self.bound = bound if opts.variance == "bounded" else None
        self.active = np.ones(self.k, bool)
        self.frozen = np.zeros(self.k)
        self.left_at = np.zeros(self.k, int)  # items drawn when an alternative was dropped
        self.paired = opts.scheme == "paired"
        self.samples = 1 if self.paired else self.k
        self.overhead = np.ones((self.samples, self.t)) if overhead is None else np.broadcast_to(np.asarray(overhead, float), (self.samples, self.t))
        start = [tuple(range(self.t))] if opts.strata != "per_template" else [(t,) for t in range(self.t)]
        self.strata = [list(start) for _ in range(self.samples)]
        if self.paired:
            self.shared = _Shared(self.sizes, self.k)
            self.shared.bound = self.bound
            self.shared.regroup(self.strata[0])
        else:
            self.n, self.s, self.q = np.zeros((self.k, self.t), int), np.zeros((self.k, self.t)), np.zeros((self.k, self.t))
            self.drawn: list[list[float]] = [[] for _ in range(self.k)]
        self.ledger = {"sampled": 0, "readmitted": 0}
        self.order = [self._stream(j) for j in range(self.samples)]

    @property
    def calls(self) -> int:
        return sum(self.ledger.values())

    @property
    def n_sampled(self) -> int:
        return len(self.shared.rows) if self.paired else int(self.n.sum())

    # -------------------------------------------------------------- drawing

    def _stream(self, sample: int) -> list[_Peek]:
        def items(template: int) -> Iterator[tuple[float, np.ndarray]]:
            at = 0
            while at < self.sizes[template]:
                ranks, costs = self.feed.take(template, at, self.active, None if self.paired else sample)
                if not len(ranks):
                    return
                at += len(ranks)
                yield from zip(ranks, costs, strict=True)

        return [_Peek(items(t)) for t in range(self.t)]

    def _draw(self, sample: int, stratum: int) -> bool:
        """The next item of a stratum: the least permutation rank among its templates' next items."""
        rank, template = min((self.order[sample][t].rank(), t) for t in self.strata[sample][stratum])
        if rank == np.inf:
            return False
        x = self.order[sample][template].pop()
        if self.paired:
            self.shared.add(template, x, stratum)
            self.ledger["sampled"] += int(self.active.sum())
        else:
            self.n[sample, template] += 1
            self.s[sample, template] += x[sample]
            self.q[sample, template] += x[sample] ** 2
            self.drawn[sample].append(x[sample])
            self.ledger["sampled"] += 1
        return True

    # -------------------------------------------------------------- estimates

    def _own(self, j: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        """Sizes, counts, means and variances of the strata of an alternative that samples on its own."""
        m = np.zeros((len(self.strata[j]), self.t))
        for h, group in enumerate(self.strata[j]):
            m[h, list(group)] = 1
        size, n, s, q = m @ self.sizes, m @ self.n[j], m @ self.s[j], m @ self.q[j]
        with np.errstate(divide="ignore", invalid="ignore"):
            mean = np.where(n > 0, s / n, 0.0)
            v = np.where(n > 1, np.maximum(q - s * s / n, 0) / (n - 1), 0.0)
        if self.bound is not None:
            v = np.array([self.bound(j, None, group) for group in self.strata[j]])
        return size, n, mean, v

    def _independent(self) -> tuple[np.ndarray, np.ndarray]:
        total, var = np.zeros(self.k), np.zeros(self.k)
        for j in range(self.k):
            size, n, mean, v = self._own(j)
            total[j] = (size * mean).sum()
            with np.errstate(divide="ignore", invalid="ignore"):
                var[j] = np.where((n > 0) & (n < size), size**2 * v * (1 / n - 1 / size), 0.0).sum()
        return total, var

    def _estimates(self) -> tuple[int, np.ndarray, np.ndarray]:
        """Incumbent, estimated totals, and the variance of each rival's difference to it."""
        if self.paired:
            x = self.shared
            best = int(np.argmin(np.where(self.active, x.total, np.inf)))
            if best != x.best:
                x.best = best
                x.regroup(self.strata[0])
            return best, x.total, x.var
        total, own = self._independent()
        best = int(np.argmin(np.where(self.active, total, np.inf)))
        return best, total, own + own[best]

    def assess(self) -> tuple[int, float, float, np.ndarray]:
        """Incumbent, bound, raw bound and pair probabilities."""
        best, total, var = self._estimates()
        pairs = np.ones(self.k)
        done = self.paired and self.n_sampled >= self.sizes.sum()
        for j in np.flatnonzero(self.active):
            if j != best:
                full = done or (not self.paired and (self.n[[j, best]] >= self.sizes).all())
                pairs[j] = self._pair(total[j] - total[best], var[j], bool(full))
        bound, raw = prob.union_bound(np.where(self.active, pairs, 1 - self.frozen))
        return best, bound, raw, pairs

    def _pair(self, gap: float, var: float, full: bool = False) -> float:
        return prob.pair_value(gap, math.sqrt(max(var, 0.0)), self.opts.delta, self.opts.prob_mode, full)

    # -------------------------------------------------------------- steps

    def _targets(self, best: int) -> np.ndarray:
        """Variance that each alternative's estimate needs for the bound to reach alpha."""
        z = prob.z_target(self.opts.alpha, int(self.active.sum()) - 1)
        if self.paired:
            return np.where(self.active, ((self.shared.total - self.shared.total[best] + self.opts.delta) / max(z, 1e-9)) ** 2, np.inf)
        total, var = self._independent()
        room = ((total - total[best] + self.opts.delta) / max(z, 1e-9)) ** 2
        share = var / np.maximum(var + var[best], 1e-300)
        out = share * room
        rivals = self.active & (np.arange(self.k) != best)
        out[best] = ((1 - share[rivals]) * room[rivals]).min() if rivals.any() else np.inf
        return out

    def _restratify(self, sample: int, best: int) -> None:
        o = self.opts
        drawn = self.shared.n_t if self.paired else self.n[sample]
        if o.strata != "progressive" or self.t < 2 or (drawn < np.minimum(o.min_per_template, self.sizes)).any():
            return
        n = np.maximum(drawn, 1)
        if self.paired:
            x, targets = self.shared, self._targets(best)
            rivals = np.flatnonzero(self.active & (np.arange(self.k) != best))
            if not len(rivals):
                return
            hard = rivals[np.argmax(x.var[rivals] / np.maximum(targets[rivals], 1e-300))]
            d = x.s_t - x.s_t[:, [best]]
            mean = {"hardest": d[:, hard], "mean_abs": np.abs(d[:, rivals]).mean(1), "cost": x.s_t[:, best]}[o.ranking] / n
            q, d, target = x._squares()[:, hard], d[:, hard], targets[hard]
        else:
            mean, target = self.s[sample] / n, self._targets(best)[sample]
            q, d = self.q[sample], self.s[sample]
        within = np.where(n > 1, np.maximum(q - d * d / n, 0) / np.maximum(n - 1, 1), 0.0) if o.stratum_var == "between+within" else None
        split = best_split(self.strata[sample], self.sizes, mean, drawn, float(target), self.n_min, within)
        if split:
            self.strata[sample][split.stratum : split.stratum + 1] = [split.left, split.right]
            if self.paired:
                self.shared.regroup(self.strata[0])
            self._top_up(sample)

    def _top_up(self, sample: int) -> None:
        drawn = self.shared.n_t if self.paired else self.n[sample]
        for h, group in enumerate(self.strata[sample]):
            while drawn[list(group)].sum() < min(self.n_min, self.sizes[list(group)].sum()):
                if not self._draw(sample, h):
                    break

    def _next(self, best: int) -> tuple[int, int] | None:
        """(sample, stratum) whose next item lowers the summed variance most for its cost."""
        found, choice = 0.0, None
        for j in [0] if self.paired else np.flatnonzero(self.active).tolist():
            if self.paired:
                rivals = self.active.copy()
                rivals[best] = False
                size, n, v = self.shared.size, self.shared.n, self.shared.v @ rivals
            else:
                size, n, _, v = self._own(j)
            cost = np.array([(self.overhead[j, list(g)] * self.sizes[list(g)]).sum() / max(1.0, self.sizes[list(g)].sum()) for g in self.strata[j]])
            gain = np.where(n < size, size**2 * np.maximum(v, 1e-12) / np.maximum(n * (n + 1), 1) / cost, -1.0)
            if gain.max() > found:
                found, choice = gain.max(), (j, int(np.argmax(gain)))
        return choice

    def _eliminate(self, best: int, pairs: np.ndarray) -> None:
        """Drops hopeless rivals.

        ``guarded``: their remaining doubt stays in the bound and may use half of the allowed error at most, so the level
        rises with the number of rivals.  ``published``: the level as it is, and a dropped rival leaves the bound.
        """
        o = self.opts
        if o.eliminate is None:
            return
        guarded = o.elimination == "guarded"
        level = max(o.eliminate, 1 - 0.5 * (1 - o.alpha) / max(1, self.k - 1)) if guarded else o.eliminate
        for j in np.flatnonzero(self.active & (pairs > level)):
            if j != best:
                self.active[j], self.frozen[j], self.left_at[j] = False, (1 - pairs[j]) if guarded else 0.0, self.n_sampled

    def _readmit(self, best: int) -> bool:
        """A new incumbent: dropped rivals are judged against it by the items that both were priced for, doubtful ones come back."""
        back = False
        for j in np.flatnonzero(~self.active):
            if not self.paired:
                total, own = self._independent()
                p = self._pair(total[j] - total[best], own[j] + own[best])
            else:
                m = int(self.left_at[j])
                x, of = np.array(self.shared.rows[:m]), np.array(self.shared.of[:m])
                d, gap, var = x[:, j] - x[:, best], 0.0, 0.0
                pooled = d.var(ddof=1) if m > 1 else 0.0
                for group in self.strata[0]:
                    own, size = d[np.isin(of, group)], self.sizes[list(group)].sum()
                    n = max(1, len(own))
                    gap += size * (own.mean() if len(own) else d.mean())
                    var += size * size * (own.var(ddof=1) if len(own) > 1 else pooled) * max(0.0, 1 / n - 1 / size)
                p = self._pair(gap, var)
            if self.opts.eliminate is not None and p <= self.opts.eliminate:
                self.active[j], self.frozen[j], back = True, 0.0, True
                if self.paired:
                    self.feed.fill(int(j))
                    self.ledger["readmitted"] += self.n_sampled - int(self.left_at[j])
            elif self.opts.elimination == "guarded":
                self.frozen[j] = 1 - p
        if back and self.paired:
            self.shared.refilled()
        return back

    def _enough(self) -> int:
        """Items that the sample-size rule asks for, by the skew of the differences to the nearest rival (or of the costs)."""
        if self.paired:
            best, total, _ = self._estimates()
            rivals = np.flatnonzero(self.active & (np.arange(self.k) != best))
            if not len(rivals):
                return 0
            x = np.array(self.shared.rows)
            return n_required(g1(x[:, rivals[np.argmin(total[rivals])]] - x[:, best]))
        return max(n_required(g1(np.array(x))) for x in self.drawn)

    def run(self, budget: int | None = None, keep_steps: bool = False) -> Result:
        """Until the bound has held, or until ``budget`` items are drawn in total (then without a stopping rule)."""
        start = time.perf_counter()
        self.n_min = self.opts.n_min
        for j in range(self.samples):
            self._top_up(j)
        if self.opts.pilot == "skew" and self.k > 1:
            rounds = 0
            while rounds < 8 and self.n_sampled < self.sizes.sum() * self.samples and (need := self._enough()) > self.n_min:
                self.n_min, rounds = need, rounds + 1
                for j in range(self.samples):
                    self._top_up(j)
        best, bound, raw, pairs = self.assess()
        streak, steps, last, incumbent = 0, [], best, best
        why = "one alternative" if self.k == 1 else ""
        restrat_at = 0
        while not why:
            if budget is not None and self.n_sampled >= budget:
                why = "budget"
                break
            if self.n_sampled >= restrat_at:
                for j in range(self.samples) if restrat_at == 0 else ([0] if self.paired else [last_sample]):
                    self._restratify(j, best)
                restrat_at = self.n_sampled + max(1, self.n_sampled // 50)
            choice = self._next(best)
            if choice is None:
                best, bound, raw, pairs = self.assess()
                why = "exhausted"
                break
            last_sample = choice[0]
            self._draw(*choice)
            best, bound, raw, pairs = self.assess()
            if best != incumbent:
                if self.opts.readmit and not self.active.all() and self._readmit(best):
                    best, bound, raw, pairs = self.assess()
                incumbent = best
            if keep_steps:
                steps.append((self.n_sampled, int(best), float(bound), int(self.active.sum())))
            if budget is None:
                streak = streak + 1 if bound > self.opts.alpha and (best == last or not self.opts.hold_same_best) else 0
                last = best
                if streak > self.opts.hold:
                    why = "target"
                else:
                    self._eliminate(best, pairs)
        return Result(best, bound, raw, self.n_sampled, self.calls, why, sum(len(x) for x in self.strata), int(self.active.sum()), steps, dict(self.ledger), time.perf_counter() - start)


class TooManyRows(MemoryError):
    """The sample has outgrown the driver; ``select`` then adds up all rows in Spark."""


class _Peek:
    """An iterator of (rank, costs) whose next rank can be seen."""

    def __init__(self, items: Iterator[tuple[float, np.ndarray]]):
        self.items, self.head, self.read = items, None, False

    def rank(self) -> float:
        if not self.read:
            self.head, self.read = next(self.items, None), True
        return np.inf if self.head is None else self.head[0]

    def pop(self) -> np.ndarray:
        self.rank()
        self.read = False
        return self.head[1]


class ArrayFeed:
    """A cost matrix in memory (simulation): costs[N, k], template by row, and a seed for the permutation.

    Alternatives that sample on their own (the independent scheme) have permutations of their own.
    """

    def __init__(self, costs: np.ndarray, template: np.ndarray, seed: int):
        self.costs, self.k, self.template, self.seed = costs, costs.shape[1], template, seed
        t = int(template.max()) + 1 if len(template) else 0
        self.edge = np.concatenate(([0], np.cumsum(np.bincount(template, minlength=t))))
        self.sizes = np.diff(self.edge)
        self.orders: dict[int | None, tuple[np.ndarray, np.ndarray]] = {}

    def take(self, template: int, start: int, active: np.ndarray, config: int | None) -> tuple[np.ndarray, np.ndarray]:
        if config not in self.orders:
            rank = np.random.default_rng([self.seed, 0 if config is None else config + 1]).permutation(len(self.costs))
            order = np.lexsort((rank, self.template))
            self.orders[config] = rank[order], order
        rank, rows = self.orders[config]
        lo = self.edge[template] + start
        hi = min(lo + 64, self.edge[template + 1])
        return rank[lo:hi], self.costs[rows[lo:hi]]

    def fill(self, config: int) -> None:
        """All costs are there."""


class SparkFeed:
    """A population in Spark: blocks of each template's next items by permutation key, costs evaluated on these only.

    ``source(df, active)`` adds the column ``costs`` (an array of the active alternatives' costs) to the rows it gets.
    Blocks double, so a run takes few jobs; what the driver holds is bounded by ``max_driver_rows`` cost vectors.
    """

    def __init__(self, population: DataFrame, source, k: int, opts: SelectorOptions):
        self.rows = population
        self.source, self.k, self.opts, self.fetched, self.jobs = source, k, opts, 0, 0
        counted = sorted((r["template"], r["count"]) for r in population.groupBy("template").count().collect())
        self.names = [t for t, _ in counted]
        self.sizes = np.array([n for _, n in counted])
        self.number = {str(t): i for i, t in enumerate(self.names)}
        self.held: dict[tuple[int, int | None], tuple[list[float], list[np.ndarray], list[str]]] = {}
        self.block: dict[tuple[int, int | None], int] = {}

    def _keyed(self, config: int | None) -> DataFrame:
        from pyspark.sql import functions as F

        from bestpick.functions.keys import perm_key

        if config is None and "perm_key" in self.rows.columns:  # a statement store: thresholds reach its files
            return self.rows
        return self.rows.withColumn("perm_key", perm_key(F.col("id"), self.opts.seed if config is None else f"{self.opts.seed}:{config}"))

    def _keep(self, own: DataFrame, active: np.ndarray, config: int | None) -> None:
        """Prices the rows and holds them by template in the order of the permutation."""
        wanted = np.flatnonzero(active).tolist() if config is None else [config]
        got = self.source(own, wanted).select("template", "perm_key", "costs").toPandas().sort_values("perm_key")
        self.jobs += 1
        self.fetched += len(got)
        if self.fetched > self.opts.max_driver_rows:
            raise TooManyRows(f"more than {self.opts.max_driver_rows} sampled rows on the driver")
        for name, key, x in zip(got["template"], got["perm_key"], got["costs"], strict=True):
            full = np.zeros(self.k)
            full[wanted] = np.asarray(x, float)
            ranks, costs, keys = self.held[self.number[str(name)], config]
            ranks.append(int(key[:13], 16))
            costs.append(full)
            keys.append(key)

    def fill(self, config: int) -> None:
        """One job prices the alternative for all rows held, which lie under the last key of their template."""
        from pyspark.sql import functions as F

        last = [(self.names[t], held[2][-1]) for (t, c), held in self.held.items() if c is None and len(held[2]) > 1]
        ends = self.rows.sparkSession.createDataFrame(last, self._ends())
        own = self._keyed(None).join(F.broadcast(ends), "template").filter("perm_key <= last_key").drop("last_key")
        got = self.source(own, [config]).select("template", "perm_key", "costs").toPandas()
        self.jobs += 1
        found = {(str(t), key): float(x[0]) for t, key, x in zip(got["template"], got["perm_key"], got["costs"], strict=True)}
        for (t, c), (_, costs, keys) in self.held.items():
            if c is None:
                for row, key in zip(costs, keys[1:], strict=True):
                    row[config] = found[str(self.names[t]), key]

    def _ends(self) -> str:
        return f"template {self.rows.schema['template'].dataType.simpleString()}, last_key string"

    def take(self, template: int, start: int, active: np.ndarray, config: int | None) -> tuple[np.ndarray, np.ndarray]:
        """The first call gets a block of every template in one job; later ones doubling blocks."""
        at = (template, config)
        if at not in self.held:
            for t in range(len(self.names)):
                self.held[t, config], self.block[t, config] = ([], [], [""]), max(1, self.opts.block0 // 2)
        if start >= len(self.held[at][0]):
            self._further(template, active, config)
        ranks, costs, _ = self.held[at]
        return np.array(ranks[start:], float), costs[start:]

    def _further(self, template: int, active: np.ndarray, config: int | None) -> None:
        """Doubling blocks of this template and of all others that are as far as this one, in one job: one scan serves them all.

        A block is what lies under a key that about as many items of the template have as are wanted, so it is a filter;
        a pre-sorted statement store prunes its files by it.
        """
        from pyspark.sql import functions as F

        from bestpick.functions.keys import cutoff

        have = len(self.held[template, config][0])
        rows = []
        for t in range(len(self.names)):
            ranks, _, keys = self.held[t, config]
            if t == template or (len(ranks) < self.sizes[t] and len(ranks) <= have and self.block[t, config] <= self.block[template, config]):
                self.block[t, config] = min(2 * self.block[t, config], 65536)
                rows.append((self.names[t], keys[-1], self._key_after(keys[-1], len(ranks), self.block[t, config], int(self.sizes[t]), cutoff)))
        before = len(self.held[template, config][0])
        while True:
            ends = self.rows.sparkSession.createDataFrame(rows, f"template {self.rows.schema['template'].dataType.simpleString()}, first_key string, last_key string")
            between = (F.col("perm_key") > min(r[1] for r in rows)) & (F.col("perm_key") <= max(r[2] for r in rows))  # reaches a store's files
            own = self._keyed(config).filter(between).join(F.broadcast(ends), "template").filter("perm_key > first_key and perm_key <= last_key").drop("first_key", "last_key")
            self._keep(own, active, config)
            if len(self.held[template, config][0]) > before or before >= self.sizes[template]:
                return
            rows = [(self.names[template], self.held[template, config][2][-1], "g")]  # the draw fell short: the rest of the template

    @staticmethod
    def _key_after(last: str, have: int, more: int, size: int, cutoff) -> str:
        """A key that about ``more`` further items lie under."""
        if have + more >= size:
            return "g"
        return max(cutoff(have + more + int(3 * math.sqrt(more)), size), last)


def select(population: DataFrame, source, k: int, opts: SelectorOptions, overhead: dict[str, float] | None = None) -> Result:
    """Selects over ``population(id, template, ...)``; a sample that outgrows the driver ends in exact totals of all rows."""
    from pyspark.sql import functions as F

    feed = SparkFeed(population, source, k, opts)
    costs = None if overhead is None else np.array([float(overhead.get(str(t), 1.0)) for t in feed.names])
    try:
        return Selector(feed, opts, costs).run()
    except TooManyRows:
        n = int(sum(feed.sizes))
        totals = source(population, list(range(k))).agg(*(F.sum(F.get("costs", F.lit(i))) for i in range(k))).first()
        best = min(range(k), key=lambda i: (totals[i], i))
        return Result(best, 1.0, 1.0, n, n * k, "exact totals", 1, k, [], {"sampled": feed.fetched * k, "exact": n * k})


def cheapest(df: DataFrame, measures: dict, id_col: str, strata_col: str | None = None, opts: SelectorOptions | None = None, overhead: dict[str, float] | None = None) -> tuple[str, Result]:
    """Which of the measures (name to integer column expression) has the least total over ``df``.

    ``overhead`` is the cost of an evaluation by stratum, where it is not the same everywhere.
    """
    from pyspark.sql import functions as F

    names, opts = list(measures), opts or SelectorOptions()
    rows = df.select(F.col(id_col).alias("id"), (F.col(strata_col).cast("string") if strata_col else F.lit("all")).alias("template"), *(c.cast("double").alias(n) for n, c in measures.items()))

    def source(own: DataFrame, active: list[int]) -> DataFrame:
        return own.withColumn("costs", F.array(*(F.col(names[i]) for i in active)))

    result = select(rows, source, len(names), opts, overhead)
    return names[result.best], result
