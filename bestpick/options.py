"""Options of a selection run."""

from __future__ import annotations

from dataclasses import dataclass


@dataclass(frozen=True)
class SelectorOptions:
    alpha: float = 0.9
    delta: float = 0.0
    scheme: str = "paired"  # or independent
    strata: str = "progressive"  # or none, per_template
    n_min: int = 30
    hold: int = 10
    hold_same_best: bool = False
    eliminate: float | None = 0.995
    elimination: str = "guarded"  # or published: the level as it is, dropped rivals leave the bound
    readmit: bool = True
    variance: str = "sample"  # or bounded: the greatest variance that intervals of costs allow
    pilot: str = "fixed"  # or skew: as many items as the sample-size rule asks for
    prob_mode: str = "observed"  # or worst_case
    stratum_var: str = "between+within"  # or between
    ranking: str = "hardest"  # or mean_abs, cost
    min_per_template: int = 2
    block0: int = 32
    max_driver_rows: int = 2_000_000
    seed: int = 42

    def __post_init__(self) -> None:
        if self.scheme not in ("paired", "independent") or self.strata not in ("none", "progressive", "per_template"):
            raise ValueError("unknown scheme or strata")
        if not 0 < self.alpha <= 1 or self.delta < 0 or self.n_min < 2:
            raise ValueError("alpha must be in (0, 1], delta at least 0 and n_min at least 2")
        if self.elimination not in ("guarded", "published") or self.variance not in ("sample", "bounded") or self.pilot not in ("fixed", "skew"):
            raise ValueError("unknown elimination, variance or pilot")
        if self.prob_mode not in ("observed", "worst_case") or self.ranking not in ("hardest", "mean_abs", "cost") or self.stratum_var not in ("between", "between+within"):
            raise ValueError("unknown prob_mode, ranking or stratum_var")
