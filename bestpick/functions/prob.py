"""Normal distribution in column form and the probabilities of a correct selection built on it.

Neither engine has erf, so columns use a rational approximation (error at most 1.5e-7) that the DuckDB statements spell out
with the same constants; the driver uses ``statistics.NormalDist``.
"""

from __future__ import annotations

import math
from statistics import NormalDist

from pyspark.sql import Column
from pyspark.sql import functions as F

# Slope and the five coefficients of the rational approximation of erf.
_SLOPE = 0.3275911
_COEFFICIENTS = (0.254829592, -0.284496736, 1.421413741, -1.453152027, 1.061405429)

NORMAL = NormalDist()


def phi(z: Column) -> Column:
    """Standard normal distribution function."""
    x = F.abs(z) / F.lit(math.sqrt(2))
    t = F.lit(1.0) / (F.lit(1.0) + F.lit(_SLOPE) * x)
    tail = F.lit(0.0)
    for c in reversed(_COEFFICIENTS):
        tail = (tail + F.lit(c)) * t
    erf = F.lit(1.0) - tail * F.exp(-x * x)
    return (F.lit(1.0) + F.signum(z) * erf) / 2


def phi_sql(z: str) -> str:
    """The same in DuckDB's SQL."""
    x = f"(abs({z}) / {math.sqrt(2)!r}::DOUBLE)"
    t = f"(1.0::DOUBLE / (1.0::DOUBLE + {_SLOPE}::DOUBLE * {x}))"
    tail = "0.0::DOUBLE"
    for c in reversed(_COEFFICIENTS):
        tail = f"(({tail} + {c}::DOUBLE) * {t})"
    return f"((1.0::DOUBLE + sign({z}) * (1.0::DOUBLE - {tail} * exp(-{x} * {x}))) / 2)"


def pair(gap: Column, se: Column, delta: float = 0.0, mode: str = "observed", exhausted: Column | None = None) -> Column:
    """Probability that the chosen alternative is right against one rival.

    ``observed`` uses the estimated gap (rival minus chosen, at least 0); ``worst_case`` puts the true gap at ``delta``,
    which only says something for a positive delta.  A zero error decides only when everything was sampled.
    """
    top = {"observed": gap + F.lit(float(delta)), "worst_case": F.lit(float(delta))}[mode]
    sure = F.lit(False) if exhausted is None else exhausted
    return F.when(sure, F.lit(1.0)).when(se > 0, phi(top / se)).otherwise(F.lit(0.5))


def pair_value(gap: float, se: float, delta: float = 0.0, mode: str = "observed", exhausted: bool = False) -> float:
    if exhausted:
        return 1.0
    if se <= 0:
        return 0.5
    return NORMAL.cdf(((gap + delta) if mode == "observed" else delta) / se)


def union_bound(probabilities) -> tuple[float, float]:
    """(bound clamped to 0..1, raw bound) over the pair probabilities of the chosen alternative."""
    raw = 1.0 - sum(1.0 - p for p in probabilities)
    return min(1.0, max(0.0, raw)), raw


def z_target(alpha: float, rivals: int) -> float:
    """Standardised gap that each of so many rivals needs for the bound to reach alpha."""
    return NORMAL.inv_cdf(1.0 - (1.0 - alpha) / max(1, rivals))
