"""Statistical measures of I => C as Column expressions over the counts n, m, x, y.

n transactions, m of them hold C, x hold I, y hold both. Every measure is 0 where I or its
complement is empty. All stay inside whole-stage code generation; denominators are
guarded, because division by zero raises under ANSI mode, and n * y - m * x is formed in
DECIMAL(38, 0), since it leaves 64 bits for n above some 3 * 10^9.
"""

from __future__ import annotations

import math
from collections.abc import Callable
from dataclasses import dataclass
from statistics import NormalDist

import pandas as pd
from pyspark.sql import Column
from pyspark.sql import functions as F

ColumnLike = Column | int | float


class ConclusionDegenerateError(ValueError):
    """All transactions or none hold the conclusion: nothing can be associated with it."""


def _c(v: ColumnLike) -> Column:
    return v if isinstance(v, Column) else F.lit(v)


def _d(v: ColumnLike) -> Column:
    return _c(v).cast("double")


def support(x: ColumnLike, n: ColumnLike) -> Column:
    return F.try_divide(_d(x), _d(n))


def rule_support(y: ColumnLike, n: ColumnLike) -> Column:
    return support(y, n)


def confidence(y: ColumnLike, x: ColumnLike) -> Column:
    return F.try_divide(_d(y), _d(x))


def cross_difference(n: ColumnLike, m: ColumnLike, x: ColumnLike, y: ColumnLike) -> Column:
    """n * y - m * x, exactly."""
    wide = lambda v: _c(v).cast("decimal(19,0)")
    return (wide(n) * wide(y) - wide(m) * wide(x)).cast("decimal(38,0)")


def is_independent(n: ColumnLike, m: ColumnLike, x: ColumnLike, y: ColumnLike) -> Column:
    return cross_difference(n, m, x, y) == 0


def lift(n: ColumnLike, m: ColumnLike, x: ColumnLike, y: ColumnLike) -> Column:
    return F.try_divide(_d(n) * _d(y), _d(m) * _d(x))


def direction(n: ColumnLike, m: ColumnLike, x: ColumnLike, y: ColumnLike) -> Column:
    diff = cross_difference(n, m, x, y)
    return F.when(diff > 0, "+").when(diff < 0, "-").otherwise("0")


def _inner(n: ColumnLike, x: ColumnLike) -> Column:
    """Neither I nor its complement is empty."""
    return (_c(x) > 0) & (_c(x) < _c(n))


def chi_squared(n: ColumnLike, m: ColumnLike, x: ColumnLike, y: ColumnLike) -> Column:
    diff = cross_difference(n, m, x, y).cast("double")
    return F.when(_inner(n, x), _d(n) * diff * diff / (_d(x) * (_d(n) - _d(x)) * _d(m) * (_d(n) - _d(m)))).otherwise(0.0)


def chi_squared_cells(n: ColumnLike, m: ColumnLike, x: ColumnLike, y: ColumnLike) -> Column:
    """The same from the four observed and expected cells; for cross-checks."""
    n, m, x, y = map(_d, (n, m, x, y))
    total = F.lit(0.0)
    for observed, row, col in ((y, x, m), (x - y, x, n - m), (m - y, n - x, m), (n - x - m + y, n - x, n - m)):
        expected = row * col / n
        total = total + (observed - expected) * (observed - expected) / expected
    return F.when(_inner(n, x), total).otherwise(0.0)


def _entropy(p: Column) -> Column:
    return F.when((p <= 0) | (p >= 1), 0.0).otherwise(-p * F.ln(p) - (1 - p) * F.ln(1 - p))


def entropy_gain(n: ColumnLike, m: ColumnLike, x: ColumnLike, y: ColumnLike) -> Column:
    """In nats."""
    n, m, x, y = map(_d, (n, m, x, y))
    gain = _entropy(m / n) - x / n * _entropy(y / x) - (n - x) / n * _entropy((m - y) / (n - x))
    return F.when(_inner(n, x), gain).otherwise(0.0)


def gini_gain(n: ColumnLike, m: ColumnLike, x: ColumnLike, y: ColumnLike) -> Column:
    """With g(p) = 1 - p^2."""
    diff = cross_difference(n, m, x, y).cast("double")
    return F.when(_inner(n, x), diff * diff / (_d(n) * _d(n) * _d(x) * (_d(n) - _d(x)))).otherwise(0.0)


def gini_gain_two_class(n: ColumnLike, m: ColumnLike, x: ColumnLike, y: ColumnLike) -> Column:
    """With g(p) = 1 - p^2 - (1 - p)^2: twice the other."""
    return 2.0 * gini_gain(n, m, x, y)


def phi(n: ColumnLike, m: ColumnLike, x: ColumnLike, y: ColumnLike) -> Column:
    """The correlation coefficient of the two indicators, signed."""
    diff = cross_difference(n, m, x, y).cast("double")
    return F.when(_inner(n, x), diff / F.sqrt(_d(x) * (_d(n) - _d(x)) * _d(m) * (_d(n) - _d(m)))).otherwise(0.0)


def phi_size(n: ColumnLike, m: ColumnLike, x: ColumnLike, y: ColumnLike) -> Column:
    return F.abs(phi(n, m, x, y))


def interclass_variance(n: ColumnLike, total: ColumnLike, x: ColumnLike, y: ColumnLike) -> Column:
    """Of a numeric attribute: ``total`` is its sum over all, ``y`` over the transactions with I."""
    n, total, x, y = map(_d, (n, total, x, y))
    diff = n * y - total * x
    return F.when((x > 0) & (x < n), diff * diff / (n * x * (n - x))).otherwise(0.0)


@dataclass(frozen=True)
class Measure:
    """A convex measure with its minimum on the independence line; ``scalar`` is the same on numbers."""

    name: str
    value: Callable[..., Column]
    scalar: Callable[[int, int, int, int], float]


def _scalar_chi(n: int, m: int, x: int, y: int) -> float:
    return 0.0 if not 0 < x < n else n * float(n * y - m * x) ** 2 / (float(x) * (n - x) * m * (n - m))


def _scalar_entropy(n: int, m: int, x: int, y: int) -> float:
    def e(p: float) -> float:
        return 0.0 if p <= 0 or p >= 1 else -p * math.log(p) - (1 - p) * math.log(1 - p)

    return 0.0 if not 0 < x < n else e(m / n) - x / n * e(y / x) - (n - x) / n * e((m - y) / (n - x))


def _scalar_gini(n: int, m: int, x: int, y: int) -> float:
    return 0.0 if not 0 < x < n else float(n * y - m * x) ** 2 / (float(n) * n * x * (n - x))


MEASURES: dict[str, Measure] = {
    "chi2": Measure("chi2", chi_squared, _scalar_chi),
    "entropy": Measure("entropy", entropy_gain, _scalar_entropy),
    "gini": Measure("gini", gini_gain, _scalar_gini),
    "gini2": Measure("gini2", gini_gain_two_class, lambda *a: 2 * _scalar_gini(*a)),
    "phi": Measure("phi", phi_size, lambda n, m, x, y: math.sqrt(_scalar_chi(n, m, x, y) / n)),
}


def register_measure(name: str, value: Callable[..., Column], scalar: Callable[[int, int, int, int], float], n: int = 24) -> Measure:
    """Add a measure; refuses one that isn't convex or not 0 on independence, on a grid of small counts."""
    m = n // 3
    for x in range(n + 1):
        for y in range(max(0, x - (n - m)), min(x, m) + 1):
            here = scalar(n, m, x, y)
            if 0 < x < n and n * y == m * x and abs(here) > 1e-9:
                raise ValueError(f"{name} isn't 0 at independence")
            for dx, dy in ((1, 0), (0, 1), (1, 1), (2, 1)):
                inside = all(0 < a < n and max(0, a - (n - m)) <= b <= min(a, m) for a, b in ((x - dx, y - dy), (x + dx, y + dy)))
                if inside and scalar(n, m, x - dx, y - dy) + scalar(n, m, x + dx, y + dy) < 2 * here - 1e-9:
                    raise ValueError(f"{name} isn't convex")
    MEASURES[name] = Measure(name, value, scalar)
    return MEASURES[name]


def cutoff_for_confidence(level: float) -> float:
    """The chi-squared value (one degree of freedom) that chance stays below with this probability."""
    return NormalDist().inv_cdf((1 + level) / 2) ** 2


def equivalent_tau(tau: float, source: str, target: str, n: int, m: int) -> float:
    """The cutoff of ``target`` that selects the same rules as ``tau`` of ``source``; chi2, phi, gini, gini2."""
    chi = {"chi2": tau, "phi": n * tau * tau, "gini": tau * n**3 / (m * (n - m)), "gini2": tau * n**3 / (2 * m * (n - m))}[source]
    return {"chi2": chi, "phi": math.sqrt(chi / n), "gini": chi * m * (n - m) / n**3, "gini2": 2 * chi * m * (n - m) / n**3}[target]


def p_value(chi: Column) -> Column:
    """P(chi-squared with one degree of freedom >= chi), uncorrected: an Arrow function, for result rows only."""
    @F.pandas_udf("double")
    def tail(values: pd.Series) -> pd.Series:
        return values.map(lambda v: math.erfc(math.sqrt(max(v, 0.0) / 2)) if v == v else None)

    return tail(chi)
