"""The distribution-free bound on a sample mean, its inverse, and sample sizes, as column expressions."""

from __future__ import annotations

import math

from pyspark.sql import Column
from pyspark.sql import functions as F


def log_term(delta: float) -> float:
    """ln(2 / (1 - delta)) for a confidence strictly between 0 and 1."""
    if not 0 < delta < 1:
        raise ValueError("the confidence must lie strictly between 0 and 1")
    return math.log(2 / (1 - delta))


def _col(x) -> Column:
    return x if isinstance(x, Column) else F.col(x) if isinstance(x, str) else F.lit(x)


def bound(lo, hi, n, delta: float, population=None) -> Column:
    """Half-width of the interval around a mean of ``n`` draws; with ``population``, of draws without replacement."""
    width, n = (_col(hi) - _col(lo)).cast("double"), _col(n).cast("double")
    if population is None:
        return width * F.sqrt(F.lit(log_term(delta)) / (2 * n))
    left = F.greatest(1 / n - 1 / _col(population).cast("double"), F.lit(0.0))
    return width * F.sqrt(left * log_term(delta) / 2)


def real_size(lo, hi, eps, delta: float) -> Column:
    """The uncapped, unrounded sample size; null where the bound is 0 and the range is not."""
    width, eps = (_col(hi) - _col(lo)).cast("double"), _col(eps).cast("double")
    return F.when(width == 0, 0.0).when(eps > 0, width * width * log_term(delta) / (2 * eps * eps))


def size(lo, hi, population, eps, delta: float, fpc: bool = False) -> Column:
    """Rows to draw: at least 1, at most the population; ``fpc`` uses the finite-population form."""
    n, h = _col(population).cast("long"), real_size(lo, hi, eps, delta)
    wanted = F.ceil(F.when(h > 0, 1 / (1 / h + 1 / n)).otherwise(h)) if fpc else F.ceil(h)
    return F.when(h.isNull() | (h >= 1e15) & F.lit(not fpc), n).otherwise(F.greatest(F.least(wanted, n), F.lit(1))).cast("long")


def capacity(lo, hi, eps, delta: float) -> Column:
    """Uncapped size for a reservoir that must hold for any population; null means all rows."""
    h = real_size(lo, hi, eps, delta)
    return F.when(h < 1e15, F.greatest(F.ceil(h), F.lit(1))).cast("long")


def need(width: float, population: int, eps: float, delta: float) -> int:
    """``size`` for plain numbers."""
    if width == 0:
        return 1
    if eps <= 0:
        return population
    return max(1, min(population, math.ceil(width * width * log_term(delta) / (2 * eps * eps))))
