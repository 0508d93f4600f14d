"""Numbers that Spark lacks: chi-square and gamma functions, factorials, zero-inflated Poisson masses."""

from __future__ import annotations

import math

import numpy as np
import pandas as pd
from pyspark.sql import Column
from pyspark.sql import functions as F

#: A statistic above this has a degree of 1 in double precision, for the degrees of freedom in use.
SURE = 120.0


def col(x) -> Column:
    return F.col(x) if isinstance(x, str) else x if isinstance(x, Column) else F.lit(x)


def reg_gamma_p(a: float, z, terms: int = 150) -> Column:
    """Lower regularised gamma by its series of positive terms, each from the one before."""
    z = col(z)
    first = F.exp(F.lit(a) * F.ln(z) - z - F.lit(math.lgamma(a + 1)))
    # z rides along: a column named inside a lambda could bind to an alias of the same select
    start = F.struct(first.alias("term"), first.alias("sum"), z.alias("z"))

    def step(acc, n):
        term = acc.term * acc.z / (F.lit(a) + n)
        return F.struct(term.alias("term"), (acc.sum + term).alias("sum"), acc.z.alias("z"))

    return F.aggregate(F.sequence(F.lit(1), F.lit(terms)), start, step, lambda acc: F.least(acc.sum, F.lit(1.0)))


def chi2_cdf(x, df: int = 1, impl: str = "series", terms: int = 150) -> Column:
    """Chi-square distribution function: the degree of a statistic. ``impl``: JVM ``series``, or vectorised ``arrow``."""
    x = col(x)
    inner = reg_gamma_p(df / 2, x / 2, terms) if impl == "series" else _chi2_arrow(df, terms)(x)
    return F.when(x <= 0, F.lit(0.0)).when(x > SURE, F.lit(1.0)).otherwise(inner)


def chi2_cdf_np(x: np.ndarray, df: int = 1, terms: int = 150) -> np.ndarray:
    """The same in numpy."""
    x = np.asarray(x, float)
    a, z = df / 2, np.clip(x, 1e-300, SURE) / 2
    term = np.exp(a * np.log(z) - z - math.lgamma(a + 1))
    total = term.copy()
    for n in range(1, terms + 1):
        term = term * (z / (a + n))
        total += term
    return np.where(x <= 0, 0.0, np.where(x > SURE, 1.0, np.minimum(total, 1.0)))


def _chi2_arrow(df: int, terms: int):
    @F.pandas_udf("double")
    def cdf(x: pd.Series) -> pd.Series:
        return pd.Series(chi2_cdf_np(x.to_numpy(float), df, terms))

    return cdf


def chi2_quantile(q: float, df: int = 1) -> float:
    """Statistic with degree q, by halving: with it a cut needs no distribution function at all."""
    low, high = 0.0, 500.0
    for _ in range(100):
        mid = (low + high) / 2
        low, high = (mid, high) if chi2_cdf_np(np.array([mid]), df)[0] < q else (low, mid)
    return (low + high) / 2


def ln_factorial(x) -> Column:
    """ln x! of whole numbers: exact to 20, then Stirling's series."""
    x = col(x)
    y = x + F.lit(1.0)
    stirling = (y - 0.5) * F.ln(y) - y + F.lit(0.5 * math.log(2 * math.pi)) + 1 / (12 * y) - 1 / (360 * y * y * y) + 1 / (1260 * y * y * y * y * y)
    return F.when(x <= 20, F.ln(F.factorial(F.least(x, F.lit(20)).cast("int")).cast("double"))).otherwise(stirling)


def poisson_logpmf(x, lam) -> Column:
    x, lam = col(x), col(lam)
    return F.when(x == 0, -lam).otherwise(x * F.ln(lam) - lam - ln_factorial(x))


def zip_logpmf(x, lam, pzero) -> Column:
    """Log mass of a zero-inflated Poisson: an extra share ``pzero`` of zeros."""
    x, lam, pzero = col(x), col(lam), col(pzero)
    return F.when(x == 0, F.ln(pzero + (1 - pzero) * F.exp(-lam))).otherwise(F.ln(1 - pzero) + poisson_logpmf(x, lam))


def zip_pmf(x, lam, pzero) -> Column:
    return F.exp(zip_logpmf(x, lam, pzero))


def gammaln_np(x: np.ndarray) -> np.ndarray:
    """ln of the gamma function for x > 0: shifted up to where Stirling's series is exact."""
    x = np.asarray(x, float)
    shift, y = np.zeros_like(x), x.copy()
    for _ in range(8):
        low = y < 8
        shift = shift - np.where(low, np.log(np.where(low, y, 1.0)), 0.0)
        y = np.where(low, y + 1, y)
    inv = 1 / y
    series = inv * (1 / 12 - inv**2 * (1 / 360 - inv**2 * (1 / 1260 - inv**2 / 1680)))
    return shift + (y - 0.5) * np.log(y) - y + 0.5 * math.log(2 * math.pi) + series


def digamma_np(x: np.ndarray) -> np.ndarray:
    x = np.asarray(x, float)
    shift, y = np.zeros_like(x), x.copy()
    for _ in range(8):
        low = y < 8
        shift = shift - np.where(low, 1 / np.where(low, y, 1.0), 0.0)
        y = np.where(low, y + 1, y)
    inv2 = 1 / y**2
    return shift + np.log(y) - 0.5 / y - inv2 * (1 / 12 - inv2 * (1 / 120 - inv2 * (1 / 252 - inv2 / 240)))
