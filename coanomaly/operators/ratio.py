"""Likelihood-ratio statistics and the degrees that they give."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.numerics import chi2_cdf, chi2_quantile, col

FLOOR = 1e-3


def statistic(null_ll, alt_ll) -> Column:
    """Twice the gain of the alternative; never negative."""
    return F.greatest(2 * (col(alt_ll) - col(null_ll)), F.lit(0.0))


def p_value(stat, df: int = 1) -> Column:
    return 1 - chi2_cdf(stat, df)


def is_tail(stat, q: float = 0.95, df: int = 1) -> Column:
    """degree > q, by the quantile: a comparison instead of a distribution function."""
    return col(stat) > chi2_quantile(q, df)


def gaussian_group(n, sx, smu, sxx_v, sxm_v, smm_v, alt: str = "matched", floor: float = FLOOR) -> Column:
    """Entries that share one multiplier p: means p*mu, variances p*var.

    From the counts n, sums of x and mu, and sums of x*x/var, x*mu/var, mu*mu/var. ``matched``: p from the totals;
    ``exact``: the maximiser.
    """
    n, sx, smu, a, b, m = map(col, (n, sx, smu, sxx_v, sxm_v, smm_v))
    p = F.try_divide(sx, smu) if alt == "matched" else F.try_divide(-n + F.sqrt(n * n + 4 * m * a), 2 * m)
    p = F.greatest(p, F.lit(floor))
    null, moved = a - 2 * b + m, a / p - 2 * b + p * m
    return F.greatest(null - moved - n * F.ln(p), F.lit(0.0))


def gaussian(x, mu, var, alt: str = "matched", floor: float = FLOOR) -> Column:
    """One entry. The matched form sets the alternative's mean to the observation."""
    x, mu, var = map(col, (x, mu, var))
    if alt == "matched":
        d = x - mu
        return F.greatest(F.try_divide(d * d, var) - F.ln(F.greatest(F.try_divide(x, mu), F.lit(floor))), F.lit(0.0))
    return gaussian_group(F.lit(1.0), x, mu, F.try_divide(x * x, var), F.try_divide(x * mu, var), F.try_divide(mu * mu, var), alt, floor)


def poisson(sx, slam, floor: float = FLOOR) -> Column:
    """Entries that share one multiplier, from the sums of counts and rates."""
    sx, slam = col(sx), F.greatest(col(slam), F.lit(floor))
    p = sx / slam
    gain = F.when(sx > 0, sx * F.ln(p)).otherwise(F.lit(0.0))
    return F.greatest(2 * (gain - (p - 1) * slam), F.lit(0.0))


def zip_ll(entries, p) -> Column:
    """Log-likelihood of an array of structs (x, lam, pzero) with rates times p, without the factorials."""
    p = col(p)

    def one(e):
        lam = e.lam * p
        positive = F.ln(1 - e.pzero) + e.x * F.ln(F.greatest(lam, F.lit(1e-300))) - lam
        return F.when(e.x > 0, positive).otherwise(F.ln(e.pzero + (1 - e.pzero) * F.exp(-lam)))

    return F.aggregate(entries, F.lit(0.0), lambda acc, e: acc + one(e))


def zip_stat(entries, alt: str = "matched", steps: int = 60) -> Column:
    """Zero-inflated entries with one multiplier: from the totals, or by golden-section search of the likelihood."""
    entries = col(entries)
    sx = F.aggregate(entries, F.lit(0.0), lambda acc, e: acc + e.x)
    sl = F.aggregate(entries, F.lit(0.0), lambda acc, e: acc + e.lam)
    matched = F.try_divide(sx, sl)
    if alt == "matched":
        return statistic(zip_ll(entries, F.lit(1.0)), zip_ll(entries, matched))
    g = 0.6180339887498949
    start = F.struct(F.lit(0.0).alias("a"), (F.greatest(matched, F.lit(1.0)) * 20).alias("b"))

    def step(acc, _):
        c, d = acc.b - g * (acc.b - acc.a), acc.a + g * (acc.b - acc.a)
        left = zip_ll(entries, c) > zip_ll(entries, d)
        return F.struct(F.when(left, acc.a).otherwise(c).alias("a"), F.when(left, d).otherwise(acc.b).alias("b"))

    best = F.aggregate(F.sequence(F.lit(1), F.lit(steps)), start, step, lambda acc: (acc.a + acc.b) / 2)
    return statistic(zip_ll(entries, F.lit(1.0)), F.greatest(zip_ll(entries, best), zip_ll(entries, matched)))


def of_family(x="x", family="family", lam="lam", var="var", pzero="pzero") -> Column:
    """One entry by its own family, with the matched multiplier. A count of zero in a zip entry is certain at rate 0."""
    x, lam, pzero = map(col, (x, lam, pzero))
    zeros = F.when(x > 0, poisson(x, lam)).otherwise(F.greatest(-2 * F.ln(pzero + (1 - pzero) * F.exp(-lam)), F.lit(0.0)))
    return F.when(col(family) == "gaussian", gaussian(x, lam, var)).when(col(family) == "zip", zeros).otherwise(poisson(x, lam))


def saturated_poisson(x, lam, floor: float = FLOOR) -> Column:
    """Each entry with its own best rate: the upper bound of any shared multiplier."""
    return poisson(x, lam, floor)


def consistent(df: DataFrame, group: list[str], per_category: bool = True, df_categories: int = 1, floor: float = FLOOR) -> DataFrame:
    """stat and degree of each group of entries (x, lam) of one source.

    ``per_category``: one multiplier for each category, statistics added, and a fixed number of degrees of freedom (the
    source's categories, however many a group has).
    """
    if not per_category:
        out = df.groupBy(*group).agg(F.sum("x").alias("sx"), F.sum("lam").alias("sl"))
        return out.withColumn("stat", poisson("sx", "sl", floor)).withColumn("degree", chi2_cdf("stat", 1)).drop("sx", "sl")
    out = df.groupBy(*group, "category").agg(F.sum("x").alias("sx"), F.sum("lam").alias("sl"))
    out = out.withColumn("stat", poisson("sx", "sl", floor)).groupBy(*group).agg(F.sum("stat").alias("stat"))
    return out.withColumn("degree", chi2_cdf("stat", df_categories))


def rms(degree="degree") -> Column:
    """Aggregate of own degrees of an inconsistent source."""
    return F.sqrt(F.avg(col(degree) * col(degree)))


def infer_consistency(deviations: DataFrame, agree: float = 0.7) -> DataFrame:
    """consistent of each source: whether, over slots, most regions deviate to the same side.

    ``deviations``: (source, slot, x, mean).
    """
    side = F.signum(F.col("x") - F.col("mean"))
    per_slot = deviations.groupBy("source", "slot").agg((F.abs(F.sum(side)) / F.count("*")).alias("lean"))
    return per_slot.groupBy("source").agg(((1 + F.avg("lean")) / 2).alias("agreement")).withColumn("consistent", F.col("agreement") >= agree)
