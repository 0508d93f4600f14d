"""Choosing and fitting the underlying distribution of each region, time of day and source key."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.numerics import chi2_cdf, col, poisson_logpmf, zip_logpmf
from ..spec import SourceSpec
from . import entries, ratio


def mean_of(sx="sx", n="n_total") -> Column:
    return F.try_divide(col(sx), col(n))


def variance_of(sx="sx", sxx="sxx", n="n_total") -> Column:
    """Population variance, zeros included."""
    return F.greatest(F.try_divide(col(sxx), col(n)) - mean_of(sx, n) * mean_of(sx, n), F.lit(0.0))


def classify(stats: DataFrame, n_keys: int, sparse_zero_share: float = 0.9, over_dispersion: float = 2.0) -> DataFrame:
    """Family of each source: mostly zeros is zip, variance well above the mean gaussian, else poisson.

    ``n_keys``: regions x times of day, so that keys never seen count as zeros. The dispersion is the mean over keys of
    variance by mean.
    """
    per_key = stats.withColumn("ratio", F.try_divide(variance_of(), mean_of()))
    cells = F.max("n_total") * F.lit(n_keys) * F.count_distinct("prop", "category")
    zeros = 1 - F.sum(F.col("n_total") - F.col("n_zero")) / cells
    out = per_key.groupBy("source").agg(zeros.alias("zero_share"), F.avg("ratio").alias("dispersion"))
    family = F.when(F.col("zero_share") >= sparse_zero_share, "zip").when(F.col("dispersion") >= over_dispersion, "gaussian").otherwise("poisson")
    return out.withColumn("family", family)


def fit_poisson(stats: DataFrame) -> DataFrame:
    return stats.withColumn("lam", mean_of())


def fit_gaussian(stats: DataFrame) -> DataFrame:
    return stats.withColumn("mu", mean_of()).withColumn("var", variance_of())


def zip_rate(n_total, n_zero, sx, steps: int = 10) -> Column:
    """Maximum-likelihood rate: solve rate / (1 - exp(-rate)) = mean of the positive counts, by Newton steps."""
    m = F.try_divide(col(sx), col(n_total) - col(n_zero))
    start = F.when(m < 2, 2 * (m - 1)).otherwise(m)

    def step(lam, _):
        e = F.exp(-lam)
        return lam - (lam - m * (1 - e)) / (1 - m * e)

    return F.when(m > 1, F.aggregate(F.sequence(F.lit(1), F.lit(steps)), start.cast("double"), step))


def fit_zip(stats: DataFrame, method: str = "mle") -> DataFrame:
    """lam and pzero: by likelihood from (n, zeros, sum), or by moments; the plain Poisson where zeros aren't in excess."""
    mean = mean_of()
    if method == "mle":
        rate = zip_rate("n_total", "n_zero", "sx")
    else:
        rate = F.when(variance_of() > mean, mean + variance_of() / mean - 1)
    extra = 1 - mean / rate
    good = rate.isNotNull() & (extra > 0)
    return stats.withColumn("lam", F.when(good, rate).otherwise(mean)).withColumn("pzero", F.when(good, extra).otherwise(F.lit(0.0)))


def choose_by_gof(entries: DataFrame, stats: DataFrame, frame_slots: int, top_bin: int = 4, min_expected: float = 1e-9) -> DataFrame:
    """For each source, chi-square misfit of Poisson and zip on pooled count bins 0..top_bin (open above), and the better.

    One pooled fit for each source over all its cells; ``frame_slots`` is regions x slots x keys of one source.
    """
    x = F.least(F.col("x").cast("int"), F.lit(top_bin))
    counts = entries.where("x > 0").groupBy("source").agg(*[F.sum((x == k).cast("long")).alias(f"o{k}") for k in range(1, top_bin + 1)], F.sum("x").alias("sx"), F.count("*").alias("n_pos"))
    pooled = counts.withColumn("n_total", F.lit(frame_slots).cast("long")).withColumn("n_zero", F.col("n_total") - F.col("n_pos"))
    pooled = fit_zip(pooled.withColumn("sxx", F.lit(0.0))).withColumn("m", mean_of())
    observed = [F.col("n_zero"), *[F.col(f"o{k}") for k in range(1, top_bin + 1)]]

    def misfit(mass) -> Column:
        low = [F.exp(mass(k)) for k in range(top_bin)]
        tail = 1 - sum(low[1:], low[0])
        expected = [p * F.col("n_total") for p in (*low, tail)]
        terms = [(o - e) * (o - e) / F.greatest(e, F.lit(min_expected)) for o, e in zip(observed, expected, strict=True)]
        return sum(terms[1:], terms[0])

    out = pooled.withColumn("poisson_misfit", misfit(lambda k: poisson_logpmf(F.lit(k), "m"))).withColumn("zip_misfit", misfit(lambda k: zip_logpmf(F.lit(k), "lam", "pzero")))
    out = out.withColumn("family", F.when(F.col("zip_misfit") < F.col("poisson_misfit"), "zip").otherwise("poisson"))
    return out.select("source", "poisson_misfit", "zip_misfit", "family", (1 - chi2_cdf(F.least("zip_misfit", F.lit(100.0)), top_bin - 1)).alias("p_value"))


def allocate(rates: DataFrame, shares: DataFrame, on: list[str]) -> DataFrame:
    """Rate of each category: the key's total rate times the category's share (from counts or from topics)."""
    return rates.join(shares, on).withColumn("lam", F.col("lam_total") * F.col("share"))


def families_of(stats: DataFrame, sources: tuple[SourceSpec, ...], n_keys: int, **cuts) -> dict[str, str]:
    """Family of each source: the one it states, else what ``classify`` finds (a row a source comes to the driver).

    A source without instances is Poisson.
    """
    found = {r["source"]: r["family"] for r in classify(stats, n_keys, **cuts).collect()} if any(s.family is None for s in sources) else {}
    return {s.name: s.family or found.get(s.name, "poisson") for s in sources}


def count_shares(entry_rows: DataFrame, sources: list[SourceSpec], prior: float = 0.1) -> DataFrame:
    """(region_id, source, prop, category, share): smoothed shares of the categories by their counts in each region."""
    by = ["region_id", "source", "prop"]
    seen = entry_rows.groupBy(*by, "category").agg(F.sum("x").alias("n"))
    listed = F.element_at(F.create_map(*[c for s in sources for c in (F.lit(s.name), F.array(*map(F.lit, s.categories)))]), F.col("source"))
    total = seen.groupBy(*by).agg(F.sum("n").alias("total")).withColumn("k", F.size(listed)).withColumn("category", F.explode(listed))
    share = (F.coalesce("n", F.lit(0.0)) + prior) / (F.col("total") + prior * F.col("k"))
    return total.join(seen, [*by, "category"], "left").select(*by, "category", share.alias("share"))


def learn(entry_rows: DataFrame, sources: tuple[SourceSpec, ...], families: dict[str, str], first: int, last: int, per_day: int = 12, shares: DataFrame | None = None) -> DataFrame:
    """(region_id, slot_of_day, source, prop, category, family, lam, var, pzero) of each key seen in the history [first, last].

    A zero-inflated source with several categories gets one rate and one share of extra zeros for the sum of its
    categories, and the rate is spread by ``shares`` (region_id, category, share, and any of slot_of_day, source, prop),
    which default to the counts'. The others are fitted key by key: zip, Gaussian with its variance, or Poisson. ``var``
    and ``pzero`` are 0 where the family has none. Null sources and sources not listed are left out.
    """
    by, key = ["region_id", "slot_of_day", "source", "prop"], F.col("source")
    rows = entry_rows.where(key.isin([s.name for s in sources]) & F.col("slot").between(first, last))
    family = F.element_at(F.create_map(*[F.lit(v) for item in families.items() for v in item]), key)
    spread = [s for s in sources if families[s.name] == "zip" and len(s.categories) > 1]
    names = [s.name for s in spread]
    fitted = fit_zip(entries.stats(rows.where(~key.isin(names)), first, last, per_day)).withColumn("family", family)
    is_zip, none = F.col("family") == "zip", F.lit(0.0)
    var = F.when(F.col("family") == "gaussian", variance_of()).otherwise(none)
    out = fitted.select(*by, "category", "family", F.when(is_zip, F.col("lam")).otherwise(mean_of()).alias("lam"), var.alias("var"), F.when(is_zip, F.col("pzero")).otherwise(none).alias("pzero"))
    if not spread:
        return out
    sparse = rows.where(key.isin(names))
    whole = sparse.groupBy("region_id", "slot", "source", "prop").agg(F.sum("x").alias("x")).withColumn("category", F.lit("*"))
    total = fit_zip(entries.stats(whole, first, last, per_day)).select(*by, F.col("lam").alias("lam_total"), "pzero")
    shares = count_shares(sparse, spread) if shares is None else shares
    each = allocate(total, shares, [c for c in by if c in shares.columns])
    return out.unionByName(each.select(*by, "category", F.lit("zip").alias("family"), "lam", none.alias("var"), "pzero"))


def score(dense: DataFrame, learnt: DataFrame, families: dict[str, str], floor: float = ratio.FLOOR, impl: str = "arrow", zip_as_poisson: bool = False) -> DataFrame:
    """Dense entries with their key's distribution, the statistic of their source's family, and its degree.

    Keys never seen get the least rate (and variance). ``zip_as_poisson``: the zero-inflated rate in the Poisson statistic.
    """
    on = ["region_id", "slot_of_day", "source", "prop", "category"]
    family = F.element_at(F.create_map(*[F.lit(v) for item in families.items() for v in item]), F.col("source"))
    least = lambda c: F.greatest(F.coalesce(c, F.lit(0.0)), F.lit(floor))
    pzero = F.lit(0.0) if zip_as_poisson else F.coalesce("pzero", F.lit(0.0))
    rows = dense.join(learnt.select(*on, "lam", "var", "pzero"), on, "left").withColumns({"family": family, "lam": least("lam"), "var": least("var"), "pzero": pzero})
    return rows.withColumn("stat", ratio.of_family()).withColumn("degree", chi2_cdf("stat", 1, impl))
