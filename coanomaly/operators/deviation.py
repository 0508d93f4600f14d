"""Baselines: values beyond three standard deviations, alone and combined, and distances on concatenated values."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .distributions import mean_of, variance_of


def bands(entries: DataFrame, stats: DataFrame, period: list[str], times: float = 3.0) -> DataFrame:
    """Each entry with its history's mean, band and whether it lies outside. One join of co-partitioned keys."""
    keys = ["region_id", *period, "source", "prop", "category"]
    hist = stats.select(*keys, mean_of().alias("mean"), F.sqrt(variance_of()).alias("std"))
    out = entries.join(hist, keys, "left").fillna(0.0, ["mean", "std"])
    out = out.withColumn("lo", F.col("mean") - times * F.col("std")).withColumn("hi", F.col("mean") + times * F.col("std"))
    return out.withColumn("deviates", F.abs(F.col("x") - F.col("mean")) > times * F.col("std"))


def run(banded: DataFrame, sources: list[str], need: str = "any", n_props: int | None = None) -> DataFrame:
    """(region_id, slot) flagged by the named sources: any property, or every one of ``n_props``."""
    rows = banded.where(F.col("source").isin(*sources))
    seen = rows.groupBy("region_id", "slot").agg(F.count_if("deviates").alias("n_dev"), F.count("*").alias("n"))
    hit = F.col("n_dev") >= 1 if need == "any" else F.col("n_dev") == (F.lit(n_props) if n_props else F.col("n"))
    return seen.where(hit).select("region_id", "slot", "n_dev")


def mahalanobis_raw(wide: DataFrame, history: DataFrame, columns: list[str], cut: float = 3.0, ridge: float = 1e-9) -> DataFrame:
    """Distance of concatenated raw values to the history of all regions."""
    row = history.agg(*[F.avg(c).alias(f"m_{c}") for c in columns], *[F.covar_samp(a, b).alias(f"c_{a}_{b}") for a in columns for b in columns]).first()
    cov = np.array([[row[f"c_{a}_{b}"] or 0.0 for b in columns] for a in columns]) + ridge * np.eye(len(columns))
    inverse = np.linalg.inv(cov)
    square = F.lit(0.0)
    for i, a in enumerate(columns):
        for j, b in enumerate(columns):
            square = square + (F.col(a) - row[f"m_{a}"]) * float(inverse[i, j]) * (F.col(b) - row[f"m_{b}"])
    return wide.withColumn("distance", F.sqrt(F.greatest(square, F.lit(0.0)))).withColumn("flag", F.col("distance") > cut)


def series(values: DataFrame, value: str = "x", times: float = 3.0) -> DataFrame:
    """z-scores of one series: on a sparse one nearly every non-zero value is flagged."""
    moments = values.agg(F.avg(value).alias("mean"), F.stddev_samp(value).alias("std"))
    out = values.crossJoin(F.broadcast(moments)).withColumn("z", F.try_divide(F.col(value) - F.col("mean"), F.col("std")))
    return out.withColumn("flag", F.abs("z") > times)
