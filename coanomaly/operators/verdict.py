"""Verdicts on skyline points, and the archive that they are compared with."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def norm_of(od="od"):
    return F.sqrt(F.aggregate(od, F.lit(0.0), lambda a, x: a + x * x))


def norm(points: DataFrame, archive: DataFrame | None = None, c: float | None = None, q: float = 0.9) -> DataFrame:
    """verdict: the vector's length exceeds c, or the archive's exact q-quantile of lengths."""
    points = points.withColumn("norm", norm_of())
    if c is not None:
        return points.withColumn("verdict", F.col("norm") > c)
    cut = archive.agg(F.percentile(norm_of(), q).alias("cut"))
    return points.crossJoin(F.broadcast(cut)).withColumn("verdict", F.col("norm") > F.col("cut")).drop("cut")


def _moments(archive: DataFrame, dims: int, by: list[str]):
    parts = []
    for i in range(dims):
        x = F.get("od", i)
        parts += [F.avg(x).alias(f"m{i}"), F.var_pop(x).alias(f"v{i}")]
    return archive.groupBy(*by).agg(*parts)


def archive_distance(points: DataFrame, archive: DataFrame, dims: int, mode: str = "variance", by: tuple[str, ...] = (), side: str = "both", times: float = 3.0) -> DataFrame:
    """verdict: distance to the archive's mean above ``times`` the total variance (the literal rule) or its root.

    ``by``: compare within the same time of day. ``side="high"``: only vectors that are longer than the mean.
    """
    moments = _moments(archive, dims, list(by))
    joined = points.join(F.broadcast(moments), list(by)) if by else points.crossJoin(F.broadcast(moments))
    square = sum(((F.get("od", i) - F.col(f"m{i}")) * (F.get("od", i) - F.col(f"m{i}")) for i in range(1, dims)), (F.get("od", 0) - F.col("m0")) * (F.get("od", 0) - F.col("m0")))
    spread = sum((F.col(f"v{i}") for i in range(1, dims)), F.col("v0"))
    scale = spread if mode == "variance" else F.sqrt(spread)
    out = joined.withColumn("distance", F.sqrt(square)).withColumn("cut", times * scale)
    verdict = F.col("distance") > F.col("cut")
    if side == "high":
        mean = sum((F.col(f"m{i}") * F.col(f"m{i}") for i in range(1, dims)), F.col("m0") * F.col("m0"))
        verdict = verdict & (norm_of() > F.sqrt(mean))
    return out.withColumn("verdict", verdict).drop(*[f"{p}{i}" for p in "mv" for i in range(dims)])


def mahalanobis(points: DataFrame, archive: DataFrame, dims: int, cut: float = 3.0, ridge: float = 1e-9) -> DataFrame:
    """verdict: Mahalanobis distance above ``cut``. Only D means and D*D covariances reach the driver."""
    x = [F.get("od", i) for i in range(dims)]
    row = archive.agg(*[F.avg(x[i]).alias(f"m{i}") for i in range(dims)], *[F.covar_samp(x[i], x[j]).alias(f"c{i}_{j}") for i in range(dims) for j in range(dims)]).first()
    mean = [row[f"m{i}"] or 0.0 for i in range(dims)]
    cov = np.array([[row[f"c{i}_{j}"] or 0.0 for j in range(dims)] for i in range(dims)]) + ridge * np.eye(dims)
    inverse = np.linalg.inv(cov)
    square = F.lit(0.0)
    for i in range(dims):
        for j in range(dims):
            square = square + (x[i] - mean[i]) * float(inverse[i, j]) * (x[j] - mean[j])
    return points.withColumn("distance", F.sqrt(F.greatest(square, F.lit(0.0)))).withColumn("verdict", F.col("distance") > cut)


def expire(archive: DataFrame, now: int, horizon: int) -> DataFrame:
    """The archive's points of the last ``horizon`` time units."""
    return archive.where(F.col("scan_ts").between(now - horizon, now - 1))


def top(points: DataFrame, k: int, by: str = "scan_ts") -> DataFrame:
    """The k longest vectors of each scan."""
    w = Window.partitionBy(by).orderBy(F.desc("norm"), "entries")
    return points.withColumn("rank", F.row_number().over(w)).where(F.col("rank") <= k)
