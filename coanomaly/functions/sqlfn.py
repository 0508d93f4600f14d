"""SQL surface: scalar and table functions to register in a session."""

from __future__ import annotations

import math

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.functions import udtf

from ..operators.discs import turn_disc
from .numerics import chi2_cdf_np, digamma_np, gammaln_np


@F.pandas_udf(T.DoubleType())
def chi2_degree(stat: pd.Series, df: pd.Series) -> pd.Series:
    """Degree of a statistic for its degrees of freedom."""
    out = np.zeros(len(stat))
    for d in df.unique():
        own = (df == d).to_numpy()
        out[own] = chi2_cdf_np(stat[own].to_numpy(float), int(d))
    return pd.Series(out)


@F.pandas_udf(T.DoubleType())
def ln_gamma(x: pd.Series) -> pd.Series:
    return pd.Series(gammaln_np(x.to_numpy(float)))


@F.pandas_udf(T.DoubleType())
def digamma(x: pd.Series) -> pd.Series:
    return pd.Series(digamma_np(x.to_numpy(float)))


@F.pandas_udf(T.DoubleType())
def poisson_stat(sx: pd.Series, slam: pd.Series) -> pd.Series:
    x, lam = sx.to_numpy(float), np.maximum(slam.to_numpy(float), 1e-3)
    return pd.Series(np.maximum(2 * (np.where(x > 0, x * np.log(np.where(x > 0, x, 1) / lam), 0) - x + lam), 0))


@F.pandas_udf(T.DoubleType())
def rms(degree: pd.Series) -> float:
    """Aggregate: root mean square."""
    return float(np.sqrt((degree.to_numpy(float) ** 2).mean()))


@udtf(returnType=T.StructType([T.StructField("mask", T.LongType()), T.StructField("items", T.ArrayType(T.LongType()))]))
class EntrySubsets:
    """All non-empty subsets of n numbered entries."""

    def eval(self, n: int):
        if n > 16:
            raise ValueError("more than 16 entries")
        for mask in range(1, 1 << n):
            yield mask, [i for i in range(n) if mask >> i & 1]


@udtf(returnType=T.StructType([T.StructField("members", T.ArrayType(T.LongType()))]))
class DiscSets:
    """Sets around one anchor: its id, the neighbours' ids and offsets, the disc's diameter."""

    def eval(self, anchor: int, ids: list, dx: list, dy: list, delta: float):
        dist = [math.hypot(x, y) for x, y in zip(dx, dy, strict=True)]
        halves = [math.pi if d == 0 else math.acos(min(1.0, d / delta)) for d in dist]
        for members in turn_disc(anchor, ids, [math.atan2(y, x) for x, y in zip(dx, dy, strict=True)], halves):
            yield (members,)


def register(spark: SparkSession) -> None:
    """chi2_degree, ln_gamma, digamma, poisson_stat, rms; entry_subsets, disc_sets_of."""
    for f in (chi2_degree, ln_gamma, digamma, poisson_stat, rms):
        spark.udf.register(f.__name__, f)
    spark.udtf.register("entry_subsets", EntrySubsets)
    spark.udtf.register("disc_sets_of", DiscSets)
