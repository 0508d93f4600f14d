"""Skylines of degree vectors."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def undominated(points: np.ndarray, dominance: str = "strict") -> np.ndarray:
    """Mask of the points that none of the others dominates: larger in every dimension, or (pareto) nowhere smaller and
    somewhere larger. Points go by falling sum, so only kept points can dominate a later one."""
    n = len(points)
    keep = np.zeros(n, bool)
    left = np.lexsort([*points.T[::-1], -points.sum(1)]) if n else np.zeros(0, int)
    while len(left):
        # the first one left is kept, and what it beats goes at once
        p, rest = points[left[0]], points[left]
        keep[left[0]] = True
        beaten = (p > rest).all(1) if dominance == "strict" else (p >= rest).all(1) & (p > rest).any(1)
        same = (p == rest).all(1)
        keep[left[same]] = True
        left = left[~(beaten | same)]
    return keep


def dominated_by(points: np.ndarray, sky: np.ndarray, dominance: str = "strict") -> np.ndarray:
    """Mask of the points that some point of ``sky`` dominates."""
    out = np.zeros(len(points), bool)
    for s in sky:
        out |= (s > points).all(1) if dominance == "strict" else (s >= points).all(1) & (s > points).any(1)
    return out


def batch(df: DataFrame, od: str = "od", by: str = "scan_ts", dominance: str = "strict") -> DataFrame:
    """Rows of each ``by`` group whose vector ``od`` isn't dominated.

    Local skylines first, in each partition; only these meet, by group.
    """
    schema, columns = df.schema, df.columns

    def reduce(rows: pd.DataFrame) -> pd.DataFrame:
        return rows[undominated(np.array(rows[od].tolist(), float), dominance)] if len(rows) else rows

    def local(frames):
        kept = None
        for rows in frames:
            rows = rows if kept is None else pd.concat([kept, rows])
            kept = pd.concat([reduce(g) for _, g in rows.groupby(by, dropna=False)]) if len(rows) else rows
        if kept is not None:
            yield kept[columns]

    return df.mapInPandas(local, schema).groupBy(by).applyInPandas(reduce, schema)


def merge(sky: DataFrame, points: DataFrame, **options) -> DataFrame:
    """Insert and evict: the skyline of a skyline and new points. Repeating a batch changes nothing once duplicates go."""
    return batch(sky.unionByName(points).dropDuplicates([c for c in sky.columns if c != options.get("od", "od")]), **options)


def anti_join(df: DataFrame, dims: list[str], key: str, dominance: str = "strict") -> DataFrame:
    """The declarative form, for small inputs: no other row dominates."""
    a, b = df.alias("a"), df.select(*dims).alias("b")
    greater = [F.col(f"b.{d}") > F.col(f"a.{d}") for d in dims]
    if dominance == "strict":
        beats = greater[0]
        for g in greater[1:]:
            beats = beats & g
    else:
        beats, some = F.lit(True), F.lit(False)
        for d, g in zip(dims, greater, strict=True):
            beats, some = beats & (F.col(f"b.{d}") >= F.col(f"a.{d}")), some | g
        beats = beats & some
    return a.join(b, beats, "left_anti")
