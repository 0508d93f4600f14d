"""Joins that Spark lacks."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def asof(left: DataFrame, right: DataFrame, key: str, at: str) -> DataFrame:
    """Each left row with the greatest right ``at`` that isn't greater, of the same key, as ``match``.

    Both sides go through one sort by key and place; a running maximum carries the last right place forward.
    """
    both = left.withColumn("_mark", F.lit(None).cast("long")).withColumn("_left", F.lit(1))
    marks = right.select(key, at).withColumn("_mark", F.col(at).cast("long")).withColumn("_left", F.lit(0))
    w = Window.partitionBy(key).orderBy(at, "_left").rowsBetween(Window.unboundedPreceding, 0)
    rows = both.unionByName(marks, allowMissingColumns=True).withColumn("match", F.max("_mark").over(w))
    return rows.where("_left = 1").drop("_left", "_mark")


def overlaps(spans: DataFrame, points: DataFrame, key: str, at: str, start: str, end: str, width: int) -> DataFrame:
    """Points inside spans of the same key (ends included): both are cut into cells of ``width``, met by equality, and checked."""
    cells = spans.withColumn("_cell", F.explode(F.sequence(F.floor(F.col(start) / width), F.floor(F.col(end) / width))))
    inside = F.col(at).between(F.col(start), F.col(end))
    return points.withColumn("_cell", F.floor(F.col(at) / width)).join(cells, [key, "_cell"]).where(inside).drop("_cell")
