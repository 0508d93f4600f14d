"""Assigning places to regions, and the lattices that stand in for a city map."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def assign_by_key(df: DataFrame, lookup: DataFrame, on: str, max_broadcast: int = 1_000_000) -> DataFrame:
    """Region of a place key by an equi-join; the lookup is broadcast only when its counted rows allow it."""
    small = lookup.count() <= max_broadcast
    return df.join(F.broadcast(lookup) if small else lookup, on)


def assign_by_grid(df: DataFrame, x: str, y: str, cell: float, width: int = 1 << 20) -> DataFrame:
    """Region of a coordinate: the cell of a uniform grid, a projection without a shuffle."""
    cx, cy = F.floor(F.col(x) / cell), F.floor(F.col(y) / cell)
    return df.withColumn("region_id", (cy * width + cx).cast("long"))


def assign_by_polygon(df: DataFrame, polygons: DataFrame, cell: float, x: str = "x", y: str = "y") -> DataFrame:
    """Region of a coordinate by polygons (region_id, ring: array<struct<x,y>>).

    Polygons are spread over the grid cells that their boxes touch, points meet them by cell, and a crossing count
    decides. A point on no polygon is left out; on a shared border the half-open rule gives one region.
    """
    edges = F.transform(F.sequence(F.lit(0), F.size("ring") - 1), lambda i: F.struct(F.get("ring", i).alias("a"), F.get("ring", F.pmod(i + 1, F.size("ring")).cast("int")).alias("b")))
    bound = lambda f, axis: F.floor(f(F.transform("ring", lambda p: p[axis])) / cell).cast("int")
    boxes = polygons.select(
        "region_id", edges.alias("edges"),
        F.explode(F.sequence(bound(F.array_min, "x"), bound(F.array_max, "x"))).alias("gx"),
        F.sequence(bound(F.array_min, "y"), bound(F.array_max, "y")).alias("ys"),
    ).select("region_id", "edges", "gx", F.explode("ys").alias("gy"))
    points = df.withColumn("gx", F.floor(F.col(x) / cell).cast("int")).withColumn("gy", F.floor(F.col(y) / cell).cast("int"))
    px, py = F.col(x), F.col(y)

    def crosses(e: Column) -> Column:
        straddles = (e.a.y > py) != (e.b.y > py)
        at = e.a.x + (py - e.a.y) / F.when(e.b.y == e.a.y, F.lit(1.0)).otherwise(e.b.y - e.a.y) * (e.b.x - e.a.x)
        return straddles & (px < at)

    inside = F.size(F.filter("edges", crosses)) % 2 == 1
    return points.join(boxes, ["gx", "gy"]).where(inside).drop("gx", "gy", "edges")


def lattice(keys: DataFrame, key: str, width: int, spacing: float = 250.0) -> DataFrame:
    """Regions on a lattice by key, moved a little so that no four centres lie on a circle."""
    n = F.col(key).cast("long")
    cx = (n % width) * spacing + ((n * 37) % 11 - 5) * 3.0
    cy = F.floor(n / width) * spacing + ((n * 53) % 13 - 6) * 3.0
    return keys.select(n.alias("region_id"), cx.cast("double").alias("cx"), cy.cast("double").alias("cy"))
