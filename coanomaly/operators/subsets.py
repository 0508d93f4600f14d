"""Combinations of entries, as bit masks over a sorted list."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def enumerate_masks(df: DataFrame, n: str, max_entries: int = 16) -> DataFrame:
    """A row for each non-empty subset of n entries; raises beyond ``max_entries``, as 2^n rows would follow."""
    guard = F.when(F.col(n) > max_entries, F.raise_error(F.lit(f"more than {max_entries} entries: use the levelwise scan"))).otherwise(F.call_function("shiftleft", F.lit(1).cast("long"), F.col(n).cast("int")) - 1)
    return df.withColumn("mask", F.explode(F.sequence(F.lit(1).cast("long"), guard.cast("long"))))


def members_of(items: Column | str, mask: Column | str) -> Column:
    """The items whose bit is set."""
    items = F.col(items) if isinstance(items, str) else items
    mask = F.col(mask) if isinstance(mask, str) else mask
    return F.filter(items, lambda _, i: F.getbit(mask, i) == 1)


def satisfies(entries: Column, delta_d: float, delta_t: int, span: str = "extent") -> Column:
    """Whether all entries (structs with cx, cy, slot) are pairwise within delta_d and the slots within delta_t slots.

    ``extent``: the whole span of the slots, their own length included; ``start``: the difference of their starts.
    """
    near = F.forall(entries, lambda a: F.forall(entries, lambda b: (a.cx - b.cx) * (a.cx - b.cx) + (a.cy - b.cy) * (a.cy - b.cy) <= delta_d * delta_d))
    slots = F.transform(entries, lambda e: e.slot)
    length = F.array_max(slots) - F.array_min(slots) + (1 if span == "extent" else 0)
    return near & (length <= delta_t)
