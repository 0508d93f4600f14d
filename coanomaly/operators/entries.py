"""Entries: counts of instances for each region, slot, source, property and category, and their statistics."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

KEY = ["source", "prop", "category"]


def slot_of(ts: Column, width_s: int) -> Column:
    """Slot number of a timestamp: whole widths since the epoch."""
    return F.floor(F.unix_seconds(ts.cast("timestamp")) / width_s).cast("long")


def slot_of_day(slot: Column, per_day: int = 12) -> Column:
    return (slot % per_day).cast("int")


def day_class(slot: Column, per_day: int = 12) -> Column:
    """weekday or weekend; day 0 of the epoch was a Thursday."""
    dow = (F.floor(slot / per_day) + 4) % 7
    return F.when(dow.isin(0, 6), "weekend").otherwise("weekday")


def project(instances: DataFrame, width_s: int = 7200) -> DataFrame:
    """Entries of instances (region_id, ts, source, prop, category, weight): one aggregation with partial sums."""
    slotted = instances.withColumn("slot", slot_of(F.col("ts"), width_s))
    return slotted.groupBy("region_id", "slot", *KEY).agg(F.sum("weight").alias("x"))


def densify(entries: DataFrame, regions: DataFrame, first: int, last: int, keys: DataFrame) -> DataFrame:
    """Entries with explicit zeros for each region and slot in [first, last] and each listed source key.

    The frame is regions x slots x keys by construction; only for windows of a scan, never for a history.
    """
    frame = regions.select("region_id", F.explode(F.sequence(F.lit(first).cast("long"), F.lit(last).cast("long"))).alias("slot"))
    frame = frame.crossJoin(F.broadcast(keys.select(*KEY)))
    inside = entries.where(F.col("slot").between(first, last))
    return frame.join(inside, ["region_id", "slot", *KEY], "left").withColumn("x", F.coalesce("x", F.lit(0.0)))


def slots_in(first: int, last: int, per_day: int, period: list[str]) -> dict[tuple, int]:
    """How many slots of [first, last] fall on each time of day (and day class): arithmetic, no data."""
    out: dict[tuple, int] = {}
    for slot in range(first, last + 1):
        day = (slot // per_day + 4) % 7
        parts = {"slot_of_day": slot % per_day, "day_class": "weekend" if day in (0, 6) else "weekday"}
        key = tuple(parts[p] for p in period)
        out[key] = out.get(key, 0) + 1
    return out


def with_total(df: DataFrame, first: int, last: int, per_day: int, period: list[str]) -> DataFrame:
    """Adds n_total, the number of slots behind a key, as an expression."""
    counts = slots_in(first, last, per_day, period)
    if not period:
        return df.withColumn("n_total", F.lit(counts.get((), 0)).cast("long"))
    key = F.concat_ws("|", *[F.col(p).cast("string") for p in period])
    table = F.create_map(*[x for k, v in counts.items() for x in (F.lit("|".join(map(str, k))), F.lit(v))])
    return df.withColumn("n_total", F.coalesce(F.element_at(table, key), F.lit(0)).cast("long"))


def stats(entries: DataFrame, first: int, last: int, per_day: int = 12, period: tuple[str, ...] = ("slot_of_day",)) -> DataFrame:
    """n_total, n_zero, sx, sxx of each region, time of day and source key over the history [first, last].

    Zeros stay implicit: their number is the slots behind the key less the entries seen, so nothing is densified. The
    sums add up over date partitions, so a history grows by merging increments (``merge_stats``).
    """
    period = list(period)
    seen = entries.where(F.col("slot").between(first, last)).where("x <> 0")
    if "slot_of_day" in period:
        seen = seen.withColumn("slot_of_day", slot_of_day(F.col("slot"), per_day))
    if "day_class" in period:
        seen = seen.withColumn("day_class", day_class(F.col("slot"), per_day))
    out = seen.groupBy("region_id", *period, *KEY).agg(F.count("*").alias("n_pos"), F.sum("x").alias("sx"), F.sum(F.col("x") * F.col("x")).alias("sxx"))
    out = with_total(out, first, last, per_day, period)
    return out.withColumn("n_zero", F.col("n_total") - F.col("n_pos")).drop("n_pos")


def merge_stats(parts: DataFrame, first: int, last: int, per_day: int = 12, period: tuple[str, ...] = ("slot_of_day",)) -> DataFrame:
    """Statistics of a union of disjoint histories that make up [first, last]. A key that a part never saw was zero there."""
    positive = F.sum(F.col("n_total") - F.col("n_zero")).alias("n_pos")
    out = parts.groupBy("region_id", *period, *KEY).agg(positive, F.sum("sx").alias("sx"), F.sum("sxx").alias("sxx"))
    out = with_total(out, first, last, per_day, list(period))
    return out.withColumn("n_zero", F.col("n_total") - F.col("n_pos")).drop("n_pos")


def trailing(entries: DataFrame, slots: int) -> DataFrame:
    """Sum, count and mean of the previous ``slots`` slots of the same region and key, by a range window."""
    w = Window.partitionBy("region_id", *KEY).orderBy("slot").rangeBetween(-slots, -1)
    return entries.withColumn("prev_sum", F.coalesce(F.sum("x").over(w), F.lit(0.0))).withColumn("prev_n", F.count("x").over(w))
