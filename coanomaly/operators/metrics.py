"""Accuracy and cost measures."""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def kl(truth: DataFrame, estimate: DataFrame, by: list[str], on: list[str], eps: float = 1e-9) -> DataFrame:
    """Divergence of the estimate from the truth over the keys ``on`` (column share), for each ``by``."""
    est = estimate.select(*by, *on, F.col("share").alias("q"))
    p, q = F.greatest("p", F.lit(eps)), F.greatest(F.coalesce("q", F.lit(0.0)), F.lit(eps))
    joined = truth.select(*by, *on, F.col("share").alias("p")).join(est, [*by, *on], "left")
    return joined.groupBy(*by).agg(F.sum(F.when(F.col("p") > 0, F.col("p") * F.ln(p / q)).otherwise(F.lit(0.0))).alias("kl"))


def per_day(flagged: DataFrame, days: int, slots_per_day: int = 12, slot: str = "slot") -> DataFrame:
    """Anomalies a day over all scanned days, empty ones included."""
    return flagged.agg(F.count("*").alias("n"), F.count_distinct(F.floor(F.col(slot) / slots_per_day)).alias("days_with"), (F.count("*") / F.lit(days)).alias("per_day"))


def hits(flagged: DataFrame, truth: DataFrame) -> DataFrame:
    """(event_id, n, first_slot) of events that some flagged (region_id, slot) overlaps in space and time."""
    t = truth.select("event_id", "region_id", "start_slot", "end_slot")
    met = flagged.select("region_id", "slot").join(t, "region_id").where(F.col("slot").between(F.col("start_slot"), F.col("end_slot")))
    return met.groupBy("event_id").agg(F.count("*").alias("n"), F.min("slot").alias("first_slot"))


def recall_precision(flagged: DataFrame, truth: DataFrame, events: int) -> DataFrame:
    """Events hit, recall, and the share of flagged entries that hit some event (a proxy, as truth is incomplete)."""
    t = truth.select("region_id", "start_slot", "end_slot", "event_id")
    on = (F.col("f.region_id") == F.col("t.region_id")) & F.col("f.slot").between(F.col("t.start_slot"), F.col("t.end_slot"))
    met = flagged.select("region_id", "slot").alias("f").join(t.alias("t"), on, "left")
    per = met.groupBy("f.region_id", "f.slot").agg(F.count("t.event_id").alias("n"), F.collect_set("t.event_id").alias("events"))
    hit = F.size(F.array_distinct(F.flatten(F.collect_list("events"))))
    out = per.agg(F.count("*").alias("flagged"), F.count_if(F.col("n") > 0).alias("hitting"), hit.alias("events_hit"))
    return out.withColumn("recall", F.col("events_hit") / F.lit(events)).withColumn("precision", F.try_divide("hitting", "flagged"))


def lead_slots(flagged: DataFrame, truth: DataFrame) -> DataFrame:
    """Slots from an event's start to its first hit."""
    start = truth.groupBy("event_id").agg(F.min("start_slot").alias("start_slot"))
    return hits(flagged, truth).join(start, "event_id").select("event_id", (F.col("first_slot") - F.col("start_slot")).alias("lead"))


def degree_table(degrees: DataFrame) -> DataFrame:
    """Root mean square of degrees for each level of region, slot, source and property, by grouping sets."""
    rms = F.sqrt(F.avg(F.col("degree") * F.col("degree"))).alias("degree")
    return degrees.rollup("source", "region_id", "slot").agg(rms, F.grouping_id().cast("int").alias("level"))


def describe_sources(instances: DataFrame) -> DataFrame:
    return instances.groupBy("source").agg(F.count("*").alias("instances"), F.count_distinct("prop", "category").alias("kinds"), F.count_distinct("region_id").alias("regions"), F.sum("weight").alias("total"))


def sessions(flagged: DataFrame, gap: int = 1) -> DataFrame:
    """Flagged slots of a region merged into runs: gaps of more than ``gap`` slots start a new one."""
    w = Window.partitionBy("region_id").orderBy("slot")
    new = (F.col("slot") - F.lag("slot").over(w) > gap) | F.lag("slot").over(w).isNull()
    run = flagged.select("region_id", "slot").distinct().withColumn("run", F.sum(new.cast("int")).over(w))
    return run.groupBy("region_id", "run").agg(F.min("slot").alias("start_slot"), F.max("slot").alias("end_slot"), F.count("*").alias("n")).drop("run")


def pruned_share(scored: int, all_candidates: int) -> float:
    """Share of candidates that a pruned scan never scored."""
    return 1 - scored / all_candidates if all_candidates else 0.0


def skyline_recall(found: DataFrame, brute: DataFrame, on: list[str]) -> DataFrame:
    """Share of the exact skyline that a lossy scan kept."""
    kept = brute.select(*on).distinct().join(found.select(*on).distinct().withColumn("kept", F.lit(1)), on, "left")
    return kept.agg(F.count("*").alias("n"), F.count("kept").alias("kept"), (F.count("kept") / F.count("*")).alias("recall"))


def timed(action: Callable[[], object]) -> tuple[object, float]:
    start = time.perf_counter()
    out = action()
    return out, time.perf_counter() - start
