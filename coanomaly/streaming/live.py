"""Live counts and scans with Structured Streaming."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def hourly_counts(instances: DataFrame, lateness: str = "2 hours", width: str = "1 hour", unique: str | None = None) -> DataFrame:
    """Counts by hour, region, source, property and category of a stream of instances.

    State is one row for each open hour and key. With ``unique`` (an id column) repeated deliveries within the lateness
    count once. Rows later than the lateness are dropped by the watermark.
    """
    rows = instances.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", lateness)
    if unique:
        rows = rows.dropDuplicatesWithinWatermark([unique])
    out = rows.groupBy(F.window("ts", width).alias("w"), "region_id", "source", "prop", "category").agg(F.sum("weight").alias("x"))
    return out.select(F.floor(F.unix_seconds("w.start") / 3600).cast("long").alias("hour"), "region_id", "source", "prop", "category", "x")


def slots_ending_at(hours: DataFrame, scan_hour: int, width_hours: int = 2, n_slots: int = 5) -> DataFrame:
    """The last ``n_slots`` slots before ``scan_hour`` from hourly counts: slots are anchored at the scan, so scans at odd hours work."""
    back = F.floor((F.lit(scan_hour) - 1 - F.col("hour")) / width_hours)
    inside = hours.where(F.col("hour").between(scan_hour - width_hours * n_slots, scan_hour - 1))
    slot = (F.lit(scan_hour // width_hours) - 1 - back).cast("long")
    return inside.withColumn("slot", slot).groupBy("region_id", "slot", "source", "prop", "category").agg(F.sum("x").alias("x"))


def sliding_counts(instances: DataFrame, lateness: str = "2 hours", length: str = "10 hours", step: str = "1 hour") -> DataFrame:
    """Totals of sliding windows, the other way to feed hourly scans; state is ten times that of ``hourly_counts``."""
    rows = instances.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", lateness)
    return rows.groupBy(F.window("ts", length, step).alias("w"), "region_id", "source").agg(F.sum("weight").alias("x"))


def flag_sessions(flagged: DataFrame, lateness: str = "2 hours", gap: str = "4 hours") -> DataFrame:
    """Flagged (region_id, ts) merged into sessions, one for each event of a region."""
    rows = flagged.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", lateness)
    out = rows.groupBy("region_id", F.session_window("ts", gap).alias("s")).agg(F.count("*").alias("n"))
    return out.select("region_id", F.col("s.start").alias("start_ts"), F.col("s.end").alias("end_ts"), "n")


def scan_query(counts: DataFrame, checkpoint_dir: str, judge, once: bool = True):
    """Start a query that hands each micro-batch of finished hours to ``judge(batch, batch_id)``.

    ``judge`` writes by batch id, so a repeated batch overwrites itself and the result is exactly once.
    """
    writer = counts.writeStream.outputMode("append").option("checkpointLocation", checkpoint_dir).foreachBatch(judge)
    return writer.trigger(availableNow=True).start() if once else writer.trigger(processingTime="1 minute").start()
