"""The whole method: what is learnt offline, and what a scan does with it.

Offline, every few months or days: topic model, rates by region and time of day, region sets; each is a versioned table.
Online, every hour: project the last slots, score, scan, judge against the archive, append to it.
"""

from __future__ import annotations

from dataclasses import replace

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators import discs, distributions, entries, verdict
from ..sources import io
from ..spec import ScanConfig
from ..topics import model, words
from . import scan


def slot_shares(fitted: model.TopicModel, word_set: str, categories: list[str], per_day: int = 12, intervals: int = 6) -> DataFrame:
    """(region_id, source, slot_of_day, category, share): topic shares within each interval, for each slot that lies in it."""
    shares = model.interval_shares(model.shares(fitted, word_set), len(categories))
    name = F.element_at(F.array(*map(F.lit, categories)), F.col("category").cast("int") + 1)
    width = per_day // intervals
    slots = F.sequence((F.col("interval") * width).cast("int"), ((F.col("interval") + 1) * width - 1).cast("int"))
    return shares.select(F.col("doc_id").alias("region_id"), F.lit(word_set).alias("source"), F.explode(slots).alias("slot_of_day"), name.alias("category"), "share")


def fit(spark: SparkSession, root: str, version: int, config: ScanConfig, regions: DataFrame, entry_rows: DataFrame, first: int, last: int,
        instances: DataFrame | None = None, features: DataFrame | None = None, sparse: str | None = None, dense: str | None = None, topics: int = 10, rounds: int = 20) -> None:
    """Write the distributions and region sets of one version, each source by its family (stated, or found in the history;
    ``sparse`` is zero-inflated unless it states another). With instances and features, the sparse source's rates are spread
    by topics, else by smoothed counts. Running it again for a version gives the same tables."""
    per_day = config.slots_per_day
    by_name = {s.name: s for s in config.sources}
    n_keys = regions.count() * per_day
    families = distributions.families_of(entries.stats(entry_rows, first, last, per_day), config.sources, n_keys)
    if sparse and by_name[sparse].family is None:
        families[sparse] = "zip"
    shares = None
    if sparse and instances is not None and features is not None:
        spec, intervals = by_name[sparse], 6
        cells = words.category_by_interval(instances.where(F.col("source") == sparse), list(spec.categories), intervals, sparse)
        sets, sizes = [sparse], [intervals * len(spec.categories)]
        if dense:
            cells = cells.unionByName(words.flow_by_halfhour(instances.where(F.col("source") == dense), list(by_name[dense].props), word_set=dense))
            sets, sizes = [sparse, dense], [*sizes, 48 * len(by_name[dense].props)]
        fitted = model.fit(words.pack(cells, features.withColumnRenamed("region_id", "doc_id"), sets), sets, sizes, k=topics, rounds=rounds, sampler="cell")
        shares = slot_shares(fitted, sparse, list(spec.categories), per_day, intervals)
        others = [s for s in config.sources if s.name != sparse and families[s.name] == "zip" and len(s.categories) > 1]
        if others:
            counted = distributions.count_shares(entry_rows.where(F.col("slot").between(first, last)), others).drop("prop")
            counted = counted.withColumn("slot_of_day", F.explode(F.sequence(F.lit(0), F.lit(per_day - 1))))
            shares = shares.unionByName(counted)
    learnt = distributions.learn(entry_rows, config.sources, families, first, last, per_day, shares)
    io.write_model(learnt, root, "rates", version)
    io.write_model(discs.disc_sets(regions, config.delta_d), root, "disc_sets", version)
    io.write_model(regions, root, "regions", version)


def detect(spark: SparkSession, root: str, config: ScanConfig, entry_rows: DataFrame, scans: list[int], archive: str | None = None, at_most: int | None = None, q: float = 0.9) -> DataFrame:
    """Judged skylines of the scans that end with the given slots. ``archive``: folder that is read first, then appended to."""
    rates, sets, regions = (io.latest(spark, root, name, at_most) for name in ("rates", "disc_sets", "regions"))
    keys = spark.createDataFrame([(s.name, p, c) for s in config.sources for p in s.props for c in s.categories], "source string, prop string, category string")
    w = config.window_slots
    dense = entries.densify(entry_rows, regions, min(scans) - w + 1, max(scans), keys).withColumn("slot_of_day", entries.slot_of_day(F.col("slot"), config.slots_per_day))
    found = {r["source"]: r["family"] for r in rates.select("source", "family").distinct().collect()}  # one row a source
    families = {s.name: found.get(s.name) or s.family or "poisson" for s in config.sources}
    config = replace(config, sources=tuple(replace(s, family=families[s.name]) for s in config.sources))
    scored = distributions.score(dense, rates.drop("version"), families, config.floor)
    of = F.filter(F.array(*[F.lit(s).cast("long") for s in scans]), lambda s: (F.col("slot") <= s) & (F.col("slot") > s - w))
    scored = scored.withColumn("scan_ts", F.explode(of))
    sky, _ = scan.run(scan.seed(scan.entry_evidence(scored, config), sets.drop("version"), config), config)
    sky = sky.withColumn("slot_of_day", entries.slot_of_day(F.col("scan_ts"), config.slots_per_day))
    if archive is None:
        return verdict.norm(sky, c=float(np.sqrt(len(config.sources))) * 0.8)
    try:
        past = io.checkpoint(spark.read.parquet(archive).select("scan_ts", "od"))
        judged = verdict.norm(sky, past, q=q)
    except Exception as e:  # the first scan has no archive yet
        if "PATH_NOT_FOUND" not in str(e) and "UNABLE_TO_INFER_SCHEMA" not in str(e):
            raise
        judged = verdict.norm(sky, c=float(np.sqrt(len(config.sources))) * 0.8)
    judged = io.checkpoint(judged)
    io.append_archive(judged.select("slot_of_day", "scan_ts", "od"), archive)
    return judged
