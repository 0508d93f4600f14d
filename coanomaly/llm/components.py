"""Connected components of a link table, by label propagation with pointer jumping."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import cut_lineage


def connected_components(links: DataFrame, most_rounds: int = 200) -> DataFrame:
    """(id, component) for every id in ``links`` (a, b): the smallest id that links lead to.

    Each round takes the least label among neighbours, and then the label of that label, so long chains shorten fast.
    Only two numbers reach the driver in a round. Links to one hub meet in partial aggregates and in joins that can be
    split.
    """
    both = cut_lineage(links.select("a", "b").where("a <> b").union(links.select(F.col("b"), F.col("a")).where("a <> b")).distinct())
    labels = cut_lineage(both.groupBy(F.col("a").alias("id")).agg(F.least(F.min("b"), F.first("a")).alias("component")))
    for _ in range(most_rounds):
        near = both.join(labels.withColumnRenamed("id", "b"), "b").groupBy(F.col("a").alias("id")).agg(F.min("component").alias("near"))
        now = labels.join(near, "id").select("id", F.least("component", "near").alias("component"), F.col("component").alias("old"))
        jump = now.select(F.col("id").alias("component"), F.col("component").alias("further"))
        now = now.join(jump, "component").select("id", F.least("component", "further").alias("component"), "old")
        now = cut_lineage(now)
        changed = now.where("component <> old").limit(1).count()
        labels = now.drop("old")
        if not changed:
            return labels
    raise RuntimeError("components didn't settle")
