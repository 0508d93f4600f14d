"""Words of regions: categories or flows by time of day, and the packed form that the samplers read."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators.entries import day_class


def category_by_interval(instances: DataFrame, categories: list[str], n_intervals: int = 6, word_set: str = "C") -> DataFrame:
    """Word = interval of the day x category: counts over all days."""
    second = F.pmod(F.unix_seconds("ts"), F.lit(86400))
    interval = F.floor(second / (86400 // n_intervals)).cast("int")
    number = F.array_position(F.array(*map(F.lit, categories)), F.col("category")).cast("int") - 1
    rows = instances.where(F.col("category").isin(categories)).withColumn("word_id", interval * len(categories) + number)
    return rows.groupBy(F.col("region_id").alias("doc_id"), F.lit(word_set).alias("word_set"), "word_id").agg(F.sum("weight").alias("n"))


def flow_by_halfhour(instances: DataFrame, props: list[str], days: int | None = None, word_set: str = "A") -> DataFrame:
    """Word = property x half hour of the day: sums, or the mean of a day (real numbers) where ``days`` is given."""
    half = F.floor(F.pmod(F.unix_seconds("ts"), F.lit(86400)) / 1800).cast("int")
    number = F.array_position(F.array(*map(F.lit, props)), F.col("prop")).cast("int") - 1
    rows = instances.where(F.col("prop").isin(props)).withColumn("word_id", number * 48 + half)
    total = F.sum("weight") / F.lit(float(days or 1))
    return rows.groupBy(F.col("region_id").alias("doc_id"), F.lit(word_set).alias("word_set"), "word_id").agg(total.alias("n"))


def of_class(instances: DataFrame, wanted: str, width_s: int = 7200) -> DataFrame:
    """Instances of weekdays or weekends, for a model of each."""
    slot = F.floor(F.unix_seconds("ts") / width_s)
    return instances.where(day_class(slot, 86400 // width_s) == wanted)


def text_words(docs: DataFrame, n_tokens: int = 5000, n_grams: int = 2000) -> DataFrame:
    """Cells of documents: hashed tokens and hashed character trigrams as two word sets."""
    low = F.lower(F.coalesce("text", F.lit("")))
    tokens = docs.select(F.col("doc_id"), F.lit("tok").alias("word_set"), F.explode(F.split(F.trim(low), r"\s+")).alias("t")).where("t <> ''")
    # characters once, then joined to their neighbours: nothing outside is named in the lambdas, so nothing is evaluated again
    chars = docs.select("doc_id", F.split(low, "").alias("c")).where(F.size("c") >= 3)
    join = lambda x, y: F.concat(x, y)
    rest = lambda k: F.slice("c", k + 1, F.size("c") - k)
    grams = chars.select("doc_id", F.lit("tri").alias("word_set"), F.explode(F.zip_with(F.zip_with("c", rest(1), join), rest(2), join)).alias("t")).where("t is not null")
    size = F.when(F.col("word_set") == "tok", n_tokens).otherwise(n_grams)
    both = tokens.unionByName(grams).withColumn("word_id", F.pmod(F.crc32(F.col("t").cast("binary")), size).cast("int"))
    return both.groupBy("doc_id", "word_set", "word_id").agg(F.count("*").cast("double").alias("n"))


def standardised(wide: DataFrame, key: str, columns: list[str]) -> DataFrame:
    """Features as (key, features): intercept first, then columns less their mean by their deviation (0 if constant)."""
    moments = wide.agg(*[F.avg(c).alias(f"m_{c}") for c in columns], *[F.stddev_pop(c).alias(f"s_{c}") for c in columns])
    z = [F.coalesce(F.try_divide(F.col(c) - F.col(f"m_{c}"), F.col(f"s_{c}")), F.lit(0.0)) for c in columns]
    return wide.crossJoin(F.broadcast(moments)).select(key, F.array(F.lit(1.0), *z).alias("features"))


def pack(cells: DataFrame, features: DataFrame, word_sets: list[str]) -> DataFrame:
    """One row for each document: word sets, words and counts as parallel arrays (at most one item for each word), features."""
    number = F.array_position(F.array(*map(F.lit, word_sets)), F.col("word_set")).cast("int") - 1
    item = F.struct(number.alias("s"), F.col("word_id").alias("w"), F.col("n").cast("double").alias("n"))
    docs = cells.where("n > 0").groupBy("doc_id").agg(F.sort_array(F.collect_list(item)).alias("cells"))
    parts = [F.col(f"cells.{f}").alias(f) for f in ("s", "w", "n")]
    return docs.select("doc_id", *parts).join(features.select("doc_id", "features"), "doc_id")
