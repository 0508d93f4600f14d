"""Reading and writing: given tables, user instances, models, archives, streams."""

from __future__ import annotations

import os
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

INSTANCE_SCHEMA = "source string, prop string, category string, region_id long, ts timestamp, weight double"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir.rstrip('/')}/{name}.parquet")


def read_instances(spark: SparkSession, path: str, fmt: str = "parquet", **options) -> DataFrame:
    """User instances (place already a region key): Parquet, CSV, JSON, ORC; text formats by the fixed schema."""
    reader = spark.read.options(**options)
    return reader.parquet(path) if fmt == "parquet" else reader.schema(INSTANCE_SCHEMA).format(fmt).load(path)


def read_instance_stream(spark: SparkSession, path: str, fmt: str = "parquet", files_per_trigger: int = 100) -> DataFrame:
    return spark.readStream.schema(INSTANCE_SCHEMA).option("maxFilesPerTrigger", files_per_trigger).format(fmt).load(path)


def read_kafka(spark: SparkSession, servers: str, topic: str) -> DataFrame:
    """Instances as JSON in a topic's values; needs the Kafka package on the cluster."""
    raw = spark.readStream.format("kafka").option("kafka.bootstrap.servers", servers).option("subscribe", topic).load()
    return raw.select(F.from_json(F.col("value").cast("string"), INSTANCE_SCHEMA).alias("v")).select("v.*")


def write_model(df: DataFrame, root: str, name: str, version: int) -> None:
    """One version of a model table; a version is written once and read by ``latest``."""
    df.write.mode("overwrite").parquet(f"{root}/{name}/version={version}")


def latest(spark: SparkSession, root: str, name: str, at_most: int | None = None) -> DataFrame:
    """The newest version, or the newest that isn't newer than ``at_most``. Only the chosen partition is read."""
    df = spark.read.parquet(f"{root}/{name}")
    known = df.select("version").distinct()
    if at_most is not None:
        known = known.where(F.col("version") <= at_most)
    chosen = known.agg(F.max("version")).first()[0]
    return df.where(F.col("version") == chosen)


def append_archive(points: DataFrame, path: str) -> None:
    """Skyline points (slot_of_day, scan_ts, od), one folder for each time of day."""
    points.write.mode("append").partitionBy("slot_of_day").parquet(path)


def _local_folder(spark: SparkSession, prefix: str) -> str:
    """A folder of this machine for a session in local mode; a cluster must name a shared one."""
    if not spark.sparkContext.master.startswith("local"):
        raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
    return tempfile.mkdtemp(prefix=prefix, dir=os.environ.get("TMPDIR", "/tmp"))


def shared_folder(spark: SparkSession, name: str) -> str:
    """A new folder below the one that the cluster shares."""
    root = spark.sparkContext.getConf().get("spark.checkpoint.dir") or _local_folder(spark, "shared-")
    return f"{root.rstrip('/')}/{name}-{uuid.uuid4().hex}"


def checkpoint(df: DataFrame) -> DataFrame:
    """Cut the lineage through the shared folder of ``spark.checkpoint.dir``; a local one only where that is unset."""
    sc = df.sparkSession.sparkContext
    if not sc.getConf().get("spark.checkpoint.dir") and not sc._jsc.sc().getCheckpointDir().isDefined():
        sc.setCheckpointDir(_local_folder(df.sparkSession, "ckpt-"))
    return df.checkpoint(eager=True)
