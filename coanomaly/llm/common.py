"""Helpers shared by the training-data operators."""

from __future__ import annotations

import os
import tempfile

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
#: Words of the contamination and license contracts: ASCII letters and digits and everything beyond ASCII.
ALNUM_WORD = r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir.rstrip('/')}/{name}.parquet")


def ascii_lower(text: Column) -> Column:
    """Lower-case A-Z only; null is the empty text."""
    return F.translate(F.coalesce(text, F.lit("")), UPPER, LOWER)


def words_of(text: Column) -> Column:
    return F.regexp_extract_all(ascii_lower(text), F.lit(ALNUM_WORD), F.lit(0))


def crc_bucket(doc_id: Column, n: int) -> Column:
    """crc32 of the id's decimal text, modulo n."""
    return F.pmod(F.crc32(doc_id.cast("string").cast("binary")), F.lit(n))


def cut_lineage(df: DataFrame) -> DataFrame:
    """Write the rows to the shared checkpoint folder and read them from there.

    The folder is the session's ``spark.checkpoint.dir``; only a session on the driver's machine may leave it unset.
    """
    sc = df.sparkSession.sparkContext
    if not sc.getConf().get("spark.checkpoint.dir") and not sc._jsc.sc().getCheckpointDir().isDefined():
        sc.setCheckpointDir(local_folder(df.sparkSession, "ckpt-"))
    return df.checkpoint(eager=True)


def local_folder(spark: SparkSession, prefix: str) -> str:
    """A folder of this machine for a session in local mode (tests); a cluster must name a shared one."""
    if not spark.sparkContext.master.startswith("local"):
        raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
    return tempfile.mkdtemp(prefix=prefix, dir=os.environ.get("TMPDIR", "/tmp"))


def broadcast_if_small(df: DataFrame, rows: int, limit: int) -> DataFrame:
    """Hint a broadcast only when the counted rows are within the limit; otherwise the planner shuffles."""
    return F.broadcast(df) if rows <= limit else df


def row_key(doc_id: Column | str = "doc_id", th: Column | None = None) -> Column:
    """One number for an id and its text (``th`` is the text's xxhash64), so repeated or missing ids stay apart."""
    return F.xxhash64(doc_id, F.xxhash64("text") if th is None else th)


#: Keys of 8 bytes that a filter may broadcast; more are joined by a shuffle.
MAX_KEYS = 2_000_000


def without(docs: DataFrame, keys: DataFrame) -> DataFrame:
    """The rows of docs whose key isn't in ``keys`` (one column, ``row_key``)."""
    keys = cut_lineage(keys.distinct())
    keyed = docs.withColumn("_key", row_key())
    return keyed.join(broadcast_if_small(keys.toDF("_key"), keys.count(), MAX_KEYS), "_key", "left_anti").drop("_key")


def utf8_column(col: pa.Array | pa.ChunkedArray) -> tuple[np.ndarray, np.ndarray]:
    """The bytes of a text column and the n+1 offsets of its rows, without a Python object per row; null is empty."""
    if isinstance(col, pa.ChunkedArray):
        col = col.combine_chunks()
    col = pc.fill_null(col.cast(pa.large_string()), "")
    offsets = np.frombuffer(col.buffers()[1], dtype=np.int64, count=len(col) + col.offset + 1)[col.offset :]
    raw = col.buffers()[2]
    data = np.frombuffer(raw, dtype=np.uint8) if raw is not None and raw.size else np.zeros(0, np.uint8)
    return data[offsets[0] : offsets[-1]], offsets - offsets[0]


def row_slices(offsets: np.ndarray, most: int):
    """Cut rows into runs of about ``most`` bytes; a longer row is a run of its own."""
    start, n = 0, len(offsets) - 1
    while start < n:
        end = int(np.searchsorted(offsets, offsets[start] + most, side="right")) - 1
        end = min(n, max(end, start + 1))
        yield start, end
        start = end


U64 = np.uint64


def mix64(x: np.ndarray) -> np.ndarray:
    """A bijective scramble of 64-bit values (multiply-xorshift)."""
    with np.errstate(over="ignore"):
        x = x ^ (x >> U64(30))
        x = x * U64(0xBF58476D1CE4E5B9)
        x = x ^ (x >> U64(27))
        x = x * U64(0x94D049BB133111EB)
        return x ^ (x >> U64(31))
