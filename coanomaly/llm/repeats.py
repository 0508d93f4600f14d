"""Removal of repeated byte strings by sampled suffixes and induction, sorted and counted in Spark's external shuffles.

Every window of ``length`` bytes is tied to one sampled suffix: the place in it where the hash of ``sample`` bytes is
least. Equal windows have equal sampled suffixes at equal offsets, so the order and equality of all suffixes, as far as
``length`` bytes go, follow from those of the samples, about one in 70. A sampled suffix with the run of windows that it
owns is a tuple (its sample's name, the name of the bytes that its windows cover). Tuples are sorted and counted by name
in spilling shuffles, not in memory of a task:

1. samples that occur once end; windows that they own occur once;
2. tuples that occur twice or more have a common prefix through all their windows, which are repeated as a whole;
3. of tuples that share only the sample, the windows are taken in blocks by their distance to the sample. A block's name
   covers all its bytes, its core the bytes that all its windows have: the same two rules settle most blocks, and the
   rest, where a repeat begins or ends, is named and counted window by window. Of what is settled one copy each is told
   again at the finer level, only to be counted.

Documents are read by pieces of bounded size. No list of one name is ever gathered: names meet in partial sums, and in
joins that can be split. What is gathered for a document are its own places, never more than its bytes.

Equal means equal hashes: tuples and blocks by two of 64 bits (group and name), single windows by one.

Defined results: null text is empty; texts shorter than ``length`` keep all; repeated rows each count as an occurrence,
so both lose what they share; null ids are kept; an empty table gives an empty result; other columns are ignored.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import U64, broadcast_if_small, cut_lineage, mix64, row_slices, table, utf8_column
from .shingles import SpanHashes

SLICE, PIECE, BLOCK = 1 << 21, 1 << 23, 16
#: Broadcast limit: places (at most 48 bytes each) of all documents with work to do; each document has one at least.
MAX_PLACES = 2_000_000


def _pieces(data: np.ndarray, offsets: np.ndarray, length: int):
    """(bytes, offsets, first row, shift) of runs of rows, or of pieces of one long row that overlap by length - 1."""
    for a, b in row_slices(offsets, SLICE):
        cut, at = data[offsets[a] : offsets[b]], offsets[a : b + 1] - offsets[a]
        if len(cut) <= PIECE:
            yield cut, at, a, 0
            continue
        for start in range(0, max(1, len(cut) - length + 1), PIECE):
            part = cut[start : start + PIECE + length - 1]
            yield part, np.array([0, len(part)]), a, start


def sampled(data: np.ndarray, offsets: np.ndarray, length: int, sample: int):
    """(row, first window, number of windows, distance to the sample, sample name, tuple name) of each sampled suffix."""
    n = len(data)
    empty = np.zeros(0, np.int64)
    last = n - length
    if last < 0:
        return (empty,) * 6
    hashes = SpanHashes(data)
    own = hashes.of_length(sample)
    least = ((own >> U64(24)) << U64(24)) | np.arange(len(own), dtype=np.uint64)  # ties: the first place
    have, width = 1, length - sample + 1
    while have < width:
        step = min(have, width - have)
        least = np.minimum(least[:-step], least[step:])
        have += step
    row = np.repeat(np.arange(len(offsets) - 1), np.diff(offsets))[: last + 1]
    windows = np.flatnonzero(np.arange(last + 1) + length <= offsets[row + 1])
    if not len(windows):
        return (empty,) * 6
    anchor = (least[windows] & U64((1 << 24) - 1)).astype(np.int64)
    first = np.flatnonzero(np.concatenate([[True], anchor[1:] != anchor[:-1]]))
    p, a = windows[first], anchor[first]
    m = np.diff(np.concatenate([first, [len(windows)]]))
    return row[p], p - offsets[row[p]], m, a - p, own[a].view(np.int64), _name(hashes, p, m, a - p, length)


def _name(hashes: SpanHashes, p: np.ndarray, m: np.ndarray, off: np.ndarray, length: int) -> np.ndarray:
    """Name of the bytes that m windows from p on cover, and of their distance to the sample."""
    with np.errstate(over="ignore"):
        return mix64(hashes.of(p, p + m - 1 + length) + mix64(off.astype(np.uint64))).view(np.int64)


_NAMED = "key long, p long, m int, off int, told boolean, grp long, name long"


def _tuples(keyed: DataFrame, length: int, sample: int) -> DataFrame:
    names = [x.split()[0] for x in _NAMED.split(", ")]

    def run(batches):
        for batch in batches:
            data, offsets = utf8_column(batch.column("text"))
            keys = batch.column("key").to_numpy(zero_copy_only=False)
            for cut, at, row, shift in _pieces(data, offsets, length):
                r, p, m, off, s, u = sampled(cut, at, length, sample)
                told = pa.array(np.zeros(len(p), bool))
                yield pa.RecordBatch.from_arrays([pa.array(keys[row + r]), pa.array(p + shift), pa.array(m.astype(np.int32)), pa.array(off.astype(np.int32)), told, pa.array(s), pa.array(u)], names=names)

    return keyed.mapInArrow(run, _NAMED)


def _listed(batch):
    """(bytes, key, first byte, p, m, off, told) for each text and up to 4096 of its listed places; p counts from the first byte."""
    data, offsets = utf8_column(batch.column("text"))
    for i, (key, places) in enumerate(zip(batch.column("key").to_pylist(), batch.column("places").to_pylist(), strict=True)):
        places.sort(key=lambda x: x["p"])
        for j in range(0, len(places), 4096):
            p, m, off, told = (np.array([x[c] for x in places[j : j + 4096]]) for c in ("p", "m", "off", "told"))
            yield data[offsets[i] : offsets[i + 1]], key, p, m, off, told


def _spread(m: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """0..m-1 of each item, one after the other, and the items' numbers."""
    item = np.repeat(np.arange(len(m)), m)
    return np.arange(len(item)) - np.repeat(np.cumsum(m) - m, m), item


def _blocks(work: DataFrame, length: int) -> DataFrame:
    """The listed tuples cut into blocks of windows at fixed distances from the sample: group is the block's core."""
    names = [x.split()[0] for x in _NAMED.split(", ")]

    def run(batches):
        for batch in batches:
            for own, key, p, m, off, told in _listed(batch):
                low = int(p.min())
                hashes = SpanHashes(own[low : int((p + m).max()) + length - 1])
                high, least = off // BLOCK, (off - m + 1) // BLOCK
                step, item = _spread(high - least + 1)
                j = high[item] - step
                top, bottom = np.minimum(off[item], j * BLOCK + BLOCK - 1), np.maximum((off - m + 1)[item], j * BLOCK)
                a = (p + off)[item] - low
                start, count = a - top, top - bottom + 1
                with np.errstate(over="ignore"):
                    core = mix64(hashes.of(a - j * BLOCK, a - j * BLOCK - BLOCK + 1 + length) + mix64(j.astype(np.uint64))).view(np.int64)
                name = _name(hashes, start, count, top, length)
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(j), key, np.int64)), pa.array(start + low), pa.array(count.astype(np.int32)), pa.array(top.astype(np.int32)), pa.array(told[item]), pa.array(core), pa.array(name)], names=names)

    return work.select("key", "places", "text").mapInArrow(run, _NAMED)


def _windows(work: DataFrame, length: int) -> DataFrame:
    """(h, key, p, told) of each window of the listed places; told: only to be counted."""

    def run(batches):
        for batch in batches:
            for own, key, p, m, _, told in _listed(batch):
                low = int(p.min())
                step, item = _spread(m)
                start = p[item] - low + step
                h = SpanHashes(own[low : int((p + m).max()) + length - 1]).of(start, start + length)
                yield pa.RecordBatch.from_arrays([pa.array(h.view(np.int64)), pa.array(np.full(len(h), key, np.int64)), pa.array(start + low), pa.array(told[item])], names=["h", "key", "p", "told"])

    return work.select("key", "places", "text").mapInArrow(run, "h long, key long, p long, told boolean")


def _settle(rows: DataFrame) -> tuple[DataFrame, DataFrame]:
    """What repeats as a whole (key, p, m), and by key the places to be looked at more finely.

    A group met once can't repeat. A name met twice repeats; where its group also has names met once, one copy of it is
    told at the next level.
    """
    # written first, so that the join reads both sides from plain shuffles and a hot group's rows can be split
    twice = cut_lineage(rows.groupBy("grp").agg(F.count("*").alias("c")).where("c > 1").select("grp"))
    shared = cut_lineage(rows.join(twice, "grp"))
    names = cut_lineage(shared.groupBy("grp", "name").agg(F.count("*").alias("c"), F.min(F.struct("key", "p", "m", "off", "told")).alias("one")))
    many, single = names.where("c > 1"), names.where("c = 1")
    whole = shared.where(~F.col("told")).join(many.select("grp", "name"), ["grp", "name"], "left_semi").select("key", "p", "m")
    place = lambda told: F.struct("one.p", "one.m", "one.off", told.alias("told"))
    again = many.join(single.select("grp").distinct(), "grp", "left_semi").select("one.key", place(F.lit(True)).alias("place"))
    look = single.select("one.key", place(F.col("one.told")).alias("place")).union(again)
    return whole, cut_lineage(look.groupBy("key").agg(F.collect_list("place").alias("places")))


def _light(rows: DataFrame, lists: str) -> DataFrame:
    """A broadcast of the rows where their lists, all together, are within the limit."""
    places = rows.agg(F.sum(F.size(lists))).first()[0]
    return broadcast_if_small(rows, places or 0, MAX_PLACES)


def _merge(grouped: DataFrame, length: int) -> DataFrame:
    """Maximal removed runs of each key from its repeated windows."""

    def run(batches):
        for batch in batches:
            starts, ends = [], []
            for places in batch.column("places").to_pylist():
                p = np.array(sorted((x["p"], x["m"]) for x in places), dtype=np.int64)
                end = np.maximum.accumulate(p[:, 0] + p[:, 1] - 1 + length)
                fresh = np.concatenate([[True], p[1:, 0] > end[:-1]])
                starts.append(p[fresh, 0].tolist())
                ends.append(end[np.concatenate([fresh[1:], [True]])].tolist())
            yield pa.RecordBatch.from_arrays([batch.column("key"), pa.array(starts, pa.list_(pa.int64())), pa.array(ends, pa.list_(pa.int64()))], names=["key", "starts", "ends"])

    return grouped.mapInArrow(run, "key long, starts array<long>, ends array<long>")


def removed_runs(keyed: DataFrame, length: int = 200, sample: int = 64) -> DataFrame:
    """(key, starts, ends) of the rows (key, text) that lose bytes; ends are exclusive. A key names one text."""
    # a name met once lies in a row that isn't repeated; told places may be counted again, as they are repeated anyway
    texts = lambda look: keyed.join(_light(look, "places"), "key")
    whole, look = _settle(_tuples(keyed, length, sample))
    blocks, look = _settle(_blocks(texts(look), length))
    windows = cut_lineage(_windows(texts(look), length))
    again = windows.groupBy("h").agg(F.count("*").alias("c")).where("c > 1").select("h")
    fine = windows.where(~F.col("told")).join(again, "h", "left_semi").select("key", "p", F.lit(1).alias("m"))
    whole = whole.union(blocks)
    places = whole.union(fine).groupBy("key").agg(F.collect_set(F.struct("p", "m")).alias("places"))
    return cut_lineage(_merge(places, length))


def remove(docs: DataFrame, length: int = 200, sample: int = 64, with_text: bool = False) -> DataFrame:
    """doc_id, n_bytes, n_removed, n_spans, kept_sha256 of each row, and the remaining bytes if asked for."""
    keyed = docs.select("doc_id", F.xxhash64("doc_id", "text").alias("key"), "text")
    runs = removed_runs(keyed.select("key", "text"), length, sample)
    rows = keyed.join(_light(runs, "starts"), "key", "left")
    fields = [keyed.schema["doc_id"], *T._parse_datatype_string("n_bytes long, n_removed long, n_spans long, kept_sha256 string").fields]
    schema = T.StructType([*fields, *([T.StructField("kept", T.BinaryType())] if with_text else [])])

    def run(batches):
        for batch in batches:
            data, offsets = utf8_column(batch.column("text"))
            out = []
            for i, (starts, ends) in enumerate(zip(batch.column("starts").to_pylist(), batch.column("ends").to_pylist(), strict=True)):
                own = data[offsets[i] : offsets[i + 1]].tobytes()
                edges = [0, *(x for pair in zip(starts or [], ends or [], strict=True) for x in pair), len(own)]
                kept = b"".join(own[a:b] for a, b in zip(edges[::2], edges[1::2], strict=True))
                out.append((len(own), len(own) - len(kept), len(starts or []), hashlib.sha256(kept).hexdigest(), kept))
            cols = list(zip(*out, strict=True)) if out else [[]] * 5
            kinds = [pa.int64(), pa.int64(), pa.int64(), pa.string(), pa.binary()][: 5 if with_text else 4]
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), *(pa.array(c, t) for c, t in zip(cols, kinds, strict=False))], names=schema.names)

    return rows.select("doc_id", "text", "starts", "ends").mapInArrow(run, schema)


def op5_suffix_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return remove(table(spark, sf_dir, "documents"))
