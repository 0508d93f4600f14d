"""Bounded-space online packing of token sequences.

Each partition keeps ``open_windows`` windows. A document's ids are cut into whole windows and a rest; a piece goes to the
open window that it fills best. When none has room, the fullest is completed with the head of the piece and emitted; if
too little room is left to be worth a cut, it is emitted as it is. What is open at a partition's end is merged in a
second pass over groups of partitions, whole pieces best-fit in falling order.

Every id lies in exactly one piece. Memory is one batch, the open windows and one document's ids.

Defined results: null and empty texts are the end id alone; repeated rows are packed each; an empty table gives an empty
result; null doc_ids are kept; other columns are ignored.
"""

from __future__ import annotations

import functools
import zlib
from bisect import bisect_left, insort

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import cut_lineage, table

SIZE, END_ID = 2048, 1
#: The added token of the JSON vocabulary: wherever a text has it, it is one id.
ADDED = {"<|endoftext|>": 50256}


def vocabulary(path: str | None = None):
    """A function from texts to lists of ids. The byte-level BPE is read from its rank file, the same vocabulary as the JSON one, and has its added token."""
    import base64

    from coanomaly import _tokenizer_assets
    import tiktoken

    with open(path or _tokenizer_assets.path("byte_bpe_50k.tiktoken"), "rb") as f:
        ranks = {base64.b64decode(token): int(rank) for token, rank in map(bytes.split, f)}
    encoding = tiktoken.Encoding("byte_bpe_50k", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens=ADDED)
    return functools.partial(encoding.encode, allowed_special=set(ADDED))


class OpenWindows:
    """A fixed number of open windows. ``closed`` gets each emitted window: a list of pieces with their offsets."""

    def __init__(self, size: int, most: int, min_cut: int):
        self.size, self.most, self.min_cut = size, most, min_cut
        self.free: list[tuple[int, int]] = []  # (room, number), rising
        self.pieces: dict[int, list] = {}
        self.count = 0
        self.closed: list[tuple[int, list]] = []

    def place(self, doc, start: int, ids: np.ndarray, total: int) -> None:
        """Add ids[start:] of a document."""
        while len(ids) - start > 0:
            left = len(ids) - start
            if left >= self.size:  # a whole window of its own
                self._put(self._open(), doc, start, ids[start : start + self.size], total)
                start += self.size
                continue
            i = bisect_left(self.free, (left, -1))
            if i == len(self.free):
                if len(self.free) < self.most:
                    self._put(self._open(), doc, start, ids[start:], total)
                    return
                room, number = self.free[0]  # the fullest
                if room < self.min_cut:
                    self.free.pop(0)
                    self.closed.append((number, self.pieces.pop(number)))
                    continue
                self._put((room, number), doc, start, ids[start : start + room], total)
                start += room
                continue
            self._put(self.free[i], doc, start, ids[start:], total)
            return

    def _open(self) -> tuple[int, int]:
        self.count += 1
        self.pieces[self.count] = []
        insort(self.free, (self.size, self.count))
        return self.size, self.count

    def _put(self, window: tuple[int, int], doc, start: int, ids: np.ndarray, total: int) -> None:
        room, number = window
        self.free.pop(bisect_left(self.free, window))
        self.pieces[number].append((doc, start, len(ids), zlib.crc32(ids.astype("<u4").tobytes()), total, self.size - room))
        if room == len(ids):
            self.closed.append((number, self.pieces.pop(number)))
        else:
            insort(self.free, (room - len(ids), number))


def merge_rest(sizes: np.ndarray, size: int) -> tuple[np.ndarray, np.ndarray]:
    """Window number and offset of each piece: best-fit in falling order, with a sorted list of rooms."""
    window, offset = np.zeros(len(sizes), np.int64), np.zeros(len(sizes), np.int64)
    free: list[tuple[int, int]] = []
    count = 0
    for i in np.argsort(-sizes, kind="stable"):
        n = int(sizes[i])
        j = bisect_left(free, (n, -1))
        room, number = free.pop(j) if j < len(free) else (size, count)
        count += number == count
        window[i], offset[i] = number, size - room
        if room > n:
            insort(free, (room - n, number))
    return window, offset


_PIECE = [("start", pa.int64()), ("length", pa.int64()), ("ids_crc32", pa.int64()), ("doc_tokens", pa.int64()), ("sequence_id", pa.int64()), ("offset", pa.int64())]


def pack(docs: DataFrame, size: int = SIZE, open_windows: int = 64, min_cut: int = 32, fan_in: int = 64, path: str | None = None) -> DataFrame:
    """A row for each piece: doc_id, start, length, ids_crc32, doc_tokens, sequence_id, offset."""
    keep = docs.select("doc_id", "text")
    fields = [keep.schema["doc_id"]] + [T.StructField(n, T.LongType()) for n, _ in _PIECE]
    schema = T.StructType([*fields, T.StructField("part", T.LongType())])  # part: null in a closed window

    def run(batches):
        encode, part, kind = vocabulary(path), TaskContext.get().partitionId(), None
        state = OpenWindows(size, open_windows, min_cut)

        def rows(windows, rest):
            flat = [(p[0], *p[1:5], (part << 33) | number, p[5]) for number, pieces in windows for p in pieces]
            cols = list(zip(*flat, strict=True)) if flat else [[]] * 7
            arrays = [pa.array(cols[0], kind), *(pa.array(c, t) for c, (_, t) in zip(cols[1:], _PIECE, strict=True))]
            return pa.RecordBatch.from_arrays([*arrays, pa.array([part if rest else None] * len(flat), pa.int64())], names=schema.names)

        for batch in batches:
            kind = batch.column("doc_id").type
            for doc, text in zip(batch.column("doc_id").to_pylist(), batch.column("text"), strict=True):
                ids = np.array([*encode(text.as_py() or ""), END_ID], dtype=np.uint32)
                state.place(doc, 0, ids, len(ids))
                if len(state.closed) >= 2000:
                    yield rows(state.closed, False)
                    state.closed = []
        if kind is not None:
            yield rows(state.closed, False)
            yield rows(sorted(state.pieces.items()), True)

    pieces = cut_lineage(keep.mapInArrow(run, schema))

    def merge(key, rest):
        window, offset = merge_rest(rest["length"].to_numpy(), size)
        names = [f.name for f in fields]
        base = (int(key[0].as_py()) << 33) | (1 << 32)
        own = {"sequence_id": pa.array(window + base), "offset": pa.array(offset)}
        return pa.table([own.get(n, rest[n]) for n in names], names=names)

    rest = pieces.where(F.col("part").isNotNull()).withColumn("part", F.floor(F.col("part") / fan_in).cast("long"))
    merged = rest.groupBy("part").applyInArrow(merge, T.StructType(fields))
    return pieces.where(F.col("part").isNull()).drop("part").unionByName(merged)


def op7_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pack(table(spark, sf_dir, "documents"))
