"""Language identification: multinomial naive Bayes over hashed character n-grams.

Characters are code points, lower-cased one by one; n-grams never cross documents. The log-probability matrix has
``buckets`` rows and one column for each language and is broadcast; it holds at most about ``MATRIX`` numbers, so with
very many languages n-grams share fewer buckets. Scoring is a sparse gather and a segmented sum over whole batches in numpy.

Defined results: null text, or text without a letter, is ``und`` with score 0; with nothing to learn from, every row is;
rows with null lang are never learnt from; repeated rows give repeated rows; equal scores go to the first language by name.
"""

from __future__ import annotations

import re

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import crc_bucket, row_slices, table, utf8_column

BUCKETS, ORDERS, SLICE = 1 << 15, (1, 2, 3), 1 << 20
#: Most numbers of the matrix (four bytes each where it is broadcast, eight where it is counted).
MATRIX = 1 << 24
_LETTER = re.compile(r"[^\W\d_]")
_FOLD = np.array([ord(c.lower()) if len(c.lower()) == 1 else ord(c) for c in map(chr, range(0x3000))], dtype=np.uint32)
_FACTORS = np.array([0x9E3779B1, 0x85EBCA77, 0xC2B2AE3D, 0x27D4EB2F], dtype=np.uint32)


def code_points(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Folded code points of UTF-8 rows, and the offsets of the rows in them."""
    points = np.frombuffer(data.tobytes().decode("utf-8").encode("utf-32-le"), dtype=np.uint32).copy()
    low = points < len(_FOLD)
    points[low] = _FOLD[points[low]]
    first = np.concatenate([[0], np.cumsum((data & 0xC0) != 0x80)])
    return points, first[offsets]


def grams(points: np.ndarray, offsets: np.ndarray, buckets: int = BUCKETS):
    """For each order, the bucket of the n-gram at each place; ``buckets`` where it would cross a row's end."""
    left = np.repeat(offsets[1:], np.diff(offsets)) - np.arange(len(points))  # characters from here to the row's end
    h = np.zeros(len(points), dtype=np.uint32)
    with np.errstate(over="ignore"):
        for n in range(1, max(ORDERS) + 1):
            h = h * _FACTORS[0] + np.uint32(n)
            h[: len(points) - n + 1] += points[n - 1 :] * _FACTORS[n % 4]
            if n in ORDERS:
                x = (h ^ (h >> np.uint32(15))) * _FACTORS[1]
                yield np.where(left >= n, (x >> np.uint32(32 - buckets.bit_length() + 1)).astype(np.int32), buckets)


def buckets_for(langs: int, most: int = BUCKETS) -> int:
    """The largest power of two, at most ``most``, that keeps the matrix within its bound."""
    return max(2, min(most, 1 << (MATRIX // max(1, langs)).bit_length() - 1))


def learn(labelled: DataFrame, buckets: int = BUCKETS, most_per_lang: int = 20_000) -> tuple[list[str], np.ndarray]:
    """Languages and the log-probability matrix (buckets + 1, languages), its last row zero, the priors apart in row -2.

    Counts come from at most about ``most_per_lang`` documents of each language, chosen by a hash of the id: the
    documented bound of the fit. Priors count every labelled row.
    """
    sizes = {r["lang"]: r["count"] for r in labelled.groupBy("lang").count().collect()}
    langs = sorted(sizes)
    buckets = buckets_for(len(langs), buckets)
    if not langs:
        return [], np.zeros((buckets + 2, 0), np.float32)
    share = F.lit(1.0)
    if large := [k for k in langs if sizes[k] > most_per_lang]:
        # languages beyond the bound are few: each has more rows than it
        rates = labelled.sparkSession.createDataFrame([(k, most_per_lang / sizes[k]) for k in large], "lang string, rate double")
        labelled = labelled.join(F.broadcast(rates) if len(large) <= 100_000 else rates, "lang", "left")
        share = F.coalesce("rate", F.lit(1.0))
    kept = labelled.where(F.pmod(F.xxhash64("doc_id"), F.lit(1 << 30)) < share * float(1 << 30))
    index = {k: i for i, k in enumerate(langs)}
    schema = pa.schema([("lang", pa.int32()), ("bucket", pa.int32()), ("n", pa.int64())])

    def count(batches):
        total = np.zeros((len(langs), buckets + 1), np.int64)
        for batch in batches:
            data, offsets = utf8_column(batch.column("text"))
            own = np.array([index[x] for x in batch.column("lang").to_pylist()], dtype=np.int64)
            for a, b in row_slices(offsets, SLICE):
                points, at = code_points(data[offsets[a] : offsets[b]], offsets[a : b + 1] - offsets[a])
                lang = np.repeat(own[a:b], np.diff(at)) * (buckets + 1)
                for g in grams(points, at, buckets):
                    total += np.bincount(lang + g, minlength=total.size).reshape(total.shape)
        total[:, buckets] = 0
        lang, bucket = np.nonzero(total)
        yield pa.RecordBatch.from_arrays([pa.array(lang.astype(np.int32)), pa.array(bucket.astype(np.int32)), pa.array(total[lang, bucket])], schema=schema)

    summed = kept.select("text", "lang").mapInArrow(count, "lang int, bucket int, n long").groupBy("lang", "bucket").agg(F.sum("n").alias("n")).toArrow()
    counts = np.zeros((buckets, len(langs)))
    counts[summed["bucket"].to_numpy(), summed["lang"].to_numpy()] = summed["n"].to_numpy()
    model = np.zeros((buckets + 2, len(langs)), np.float32)
    model[:buckets] = np.log(counts + 0.1) - np.log(counts.sum(0) + 0.1 * buckets)
    model[buckets + 1] = np.log(np.array([sizes[k] for k in langs]) / sum(sizes.values()))
    return langs, model


def predict(docs: DataFrame, langs: list[str], model: np.ndarray, extra: list[Column] = ()) -> DataFrame:
    """lang_pred and score (the posterior of the prediction, softened by the number of n-grams) for each row."""
    shared = docs.sparkSession.sparkContext.broadcast(model)
    keep = docs.select("doc_id", *extra, "text")
    names = [c for c in keep.columns if c != "text"]
    schema = T.StructType([keep.schema[c] for c in names] + [T.StructField("lang_pred", T.StringType()), T.StructField("score", T.DoubleType())])

    def run(batches):
        model = shared.value
        buckets = len(model) - 2
        for batch in batches:
            data, offsets = utf8_column(batch.column("text"))
            best, score = np.full(len(offsets) - 1, -1), np.zeros(len(offsets) - 1)
            for a, b in row_slices(offsets, SLICE) if langs else ():
                cut = data[offsets[a] : offsets[b]]
                points, at = code_points(cut, offsets[a : b + 1] - offsets[a])
                if not len(points):
                    continue
                some = np.flatnonzero(np.diff(at))  # reduceat needs rows that aren't empty
                total = np.zeros((len(some), len(langs)), np.float64)
                for g in grams(points, at, buckets):
                    total += np.add.reduceat(model[g], at[:-1][some], axis=0, dtype=np.float64)
                total = total + model[buckets + 1]
                top = total.argmax(1)
                # mean evidence for each character keeps long texts from saturating
                soft = np.exp((total - total.max(1, keepdims=True)) / np.sqrt(np.diff(at)[some])[:, None])
                best[a + some], score[a + some] = top, soft[np.arange(len(some)), top] / soft.sum(1)
            texts = batch.column("text").to_pylist()
            ok = np.array([best[i] >= 0 and _LETTER.search(t) is not None for i, t in enumerate(texts)], dtype=bool)
            pred = [langs[k] if y else "und" for k, y in zip(best, ok, strict=True)]
            yield pa.RecordBatch.from_arrays([*(batch.column(c) for c in names), pa.array(pred, pa.string()), pa.array(np.where(ok, score, 0.0))], names=[*names, "lang_pred", "score"])

    return keep.mapInArrow(run, schema)


def op3_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    fold = crc_bucket(F.col("doc_id"), 5)
    langs, model = learn(docs.where((fold != 0) & F.col("lang").isNotNull() & F.col("text").isNotNull()).select("doc_id", "lang", "text"))
    return predict(docs, langs, model, [(F.coalesce(fold, F.lit(0)) == 0).alias("held_out")])
