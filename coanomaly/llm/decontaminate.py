"""Benchmark decontamination by winnowing, in DataFrame functions only.

Words are hashed, k-grams of hashes are combined, and of every ``span - k + 1`` consecutive k-grams the smallest is kept:
any shared run of ``span`` words leaves the same fingerprint on both sides. Fingerprints of documents and items are
joined; a document with a common fingerprint is read again, and each of its windows is compared, word by word, with the
items' windows, so neighbouring hits extend to the whole shared passage. An item shorter than ``span`` words is one
window, found through grams of its own length.

Defined results: null or empty texts have no words and no hits; rows repeated with the same id and text are each
reported, as are different texts with one id; items with one id count once, and an item without id marks words but isn't counted; an empty benchmark hits nothing; other
columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import broadcast_if_small, cut_lineage, table, words_of

#: Broadcast limits: rows of the benchmark's fingerprints and of candidate texts (8 bytes each), bytes of its windows.
MAX_FINGERPRINTS, MAX_IDS, MAX_WINDOW_BYTES = 2_000_000, 2_000_000, 64 << 20


def _from(a: Column, n: int) -> Column:
    """The array without its first n elements."""
    return F.slice(a, n + 1, F.greatest(F.size(a) - n, F.lit(0)))


def _head(a: Column, n: Column) -> Column:
    return F.slice(a, 1, F.greatest(n, F.lit(0)))


def grams(h: Column, n: int) -> Column:
    """Hashes of the n-grams of an array of hashes: halves are combined, so an n-gram takes about log n passes."""
    if n == 1:
        return h
    a = n // 2 if n % 2 == 0 else n - 1
    left = grams(h, a)
    right = left if n - a == a else grams(h, n - a)
    return _head(F.zip_with(left, _from(right, a), lambda x, y: F.xxhash64(x, y)), F.size(h) - n + 1)


def window_minima(g: Column, w: int) -> Column:
    """The smallest of every w consecutive elements."""
    size, have = g, 1
    while have < w:
        step = min(have, w - have)
        size = F.zip_with(size, _from(size, step), lambda x, y: F.least(x, y))
        have += step
    return _head(size, F.size(g) - w + 1)


def _salted(hashes: Column, n: int) -> Column:
    return F.transform(hashes, lambda x: F.xxhash64(x, F.lit(n)))


def fingerprints(rows: DataFrame, span: int, k: int, short: list[int]) -> DataFrame:
    """Adds ``fp``, the distinct fingerprints of the words ``w``; consumes ``w``."""
    rows = rows.withColumn("h", F.transform("w", lambda w: F.xxhash64(w)))
    rows = rows.withColumn("g", grams(F.col("h"), k))
    parts = [window_minima(F.col("g"), span - k + 1)]
    parts += [_salted(grams(F.col("h"), n), n) for n in short]
    return rows.withColumn("fp", F.array_distinct(F.concat(*parts))).drop("h", "g", "w")


def windows(rows: DataFrame, lengths: list[int]) -> DataFrame:
    """A row for each window of the words ``w``: its place, its length and its text."""

    def cut(n):
        last = F.size("w") - n
        texts = F.transform(F.sequence(F.lit(0), F.greatest(last, F.lit(0))), lambda i: F.struct(i.alias("pos"), F.lit(n).alias("len"), F.array_join(F.slice("w", i + 1, n), " ").alias("gram")))
        return F.when(last >= 0, texts).otherwise(F.array().cast("array<struct<pos:int,len:int,gram:string>>"))

    return rows.withColumn("x", F.explode(F.concat(*map(cut, lengths)))).select(*[c for c in rows.columns if c != "w"], "x.*")


def contamination(docs: DataFrame, benchmark: DataFrame, span: int = 10, k: int = 5) -> DataFrame:
    """One row for each row of docs: words, hit words, items with occurring windows, and th, the hash of its text."""
    items = cut_lineage(benchmark.select("item_id", words_of(F.col("text")).alias("w")).where(F.size("w") > 0))
    short = sorted(r[0] for r in items.select(F.size("w")).distinct().where(F.size("w") < span).collect())
    by_size = F.when(F.size("w") >= span, span).otherwise(F.size("w"))
    grams_of = windows(items.withColumn("own", by_size), [*short, span]).where(F.col("len") == F.col("own"))
    grams_of = cut_lineage(grams_of.select("len", "gram", F.col("item_id").cast("string").alias("item")).distinct())
    # a window that many items share is one row here; its items are met only by the documents that it hits
    item_windows = cut_lineage(grams_of.select("len", "gram").distinct().withColumn("win", F.monotonically_increasing_id()))
    owners = grams_of.where("item is not null").join(item_windows, ["len", "gram"]).select("win", "item")
    item_fps = fingerprints(items, span, k, short).select(F.explode("fp").alias("f")).distinct().withColumn("shared", F.lit(1))
    n_fps = item_fps.count()
    window_bytes = item_windows.agg(F.sum(F.octet_length("gram") + 48)).first()[0] or 0

    text = docs.select("doc_id", "text")
    keyed = text.select("doc_id", F.xxhash64("text").alias("th"), words_of(F.col("text")).alias("w"))
    marks = fingerprints(keyed.withColumn("n_words", F.size("w").cast("long")), span, k, short)
    marks = marks.select("doc_id", "th", "n_words", F.posexplode_outer("fp").alias("i", "f"))
    joined = marks.join(broadcast_if_small(item_fps, n_fps, MAX_FINGERPRINTS), "f", "left")
    # rows with the same id and text are counted, and given back at the end
    per_doc = joined.groupBy("doc_id", "th").agg(
        F.max("n_words").alias("n_words"), F.max("shared").alias("shared"),
        F.sum(F.when(F.coalesce("i", F.lit(0)) == 0, 1).otherwise(0)).cast("int").alias("copies"),
    )
    per_doc = cut_lineage(per_doc)

    marked = per_doc.where("shared = 1").select("th").distinct()
    again = text.withColumn("th", F.xxhash64("text")).join(broadcast_if_small(marked, marked.count(), MAX_IDS), "th", "left_semi")
    again = again.select("doc_id", "th", words_of(F.col("text")).alias("w"))
    hits = windows(again, [*short, span]).join(broadcast_if_small(item_windows, window_bytes, MAX_WINDOW_BYTES), ["len", "gram"])
    hits = cut_lineage(hits.select("doc_id", "th", "pos", (F.col("pos") + F.col("len")).alias("end"), "win"))
    places = hits.select("doc_id", "th", F.struct("pos", "end").alias("span"), F.lit(None).cast("string").alias("item"))
    found = hits.select("doc_id", "th", "win").distinct().join(owners, "win").select("doc_id", "th", F.lit(None).cast(places.schema["span"].dataType).alias("span"), "item")
    per_hit = places.unionByName(found.distinct()).groupBy("doc_id", "th").agg(F.array_sort(F.collect_set("span")).alias("spans"), F.array_sort(F.collect_set("item")).alias("items"))
    zero = F.struct(F.lit(0).alias("n"), F.lit(0).alias("end"))
    covered = F.aggregate("spans", zero, lambda a, s: F.struct((a.n + F.greatest(s.end - F.greatest(s.pos, a.end), F.lit(0))).alias("n"), F.greatest(a.end, s.end).alias("end")), lambda a: a.n)
    per_hit = per_hit.select(F.col("doc_id").alias("hit_id"), F.col("th").alias("hit_th"), covered.alias("n_hit"), "items")
    out = per_doc.join(per_hit, F.col("doc_id").eqNullSafe(F.col("hit_id")) & (F.col("th") == F.col("hit_th")), "left")
    n_hit = F.coalesce("n_hit", F.lit(0)).cast("long")
    return out.withColumn("copy", F.explode(F.sequence(F.lit(1), "copies"))).select(
        "doc_id", "n_words", n_hit.alias("n_hit"), F.coalesce(F.size("items"), F.lit(0)).cast("long").alias("n_items"),
        F.sha2(F.coalesce(F.array_join("items", ","), F.lit("")), 256).alias("items_sha256"), (n_hit > 0).alias("contaminated"), "th",
    )


def op2_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    return contamination(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark")).drop("th")


def oracle(span: int = 10) -> str:
    words = "regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\\x00-\\x2F\\x3A-\\x60\\x7B-\\x7F]+')"
    return f"""
with d as (select row_number() over () rid, doc_id, {words} w from documents),
b as (select item_id, {words} w from benchmark),
i as (select item_id, least(len(w), {span}) n, w, unnest(range(len(w) - least(len(w), {span}) + 1)) p from b where len(w) > 0),
iw as (select distinct item_id, n, array_to_string(w[p + 1 : p + n], ' ') g from i),
sizes as (select distinct n from iw),
dw as (select rid, n, p, array_to_string(w[p + 1 : p + n], ' ') g from (select rid, n, w, unnest(range(greatest(len(w) - n + 1, 0))) p from d, sizes)),
hits as (select rid, p, n, item_id from dw join iw using (n, g)),
pos as (select rid, count(*) n_hit from (select distinct rid, unnest(range(p, p + n)) x from hits) group by rid),
its as (select rid, count(item) n_items, string_agg(item, ',' order by item) items from (select distinct rid, item_id::varchar item from hits) group by rid)
select doc_id, len(w)::bigint n_words, coalesce(n_hit, 0)::bigint n_hit, coalesce(n_items, 0)::bigint n_items,
       sha256(coalesce(items, '')) items_sha256, coalesce(n_hit, 0) > 0 contaminated
from d left join pos using (rid) left join its using (rid)"""
