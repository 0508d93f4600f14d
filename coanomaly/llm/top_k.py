"""Exact top-k inner products by three phases with a uniform threshold.

A vector's score is the sum of its partial scores in ``slices`` lists, one for each run of components. Queries and rows
are dealt into tiles of bounded size; a tile is one query block against one row block, so the plan and the number of jobs
don't depend on how many queries there are. (1) Each tile gathers, for each query and list, the local best entries of
every ``PROBE``-th row; the exact totals of these give the tile's score list, and the k-th best over all tiles is a safe
cutoff: any rows' k-th best is at most the k-th best of all. (2) The cutoff travels with its query to all tiles. An entry
that reaches it must exceed, in at least one list, that list's minimum by an equal share of the rest (the uniform
threshold); only such entries are collected. (3) Their totals are resolved exactly; each tile returns at most k for each
query, ties to the smaller id, and a window picks the k best.

Products are made in floating point where all components are small enough for that to be exact, else in whole numbers.

Defined results: vectors that are null, empty, or hold null or non-finite components take no part; vectors of another
length than the query's, and null ids, aren't candidates; rows with the query's own id aren't either; repeated query
rows give repeated results; other columns are ignored. A score beyond a long is reported as the nearest long; ranks
follow the exact whole numbers.
"""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql.pandas.types import from_arrow_schema

from .common import cut_lineage, table

#: Most queries and rows of a tile (about), rows multiplied at once, and of how many rows one is probed for the cutoff.
QUERY_BLOCK, ROW_BLOCK, AT_ONCE, PROBE = 8192, 32_768, (256, 4096), 16
LONG = 1 << 63


def finite_vectors(rows: DataFrame, column: str = "embedding") -> DataFrame:
    """vec_id and v, the components as doubles; rows that take no part are left out."""
    v = F.transform(column, lambda x: x.cast("double"))
    # NaN and the infinities fail the comparison
    fine = F.forall(column, lambda x: F.coalesce(F.abs(x.cast("double")) < float("inf"), F.lit(False)))
    return rows.where(F.col("vec_id").isNotNull() & F.col(column).isNotNull() & (F.size(column) > 0) & fine).select("vec_id", v.alias("v"))


def whole(x: float) -> int:
    """floor(256 * x), exactly."""
    return math.floor(x * 256) if abs(x) < 2.0**900 else int(x) * 256


def _matrices(rows: pa.Table):
    """(d, places, floor(256 * v) as float64, or as Python integers where a product couldn't be exact) by length and size."""
    v = rows.column("v").combine_chunks()
    sizes = pc.list_value_length(v).to_numpy(zero_copy_only=False)
    for d in np.unique(sizes):
        own = np.flatnonzero(sizes == d)
        matrix = pc.list_flatten(v.take(pa.array(own))).to_numpy(zero_copy_only=False).reshape(len(own), d)
        with np.errstate(over="ignore"):
            ints = np.floor(matrix * 256.0)
        small = (np.abs(ints) < math.sqrt(2.0**53 / d)).all(1)
        if small.any():
            yield int(d), own[small], ints[small]
        if not small.all():
            yield int(d), own[~small], np.array([[whole(x) for x in r] for r in matrix[~small].tolist()], dtype=object).reshape(-1, d)


def _products(q: np.ndarray, x: np.ndarray) -> np.ndarray:
    """Whole-number products (queries, rows); of small components in floating point, where they are exact."""
    if q.dtype == object or x.dtype == object:
        integers = [a if a.dtype == object else np.array([[int(c) for c in r] for r in a.tolist()], dtype=object).reshape(a.shape) for a in (q, x)]
        return integers[0].dot(integers[1].T)
    return q @ x.T


def _best(ids: np.ndarray, scores: np.ndarray, k: int) -> np.ndarray:
    """Places of the k best scores, ties to the smaller id."""
    if scores.dtype == object:
        return np.array(sorted(range(len(ids)), key=lambda i: (-scores[i], ids[i]))[:k], dtype=np.int64)
    some = np.arange(len(scores))
    if len(scores) > k:
        some = np.flatnonzero(scores >= np.partition(scores, len(scores) - k)[len(scores) - k])
    return some[np.lexsort([ids[some], -scores[some]])][:k]


def _cuts(d: int, slices: int) -> list[slice]:
    edges = np.linspace(0, d, min(slices, d) + 1).astype(int)
    return [slice(a, b) for a, b in zip(edges, edges[1:], strict=False)]


def _order(score: int) -> str:
    """Sorts like the whole number where the nearest long doesn't: above, within and below the longs."""
    if -LONG <= score < LONG:
        return "m"
    digits = str(abs(score))
    if score > 0:
        return f"p{len(digits):04d}{digits}"
    return f"c{9999 - len(digits):04d}{digits.translate(str.maketrans('0123456789', '9876543210'))}"


def _pieces(queries: pa.Table, rows: pa.Table, slices: int):
    """(places of queries, places of rows, partial products by list) of all pairs of one length, a bounded number at once."""
    theirs = list(_matrices(rows))
    for d, at, q in _matrices(queries):
        for i in range(0, len(at), AT_ONCE[0]):
            for e, places, x in theirs:
                for j in range(0, len(places) if e == d else 0, AT_ONCE[1]):
                    parts = [_products(q[i : i + AT_ONCE[0], c], x[j : j + AT_ONCE[1], c]) for c in _cuts(d, slices)]
                    yield at[i : i + AT_ONCE[0]], places[j : j + AT_ONCE[1]], parts


#: What the tiles return in phase 1 and at the end.
LISTS = pa.schema([("qid", pa.int64()), ("score", pa.int64())])
FOUND = pa.schema([*((n, pa.int64()) for n in ("qid", "query_id", "vec_id", "score")), ("big", pa.string())])


def _gather(queries: pa.Table, rows: pa.Table, k: int, slices: int) -> pa.Table:
    """Phase 1 in a tile: exact totals of the best entries of each list, at most k for each query; those below a long are no use."""
    qid, own, ids = (t.column(c).to_numpy() for t, c in ((queries, "qid"), (queries, "vec_id"), (rows, "vec_id")))
    out: dict[int, list[int]] = {}
    for at, places, parts in _pieces(queries, rows, slices):
        total = sum(parts)
        for i, a in enumerate(at):
            others = np.flatnonzero(ids[places] != own[a])
            near = {int(p) for part in parts for p in others[_best(ids[places[others]], part[i, others], k)]}
            known = out.get(int(a), []) + [int(total[i, p]) for p in near]
            out[int(a)] = sorted(known, reverse=True)[:k]
    found = [{"qid": int(qid[a]), "score": min(s, LONG - 1)} for a, scores in out.items() for s in scores if s >= -LONG]
    return pa.Table.from_pylist(found, LISTS)


def _resolve(queries: pa.Table, rows: pa.Table, k: int, slices: int) -> pa.Table:
    """Phases 2 and 3 in a tile: the k best entries of each query, of those beyond the uniform threshold."""
    qid, own, ids = (t.column(c).to_numpy() for t, c in ((queries, "qid"), (queries, "vec_id"), (rows, "vec_id")))
    cuts = queries.column("cut").to_pylist()
    out: dict[int, list[tuple[int, int]]] = {}
    for at, places, parts in _pieces(queries, rows, slices):
        least = [p.min(1) for p in parts]
        for i, a in enumerate(at):
            enough, cut = ids[places] != own[a], cuts[a]
            if cut is not None:
                share = (cut - sum(int(low[i]) for low in least)) // len(parts)
                # the largest excess is at least the mean excess; floats and integers below 2^53 compare exactly
                enough &= np.logical_or.reduce([(p[i] >= int(low[i]) + share).astype(bool) for p, low in zip(parts, least, strict=True)])
            some = np.flatnonzero(enough)
            scores = sum(p[i, some] for p in parts)
            if cut is not None:
                reach = np.asarray(scores >= cut, dtype=bool)
                some, scores = some[reach], scores[reach]
            best = [(-int(scores[p]), int(ids[places[some[p]]])) for p in _best(ids[places[some]], scores, k)]
            if best:
                out[int(a)] = sorted(out.get(int(a), []) + best)[:k]
    flat = [(int(qid[a]), int(own[a]), v, max(-LONG, min(LONG - 1, -s)), _order(-s)) for a, best in out.items() for s, v in best]
    return pa.Table.from_pylist([dict(zip(FOUND.names, f, strict=True)) for f in flat], FOUND)


def search(rows: DataFrame, is_query, k: int = 5, slices: int = 4) -> DataFrame:
    """The k best other rows of every row that meets ``is_query``."""
    vectors = finite_vectors(rows)
    # row numbers deal rows evenly, repeated ones too; the checkpoint fixes them
    numbered = cut_lineage(vectors.select(F.monotonically_increasing_id().alias("rid"), "vec_id", "v", is_query.alias("asks")))
    n_rows = numbered.count()
    queries = numbered.where("asks").select(F.col("rid").alias("qid"), "vec_id", "v")
    n_queries = queries.count()
    n_q, n_r = max(1, math.ceil(n_queries / QUERY_BLOCK)), max(8, math.ceil(n_rows / ROW_BLOCK))
    deal = lambda key, n: F.pmod(F.xxhash64(key), F.lit(n)).cast("int")
    every = lambda n: F.explode(F.sequence(F.lit(0), F.lit(n - 1)))

    def tiles(asked: DataFrame, some: DataFrame, n: int, run, schema: pa.Schema) -> DataFrame:
        def tile(q, r):
            return run(q, r, k, slices) if q.num_rows and r.num_rows else schema.empty_table()

        left = asked.select("*", deal("qid", n_q).alias("qb"), every(n).alias("rb")).groupBy("qb", "rb")
        # both sides come from one table: aliases keep their columns apart
        right = some.select(F.col("vec_id").alias("vec_id"), F.col("v").alias("v"), deal("rid", n).alias("rb"), every(n_q).alias("qb")).groupBy("qb", "rb")
        return left.cogroup(right).applyInArrow(tile, from_arrow_schema(schema))

    probed = numbered.where(F.pmod(F.xxhash64("rid", F.lit(1)), F.lit(PROBE)) == 0)
    lists = tiles(queries, probed, max(8, math.ceil(n_r / PROBE)), _gather, LISTS)
    order = Window.partitionBy("qid").orderBy(F.desc("score"))
    cutoffs = lists.withColumn("i", F.row_number().over(order)).where(F.col("i") == k).select("qid", F.col("score").alias("cut"))
    asked = cut_lineage(queries.join(cutoffs, "qid", "left"))
    found = tiles(asked, numbered, n_r, _resolve, FOUND)
    order = Window.partitionBy("qid").orderBy(F.desc("score"), F.desc("big"), "vec_id")
    return found.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")


def op10_top_k(spark: SparkSession, sf_dir: str) -> DataFrame:
    return search(table(spark, sf_dir, "embeddings"), F.col("vec_id") % 50 == 0)


def oracle() -> str:
    return """
with v as (select vec_id, list_transform(embedding, lambda x: floor(256 * x::double)) v from embeddings
           where embedding is not null and len(list_filter(embedding, lambda x: x is null or not isfinite(x))) = 0),
s as (select q.vec_id query_id, c.vec_id, list_dot_product(q.v, c.v)::bigint score
      from v q join v c on q.vec_id % 50 = 0 and c.vec_id <> q.vec_id),
r as (select *, row_number() over (partition by query_id order by score desc, vec_id) rank from s)
select query_id, rank::int rank, vec_id, score from r where rank <= 5"""
