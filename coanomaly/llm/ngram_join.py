"""N-gram Jaccard self-join by prefix trees, and the classes that its links make.

Equal shingle sets are one *set* from the start. Then, in steps that each lose no link:

1. Of each set the shingles in the low part of the hash range (a fixed share) are counted over the corpus. A set that
   has more shingles of its own alone there than a partner may lack has no partner. Most sets end here, before their
   full shingles were ever moved.
2. The rest, read again, get the exact frequency of each shingle among them, which gives the global order, rarest first.
   Shingles of one set alone drop out; a set left with fewer than the least overlap ends.
3. A set's first shingles (the prefix that a partner must meet) tie sets to candidate groups: components of the graph of
   sets and prefix shingles. Each group's ordered sets go into a trie, and each set is traversed against it: overlaps of
   shared beginnings are counted once, and a subtree is left when what remains on either side can't reach the overlap
   that its sizes need, or when it only holds sets of the same class already.
4. Groups larger than ``chunk`` are cut into chunks, each with a trie of its own; then one central set for each class and
   chunk meets those of the other chunks; the sets that are then not in a group's largest class are strays, and chunks of
   strays are traversed against the tries of all chunks of their group. Near copies of one text join a class in the first
   two passes, so few strays are left for the last.

Defined results: null and blank texts have no shingles, link with nothing and keep their own id; rows that repeat an id
are separate texts of which the class's smallest id is reported; null ids join classes but never name one unless alone;
equal sets are told by 128 bits of hash, shingles and repeated texts by 64 (two of 10^9 texts agree by chance with a
probability of about 3 %, then one of them is read for the other's set);
an empty table gives an empty result; other columns are ignored.
"""

from __future__ import annotations

from bisect import bisect_right

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import MAX_KEYS, U64, broadcast_if_small, cut_lineage, mix64, row_key, row_slices, table, utf8_column, without
from .components import connected_components
from .shingles import shingle_sets

LOW_SHARE, SLICE = 0.4, 1 << 19  # a slice's arrays are about 40 times its bytes
#: Rows of one set from which its name is sent to them instead of joined by a shuffle.
HOT_COPIES = 200
_LOW = U64(int(LOW_SHARE * 2**64))


def least_overlap(n: Column, percent: int) -> Column:
    """The least overlap of a set of n with any partner, which has at least percent % of n shingles."""
    return F.ceil(F.lit(percent) * n / F.lit(100)).cast("int")


def _sets_of(batch, k: int):
    data, offsets = utf8_column(batch.column("text"))
    for a, b in row_slices(offsets, SLICE):
        yield a, shingle_sets(data[offsets[a] : offsets[b]], offsets[a : b + 1] - offsets[a], k)


def _signature(s: np.ndarray) -> tuple[int, int]:
    with np.errstate(over="ignore"):
        pair = np.array([mix64(np.sum(s, keepdims=True) + U64(len(s)))[0], np.sum(mix64(s ^ U64(0xA5A5A5A5A5A5A5A5)))], np.uint64)
    return tuple(int(x) for x in pair.view(np.int64))


def signatures(docs: DataFrame, k: int) -> DataFrame:
    """doc_id, th (hash of the text), n and the two halves of the set's signature, for each row."""
    keep = docs.select("doc_id", F.xxhash64("text").alias("th"), "text")
    schema = T.StructType([keep.schema["doc_id"], *T._parse_datatype_string("th long, n int, sid long, sid2 long").fields])

    def run(batches):
        for batch in batches:
            n, sid, sid2 = [], [], []
            for _, sets in _sets_of(batch, k):
                for s in sets:
                    n.append(len(s))
                    x, y = _signature(s)
                    sid.append(x)
                    sid2.append(y)
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), batch.column("th"), pa.array(n, pa.int32()), pa.array(sid, pa.int64()), pa.array(sid2, pa.int64())], names=schema.names)

    return keep.mapInArrow(run, schema)


def low_shingles(docs: DataFrame, k: int) -> DataFrame:
    """(sid, h) of the shingles in the low part of the hash range; a text repeated in a batch is told once."""

    def run(batches):
        for batch in batches:
            seen = set()
            for _, sets in _sets_of(batch, k):
                sids, hs = [], []
                for s in sets:
                    sid = _signature(s)[0]
                    if sid not in seen:
                        seen.add(sid)
                        hs.append(s[: int(np.searchsorted(s, _LOW))])
                        sids.append(np.full(len(hs[-1]), sid, np.int64))
                if hs:
                    yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(sids)), pa.array(np.concatenate(hs).view(np.int64))], names=["sid", "h"])

    return docs.select("text").mapInArrow(run, "sid long, h long")


def full_sets(numbered: DataFrame, k: int) -> DataFrame:
    """(num, n, hs) of each row (num, text)."""

    def run(batches):
        for batch in batches:
            nums = batch.column("num").to_numpy(zero_copy_only=False)
            for at, sets in _sets_of(batch, k):
                sizes = [len(s) for s in sets]
                hs = pa.ListArray.from_arrays(pa.array(np.concatenate([[0], np.cumsum(sizes)]).astype(np.int32)), pa.array(np.concatenate(sets).view(np.int64)))
                yield pa.RecordBatch.from_arrays([pa.array(nums[at : at + len(sets)]), pa.array(sizes, pa.int32()), hs], names=["num", "n", "hs"])

    return numbered.select("num", "text").mapInArrow(run, "num long, n int, hs array<long>")


class Trie:
    """Sets as rising rank sequences on compressed edges, probed and then inserted one by one.

    A node is a list: edge ranks, children by first rank, sets that end here, ranks below its edge at most, smallest size
    below, any set below, whether sets of several classes may be below.
    """

    EDGE, NEXT, ENDS, ROOM, LEAST, ANY, MIXED = range(7)

    def __init__(self, percent: int):
        self.percent, self.root = percent, [(), {}, [], 0, 1 << 60, None, False]
        self.sizes: list[int] = []
        self.up: list[int] = []

    def find(self, i: int) -> int:
        while self.up[i] != i:
            self.up[i] = self.up[self.up[i]]
            i = self.up[i]
        return i

    def new(self, size: int, same: int | None = None) -> int:
        """The number of a new set, in a class of its own or that of another set."""
        self.sizes.append(size)
        self.up.append(len(self.up) if same is None else same)
        return len(self.up) - 1

    def add(self, ranks: tuple[int, ...], size: int) -> int:
        """Probe with a set, join the classes that it links to, insert it; its number."""
        me = self.new(size)
        self.probe(me, ranks, size)
        self.insert(me, ranks, size)
        return me

    def probe(self, me: int, ranks: tuple[int, ...], size: int) -> None:
        if self.root[self.ANY] is None:
            return
        own, total, percent = set(ranks), len(ranks), self.percent
        stack = [(self.root, 0)]
        while stack:
            node, overlap = stack.pop()
            if not node[self.MIXED] and self.find(node[self.ANY]) == self.find(me):
                continue
            edge = node[self.EDGE]
            rest = total
            if edge:
                overlap += len(own.intersection(edge))
                rest = total - bisect_right(ranks, edge[-1])
            # the overlap that the smallest possible partner below needs
            other = max(node[self.LEAST], -(-percent * size // 100))
            need = -(-percent * (size + other) // (100 + percent))
            if overlap + min(rest, node[self.ROOM]) < need:
                continue
            for j in node[self.ENDS]:
                if 100 * overlap >= percent * (size + self.sizes[j] - overlap):
                    a, b = self.find(me), self.find(j)
                    self.up[max(a, b)] = min(a, b)
            stack.extend((child, overlap) for child in node[self.NEXT].values())

    def _touch(self, node: list, me: int, size: int, room: int) -> None:
        if node[self.ANY] is None:
            node[self.ANY] = me
        elif not node[self.MIXED] and self.find(node[self.ANY]) != self.find(me):
            node[self.MIXED] = True
        node[self.LEAST] = min(node[self.LEAST], size)
        node[self.ROOM] = max(node[self.ROOM], room)

    def insert(self, me: int, ranks: tuple[int, ...], size: int) -> None:
        node, at = self.root, 0
        self._touch(node, me, size, len(ranks))
        while at < len(ranks):
            child = node[self.NEXT].get(ranks[at])
            if child is None:
                node[self.NEXT][ranks[at]] = [ranks[at:], {}, [me], 0, size, me, False]
                return
            edge, same = child[self.EDGE], 0
            most = min(len(edge), len(ranks) - at)
            while same < most and edge[same] == ranks[at + same]:
                same += 1
            if same < len(edge):  # split the edge
                lower = [edge[same:], child[self.NEXT], child[self.ENDS], child[self.ROOM], child[self.LEAST], child[self.ANY], child[self.MIXED]]
                child[self.EDGE], child[self.NEXT], child[self.ENDS] = edge[:same], {edge[same]: lower}, []
                child[self.ROOM] += len(edge) - same
            at += same
            node = child
            self._touch(node, me, size, len(ranks) - at)
        node[self.ENDS].append(me)


def _join_group(rows: pa.Table, percent: int) -> pa.Table:
    """Links (num, root of its class) that a trie over the rows finds; the root is the most central set of the class."""
    lists = rows["toks"].combine_chunks()
    _, rank = np.unique(lists.flatten().to_numpy(), return_inverse=True)
    edges = np.concatenate([[0], np.cumsum(lists.value_lengths().to_numpy())])
    num, n = rows["num"].to_numpy(), rows["n"].to_numpy()
    trie, members = Trie(percent), []
    # sets without shingles of their own first: near copies then link to the common text
    for i in sorted(range(len(num)), key=lambda i: (n[i] - (edges[i + 1] - edges[i]), num[i])):
        trie.add(tuple(rank[edges[i] : edges[i + 1]].tolist()), int(n[i]))
        members.append(int(num[i]))
    pairs = [(members[i], members[trie.find(i)]) for i in range(len(members)) if trie.find(i) != i]
    return pa.table({"num": pa.array([x for x, _ in pairs], pa.int64()), "root": pa.array([y for _, y in pairs], pa.int64())})


def _cross_group(rows: pa.Table, percent: int) -> pa.Table:
    """Links (a, b) between classes: the rows to probe with meet a trie of the other rows, where a class is one already."""
    lists = rows["toks"].combine_chunks()
    _, rank = np.unique(lists.flatten().to_numpy(), return_inverse=True)
    edges = np.concatenate([[0], np.cumsum(lists.value_lengths().to_numpy())])
    n, cls, probing = rows["n"].to_numpy(), rows["cls"].to_pylist(), rows["probe"].to_pylist()
    trie, first = Trie(percent), {}
    for i in sorted(range(len(n)), key=lambda i: (probing[i], rows["num"][i].as_py())):
        ranks, size = tuple(rank[edges[i] : edges[i + 1]].tolist()), int(n[i])
        me = trie.new(size, first.get(cls[i]))
        first.setdefault(cls[i], me)
        if probing[i]:
            trie.probe(me, ranks, size)
        else:
            trie.insert(me, ranks, size)
    name = {i: c for c, i in first.items()}
    pairs = [(c, name[trie.find(i)]) for c, i in first.items() if trie.find(i) != i]
    return pa.table({"a": pa.array([x for x, _ in pairs], pa.int64()), "b": pa.array([y for _, y in pairs], pa.int64())})


def trie_roots(placed: DataFrame, sets: DataFrame, n_placed: int, percent: int) -> DataFrame:
    """(num, root) within each (grp, part) of placed sets (num, grp, part); the sets' shingles move once."""
    rows = sets.select("num", "n", "toks").join(broadcast_if_small(placed.select("num", "grp", "part"), n_placed, MAX_KEYS), "num")
    return rows.groupBy("grp", "part").applyInArrow(lambda rows: _join_group(rows, percent), "num long, root long")


def shingle_key(df: Column, h: Column) -> Column:
    """One number, never negative, that sorts by frequency (to 32,767, then equal) and then by hash."""
    return F.call_function("shiftleft", F.least(df, F.lit(32767)).cast("long"), F.lit(48)).bitwiseOR(F.shiftrightunsigned(h, 16))


def ordered_sets(docs: DataFrame, classes: DataFrame, k: int, percent: int) -> tuple[DataFrame, DataFrame]:
    """Steps 1 and 2: (num, sid, sid2) of the sets left after step 1, and (num, n, need, toks) of those that may have a partner.

    The shingles in toks are numbers of ``shingle_key``.
    """
    owners = low_shingles(docs, k).groupBy("h").agg(F.min("sid").alias("sid"), F.max("sid").alias("other"))
    alone = owners.where("sid = other").groupBy("sid").agg(F.count("*").alias("n_alone"))
    lacking = F.col("n") - least_overlap(F.col("n"), percent)  # shingles that a partner may lack
    alive = classes.join(alone, "sid", "left").where(F.coalesce("n_alone", F.lit(0)) <= lacking)
    alive = cut_lineage(alive.select("sid", "sid2", "th", F.monotonically_increasing_id().alias("num")))
    again = docs.select("text").withColumn("th", F.xxhash64("text")).join(broadcast_if_small(alive.select("th", "num"), alive.count(), MAX_KEYS), "th")
    # of repeated texts one stays; the shingles of a set are told once
    sets = cut_lineage(full_sets(again, k).dropDuplicates(["num"]))
    rows = sets.select("num", "n", F.explode("hs").alias("h"))
    owned = rows.groupBy("h").agg(F.count("*").alias("df"))
    toks = rows.join(owned.where("df > 1"), "h").groupBy("num").agg(F.sort_array(F.collect_list(shingle_key(F.col("df"), F.col("h")))).alias("toks"), F.first("n").alias("n"))
    need = least_overlap(F.col("n"), percent)
    return alive.select("num", "sid", "sid2"), cut_lineage(toks.withColumn("need", need).where(F.size("toks") >= F.col("need")))


def class_labels(sets: DataFrame, percent: int, chunk: int = 384) -> DataFrame:
    """Steps 3 and 4: (num, cls) of every set in a candidate group; equal cls is linked."""
    prefix = F.slice("toks", 1, F.size("toks") - F.col("need") + 1)
    tokens = cut_lineage(sets.select("num", "n", F.explode(prefix).alias("h")))
    leader = tokens.groupBy("h").agg(F.min("num").alias("b"), F.count("*").alias("c")).where("c > 1").drop("c")
    stars = tokens.join(leader, "h").select(F.col("num").alias("a"), "b").distinct()
    groups = connected_components(stars).toDF("num", "grp")
    sizes = groups.groupBy("grp").agg(F.ceil(F.count("*") / chunk).alias("chunks"))
    place = F.pmod(F.xxhash64("num", "chunks"), F.col("chunks")).alias("part")
    placed = cut_lineage(groups.join(sizes, "grp").select("num", "grp", "chunks", place))
    roots = trie_roots(placed, sets, placed.count(), percent)
    placed = cut_lineage(placed.join(roots, "num", "left").select("num", "grp", "chunks", F.coalesce("root", "num").alias("cls")))
    large = placed.where("chunks > 1").select("num", "grp", "cls")
    if large.limit(1).count() == 0:
        return placed.select("num", "cls")

    # one central set for each class of each chunk (its root); these again in chunks until one holds them
    heads = cut_lineage(large.where("num = cls").select("num", "grp"))
    merged = cut_lineage(heads.select(F.col("num").alias("cls"), F.col("num").alias("top")))
    before = None
    while True:
        sizes = heads.groupBy("grp").agg(F.ceil(F.count("*") / chunk).alias("chunks"))
        heads = cut_lineage(heads.join(sizes, "grp").select("num", "grp", "chunks", place))
        roots = cut_lineage(trie_roots(heads, sets, heads.count(), percent))
        merged = cut_lineage(merged.join(roots.toDF("top", "root"), "top", "left").select("cls", F.coalesce("root", "top").alias("top")))
        heads = heads.where("chunks > 1").join(roots, "num", "left_anti").select("num", "grp")
        heads = cut_lineage(heads)
        count = heads.count()
        if count == 0 or before is not None and count > 0.7 * before:
            break  # classes of many kinds: the last step compares them
        before = count

    large = cut_lineage(large.join(merged, "cls").select("num", "grp", F.col("top").alias("cls")))
    by_class = large.groupBy("grp", "cls").agg(F.count("*").alias("c"))
    main = by_class.groupBy("grp").agg(F.max_by("cls", F.struct("c", "cls")).alias("main"), F.count("*").alias("kinds")).where("kinds > 1")
    open_sets = large.join(main, "grp").withColumn("stray", F.col("cls") != F.col("main"))
    cuts = open_sets.groupBy("grp").agg(F.ceil(F.count("*") / chunk).alias("cm"), F.ceil(F.count_if("stray") / chunk).alias("cs"))
    open_sets = cut_lineage(open_sets.join(cuts, "grp").select("num", "grp", "cls", "stray", "cm", "cs"))
    every = lambda c: F.explode(F.sequence(F.lit(0).cast("long"), F.col(c) - 1))
    members = open_sets.select("num", "grp", "cls", every("cs").alias("i"), F.pmod(F.xxhash64("num"), F.col("cm")).alias("j"), F.lit(False).alias("probe"))
    strays = open_sets.where("stray").select("num", "grp", "cls", F.pmod(F.xxhash64("num"), F.col("cs")).alias("i"), every("cm").alias("j"), F.lit(True).alias("probe"))
    meet = cut_lineage(members.unionByName(strays))
    rows = sets.select("num", "n", "toks").join(broadcast_if_small(meet, meet.count(), MAX_KEYS), "num")
    late = rows.groupBy("grp", "i", "j").applyInArrow(lambda rows: _cross_group(rows, percent), "a long, b long")
    late = cut_lineage(late.distinct())
    small = placed.where("chunks = 1").select("num", "cls")
    if late.limit(1).count() == 0:
        return small.union(large.select("num", "cls"))
    final = connected_components(late).toDF("cls", "component")
    return small.union(large.join(final, "cls", "left").select("num", F.coalesce("component", "cls")))


def classes_of(docs: DataFrame, k: int = 5, percent: int = 80, chunk: int = 384) -> DataFrame:
    """doc_id, n_shingles and component_id of each row of docs, and th, the hash of its text."""
    rows = cut_lineage(signatures(docs, k))
    copies = F.count("*").alias("copies")
    classes = cut_lineage(rows.where("n > 0").groupBy("sid", "sid2").agg(F.min("doc_id").alias("first_id"), F.min("th").alias("th"), F.first("n").alias("n"), copies))
    alive, sets = ordered_sets(docs, classes, k, percent)
    labels = class_labels(sets, percent, chunk).join(alive, "num").select("sid", "sid2", "cls")
    named = cut_lineage(labels.join(classes.select("sid", "sid2", "first_id"), ["sid", "sid2"]))
    ids = named.groupBy("cls").agg(F.min("first_id").alias("linked_id"))
    linked = named.join(ids, "cls").select("sid", "sid2", "linked_id")
    names = classes.join(linked, ["sid", "sid2"], "left").select("sid", "sid2", F.coalesce("linked_id", "first_id").alias("component_id"), "copies")
    # the many rows of one set don't meet in one task: their names go to the rows
    names = cut_lineage(names)
    hot = names.where(F.col("copies") >= HOT_COPIES).drop("copies")
    hot = broadcast_if_small(hot, hot.count(), MAX_KEYS)
    rest = rows.join(hot, ["sid", "sid2"], "left_anti").join(names.where(F.col("copies") < HOT_COPIES).drop("copies"), ["sid", "sid2"], "left")
    out = rest.unionByName(rows.join(hot, ["sid", "sid2"]))
    own = F.when(F.col("n") > 0, F.col("component_id")).otherwise(F.col("doc_id"))
    return out.select("doc_id", F.col("n").cast("long").alias("n_shingles"), own.alias("component_id"), "th")


def one_of_each_class(docs: DataFrame, **options) -> DataFrame:
    """The rows of docs whose id names their class, and of repeated rows one; rows without id stay in a class without one."""
    found = classes_of(docs, **options).select(row_key(th=F.col("th")).alias("key"), "doc_id", "component_id")
    found = cut_lineage(found)
    kept = without(docs, found.where(~F.col("doc_id").eqNullSafe(F.col("component_id"))).select("key"))
    repeated = found.groupBy("key").agg(F.count("*").alias("c")).where("c > 1").select(F.col("key").alias("_key"))
    if repeated.limit(1).count() == 0:
        return kept
    repeated = cut_lineage(repeated)
    keyed = kept.withColumn("_key", row_key())
    some = broadcast_if_small(repeated, repeated.count(), MAX_KEYS)
    return keyed.join(some, "_key", "left_anti").union(keyed.join(some, "_key", "left_semi").dropDuplicates(["_key"])).drop("_key")


def op1_ngram_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return classes_of(table(spark, sf_dir, "documents")).drop("th")


def oracle() -> str:
    """DuckDB SQL by brute force over pairs that share a shingle, and a recursive closure of the links."""
    return r"""
with recursive d as (
  select row_number() over () rid, doc_id,
         regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') w
  from documents),
g as (select distinct rid, array_to_string(w[p + 1 : p + 5], ' ') g from (
        select rid, w, unnest(range(greatest(len(w) - 4, 1))) p from d where len(w) > 0)),
n as (select rid, count(*) n from g group by rid),
p as (select a.rid x, b.rid y, count(*) o from g a join g b on a.g = b.g and a.rid <> b.rid group by all),
l as (select x, y from p join n a on a.rid = x join n b on b.rid = y where 100 * o >= 80 * (a.n + b.n - o)),
r(x, y) as (select rid, rid from d union select r.x, l.y from r join l on r.y = l.x),
c as (select r.x rid, min(e.doc_id) component_id from r join d e on e.rid = r.y group by r.x)
select doc_id, coalesce(n, 0)::bigint n_shingles, component_id from d left join n using (rid) join c using (rid)"""
