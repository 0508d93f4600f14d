"""Sets of regions that fit one disc of a given diameter, and the sets that are pairwise near."""

from __future__ import annotations

import math

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

TOLERANCE = 1e-9


def neighbours(regions: DataFrame, delta: float) -> DataFrame:
    """Ordered pairs (a, b, dx, dy, dist) of centres at most delta apart: cells of size delta, nine of them to look in."""
    cell = lambda c: F.floor(F.col(c) / delta).cast("long")
    left = regions.select(F.col("region_id").alias("a"), F.col("cx").alias("ax"), F.col("cy").alias("ay"), cell("cx").alias("gx"), cell("cy").alias("gy"))
    steps = F.array(*[F.struct(F.lit(i).alias("i"), F.lit(j).alias("j")) for i in (-1, 0, 1) for j in (-1, 0, 1)])
    right = regions.select(F.col("region_id").alias("b"), "cx", "cy", F.explode(steps).alias("s"))
    right = right.select("b", "cx", "cy", (cell("cx") + F.col("s.i")).alias("gx"), (cell("cy") + F.col("s.j")).alias("gy"))
    dx, dy = F.col("cx") - F.col("ax"), F.col("cy") - F.col("ay")
    pairs = left.join(right, ["gx", "gy"]).where("a <> b").select("a", "b", dx.alias("dx"), dy.alias("dy"), F.sqrt(dx * dx + dy * dy).alias("dist"))
    return pairs.where(F.col("dist") <= delta)


def arcs(pairs: DataFrame, delta: float) -> DataFrame:
    """For each anchor and neighbour, the bearings of discs through the anchor that cover the neighbour: mid and half width."""
    half = F.acos(F.least(F.col("dist") / delta, F.lit(1.0)))
    return pairs.select("a", "b", F.atan2("dy", "dx").alias("mid"), F.when(F.col("dist") == 0, F.lit(math.pi)).otherwise(half).alias("half"))


def sweep_sql(pairs: DataFrame, delta: float) -> DataFrame:
    """Sets (members) met when a disc turns around each anchor: what covers the bearing at which some arc opens."""
    x = arcs(pairs, delta)
    opening = x.select("a", F.col("b").alias("opens"), (F.col("mid") - F.col("half")).alias("at"))
    turn = 2 * math.pi
    off = F.col("at") - F.col("mid")
    off = F.abs(off - turn * F.floor(off / turn + 0.5))
    covered = opening.join(x, "a").where((F.col("b") == F.col("opens")) | (off <= F.col("half") + TOLERANCE))
    sets = covered.groupBy("a", "opens").agg(F.collect_set("b").alias("bs"))
    return sets.select(F.array_sort(F.array_distinct(F.concat("bs", F.array("a")))).alias("members"))


def turn_disc(anchor: int, ids, mids, halves, emit: str = "maximal") -> list[list[int]]:
    """The same for one anchor by a circular sweep over sorted openings and closings.

    ``maximal``: a set is told when an arc closes after one has opened; ``all``: at every opening.
    """
    turn = 2 * math.pi
    always = [i for i, h in zip(ids, halves, strict=True) if h >= math.pi]
    events, open_now = [], set()
    for i, m, h in zip(ids, mids, halves, strict=True):
        if h >= math.pi:
            continue
        start, end = (m - h) % turn, (m - h) % turn + 2 * h + TOLERANCE
        events.append((start, 0, i))
        if end >= turn:  # open at bearing 0 as well
            open_now.add(i)
            end -= turn
        events.append((end, 1, i))
    out, grown = [], False
    tell = lambda: out.append(sorted({anchor, *always, *open_now}))
    for _, closing, i in sorted(events):
        if closing:
            if grown and emit == "maximal":
                tell()
            grown = False
            open_now.discard(i)
        else:
            open_now.add(i)
            grown = True
            if emit == "all":
                tell()
    if grown and emit == "maximal" or not events and always:
        tell()
    return out


def sweep(pairs: DataFrame, delta: float, emit: str = "maximal") -> DataFrame:
    """Sets of all anchors; the pairs of an anchor (its neighbours only) meet in one call."""

    def run(rows: pd.DataFrame) -> pd.DataFrame:
        sets = turn_disc(int(rows["a"].iloc[0]), rows["b"].tolist(), rows["mid"].tolist(), rows["half"].tolist(), emit)
        return pd.DataFrame({"members": pd.Series(sets, dtype=object)})

    return arcs(pairs, delta).groupBy("a").applyInPandas(run, "members array<long>")


def cliques(regions: DataFrame, pairs: DataFrame) -> DataFrame:
    """Maximal sets of pairwise near regions (the literal criterion). An anchor gets its neighbours' neighbour lists."""
    lists = pairs.groupBy("a").agg(F.collect_set("b").alias("bs"))
    near = pairs.select("a", "b").join(lists.withColumnRenamed("a", "b").withColumnRenamed("bs", "of_b"), "b")

    def run(rows: pd.DataFrame) -> pd.DataFrame:
        anchor = int(rows["a"].iloc[0])
        adjacent = {int(b): set(map(int, x)) for b, x in zip(rows["b"], rows["of_b"], strict=True)}
        out: list[list[int]] = []

        def grow(clique, candidates, done):
            if not candidates and not done:
                out.append(sorted(clique))
                return
            pivot = max(candidates | done, key=lambda v: len(adjacent[v] & candidates))
            for v in sorted(candidates - adjacent[pivot]):
                grow([*clique, v], candidates & adjacent[v], done & adjacent[v])
                candidates = candidates - {v}
                done = done | {v}

        # the anchor is the smallest member, so each clique is found once
        grow([anchor], {b for b in adjacent if b > anchor}, {b for b in adjacent if b < anchor})
        return pd.DataFrame({"members": pd.Series(out, dtype=object)})

    return near.groupBy("a").applyInPandas(run, "members array<long>")


def canonical(sets: DataFrame, regions: DataFrame, drop_subsets: bool = True) -> DataFrame:
    """Distinct sets, without those inside another one; regions in no set stand alone. A set and its supersets meet by a shared member."""
    sets = sets.distinct()
    alone = regions.select(F.array("region_id").alias("members"))
    sets = sets.union(alone).distinct()
    if drop_subsets:
        large = sets.select(F.explode("members").alias("m"), F.col("members").alias("larger"))
        small = sets.withColumn("m", F.get("members", 0))
        inside = (F.size("larger") > F.size("members")) & (F.size(F.array_except("members", "larger")) == 0)
        covered = small.join(large, "m").where(inside).select("members").distinct()
        sets = sets.join(covered, "members", "left_anti")
    return sets.select(F.xxhash64("members").alias("set_id"), "members")


def turned_sets(dist: np.ndarray, mid: np.ndarray, delta: float) -> np.ndarray:
    """``turn_disc`` of one anchor, for all neighbours at once: a row of booleans over them (the anchor is one) for each set."""
    always = dist == 0
    turn, at = 2 * math.pi, np.flatnonzero(~always)
    if not len(at):
        return np.ones((1, len(dist)), bool)
    half = np.arccos(np.minimum(dist[at] / delta, 1.0))
    start = np.mod(mid[at] - half, turn)
    end = start + 2 * half + TOLERANCE
    wraps = end >= turn
    times = np.concatenate([start, np.where(wraps, end - turn, end)])
    closing = np.repeat([False, True], len(at))
    order = np.lexsort((np.tile(at, 2), closing, times))
    place = np.empty(len(order), np.int64)
    place[order] = np.arange(len(order))
    opens, closes = place[: len(at)], place[len(at) :]
    # a set is told when an arc closes right after one has opened; the circle's first events follow its last opening
    closing = closing[order]
    told = np.flatnonzero(closing[1:] & ~closing[:-1]) + 1
    if not closing[-1]:
        told = np.append(told, len(order))
    t = told[:, None]
    out = np.ones((len(told), len(dist)), bool)
    out[:, at] = np.where(wraps, (t <= closes) | (opens < t), (opens < t) & (t <= closes))
    return out


def _cell_sets(x: np.ndarray, y: np.ndarray, core: np.ndarray, near: np.ndarray, delta: float) -> list[np.ndarray]:
    """The maximal sets (places by number) whose first place is in the core; ``near`` tells the places that may anchor them."""
    found: dict[bytes, None] = {}
    for a in np.flatnonzero(near):
        dx, dy = x - x[a], y - y[a]
        dist = np.sqrt(dx * dx + dy * dy)
        b = np.flatnonzero(dist <= delta).astype(np.int32)
        for row in turned_sets(dist[b], np.arctan2(dy[b], dx[b]), delta):
            found[b[row].tobytes()] = None
    sets = [np.frombuffer(m, np.int32) for m in found]
    sizes = np.array([len(m) for m in sets])
    edges = np.concatenate([[0], np.cumsum(sizes)])
    members, owner = np.concatenate(sets), np.repeat(np.arange(len(sets)), sizes)
    order = np.argsort(members, kind="stable")
    first = np.searchsorted(members[order], np.arange(len(x) + 1))
    column, out = np.zeros(len(x), np.int64), []
    for m in np.flatnonzero(core):
        # a set and what lies around it hold the set's first place
        holding = owner[order[first[m] : first[m + 1]]]
        mine = np.flatnonzero(members[edges[holding]] == m)
        if not len(mine):
            continue
        of = np.repeat(np.arange(len(holding)), sizes[holding])
        all_members = members[np.repeat(edges[holding] - np.concatenate([[0], np.cumsum(sizes[holding])[:-1]]), sizes[holding]) + np.arange(len(of))]
        used = np.unique(all_members)
        column[used] = np.arange(len(used))
        bits = np.zeros((len(holding), -(-len(used) // 64) * 64), bool)
        bits[of, column[all_members]] = True
        bits = np.packbits(bits, axis=1).view(np.uint64)
        for i in mine:
            larger = np.flatnonzero(sizes[holding] > sizes[holding[i]])
            for w in np.flatnonzero(bits[i]):
                larger = larger[bits[larger, w] & bits[i, w] == bits[i, w]]
                if not len(larger):
                    out.append(sets[holding[i]])
                    break
    return out


def maximal_sets(regions: DataFrame, delta: float, cells: float = 3.0) -> DataFrame:
    """(members) of the sweep's sets that lie in no other, and of regions in none, by cells of ``cells`` times delta.

    All sets around a set have an anchor within delta of its first member, and an anchor's neighbours are within delta
    again: places are copied to the cells within two delta, and each set is told by the cell of its first member alone. So
    no set is ever moved. Regions at one place are one until the end.
    """
    side = cells * delta
    stands = lambda c: F.coalesce(F.abs(F.col(c)) < float("inf"), F.lit(False))
    nowhere = regions.where(~(stands("cx") & stands("cy"))).select(F.array(F.col("region_id").cast("long")).alias("members")).distinct()
    places = regions.where(stands("cx") & stands("cy")).groupBy("cx", "cy").agg(F.array_sort(F.collect_set(F.col("region_id").cast("long"))).alias("ids"))
    at = lambda c, d: F.floor((F.col(c) + d) / side).cast("long")
    reach = 2 * delta * (1 + 1e-6)
    spread = lambda c: F.explode(F.sequence(at(c, -reach), at(c, reach)))
    rows = places.withColumn("gx", spread("cx")).withColumn("gy", spread("cy"))

    def run(rows: pd.DataFrame) -> pd.DataFrame:
        rows = rows.assign(first=[i[0] for i in rows["ids"]]).sort_values(["first", "cx", "cy"])
        x, y, ids = rows["cx"].to_numpy(), rows["cy"].to_numpy(), rows["ids"].tolist()
        gx, gy = rows["gx"].iloc[0], rows["gy"].iloc[0]
        core = (np.floor(x / side) == gx) & (np.floor(y / side) == gy)
        if not core.any():
            return pd.DataFrame({"members": pd.Series([], dtype=object)})
        wide = delta * (1 + 1e-6)
        near = (x >= x[core].min() - wide) & (x <= x[core].max() + wide) & (y >= y[core].min() - wide) & (y <= y[core].max() + wide)
        sets = _cell_sets(x, y, core, near, delta)
        return pd.DataFrame({"members": pd.Series([np.unique(np.concatenate([ids[p] for p in s])) for s in sets], dtype=object)})

    return rows.groupBy("gx", "gy").applyInPandas(run, "members array<long>").union(nowhere)


def disc_sets(regions: DataFrame, delta: float, emit: str = "maximal", impl: str = "sweep") -> DataFrame:
    if emit == "maximal" and impl == "sweep":
        return maximal_sets(regions, delta).select(F.xxhash64("members").alias("set_id"), "members")
    pairs = neighbours(regions, delta)
    sets = sweep_sql(pairs, delta) if impl == "sql" else sweep(pairs, delta, emit)
    return canonical(sets, regions, drop_subsets=emit == "maximal")


def clique_sets(regions: DataFrame, delta: float) -> DataFrame:
    return canonical(cliques(regions, neighbours(regions, delta)), regions)
