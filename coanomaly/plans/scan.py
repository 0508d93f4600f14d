"""The collective scan: score candidates, keep the skyline, prune what can't reach it.

A candidate is a subset of the entries of one region set over consecutive slots, kept as a bit mask beside the evidence of
its entries, so scoring a subset is arithmetic on one row: no join, no shuffle. Brute force scores all subsets of at most
``max_entries`` entries. The pruned scan has two passes: the full sets and the single entries give a first skyline, which is
sent to all rows; then each row goes from its full set downwards, level by level, with that skyline and its own.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.numerics import chi2_cdf_np
from ..operators import skyline
from ..sources.io import checkpoint
from ..spec import ScanConfig

#: Points of a scan's skyline that pruning gets at most, and subsets scored at once. Fewer points prune less, never more.
MAX_PRUNERS, AT_ONCE = 2000, 1 << 15
#: Entries that a bit mask holds.
MASK_BITS = 62
EVIDENCE = "region_id long, slot long, x array<double>, lam array<double>, sq array<double>, n array<double>, top array<double>"


def extra_of(config: ScanConfig) -> list[str]:
    """What the families of the consistent sources need beside counts and rates."""
    found = {s.family for s in config.sources if s.consistent}
    return [column for column, family in (("var", "gaussian"), ("pzero", "zip")) if family in found]


def entry_evidence(scored: DataFrame, config: ScanConfig, scan: str = "scan_ts") -> DataFrame:
    """One row for each (scan, region, slot) from rows (source, prop, category, x, lam, degree): counts and rates of consistent
    sources in category order, and for the others the sum of squares, number and maximum of the degrees. Where a
    consistent source is Gaussian or zero-inflated the rows have var or pzero too."""
    shared = [(s.name, c) for s in config.sources if s.consistent for c in s.categories]
    own = [s.name for s in config.sources if not s.consistent]
    pick = lambda f, name, c, default: F.coalesce(f(F.when((F.col("source") == name) & (F.col("category") == c), F.col(default))), F.lit(0.0))
    of = lambda f, name, e: F.coalesce(f(F.when(F.col("source") == name, e)), F.lit(0.0))
    none = F.array().cast("array<double>")
    arr = lambda xs: F.array(*xs) if xs else none
    return scored.groupBy(scan, "region_id", "slot").agg(
        arr([pick(F.sum, s, c, "x") for s, c in shared]).alias("x"), arr([pick(F.sum, s, c, "lam") for s, c in shared]).alias("lam"),
        arr([of(F.sum, s, F.col("degree") * F.col("degree")) for s in own]).alias("sq"), arr([of(F.count, s, F.col("degree")).cast("double") for s in own]).alias("n"),
        arr([of(F.max, s, F.col("degree")) for s in own]).alias("top"), *[arr([pick(F.sum, s, c, e) for s, c in shared]).alias(e) for e in extra_of(config)],
    )


def seed(evidence: DataFrame, sets: DataFrame, config: ScanConfig, scan: str = "scan_ts") -> DataFrame:
    """(scan, set_id, start_slot, entries): each region set with each run of ``span_slots`` consecutive slots of a scan."""
    where = sets.select("set_id", F.explode("members").alias("region_id"))
    back = F.array(*map(F.lit, range(config.span_slots)))
    rows = evidence.join(where, "region_id").withColumn("b", F.explode(back)).withColumn("start_slot", F.col("slot") - F.col("b"))
    item = F.struct("slot", "region_id", "x", "lam", "sq", "n", "top", *extra_of(config))
    out = rows.groupBy(scan, "set_id", "start_slot").agg(F.sort_array(F.collect_list(item)).alias("entries"))
    whole = F.size(F.array_distinct(F.transform("entries", lambda e: e.slot))) == config.span_slots
    guard = F.when(F.size("entries") > MASK_BITS, F.raise_error(F.lit(f"a candidate has more than {MASK_BITS} entries"))).otherwise(F.lit(True))
    return out.where(whole & guard)


class Scorer:
    """Degrees of many subsets of one row's entries at once: bit matrix times evidence, by each source's family."""

    def __init__(self, config: ScanConfig):
        self.config = config

    def _poisson(self, bits, x, lam):
        """Statistics of the subsets with one multiplier, and each entry's with its own: no multiplier beats the sum of these."""
        def stat(x, lam):
            lam = np.maximum(lam, self.config.floor)
            return np.maximum(2 * (np.where(x > 0, x * np.log(np.where(x > 0, x, 1.0) / lam), 0.0) - x + lam), 0.0)

        return stat(bits @ x, bits @ lam), stat(x, lam)

    def _zip(self, bits, x, lam, pzero):
        """The same with extra zeros: an entry of zero is likeliest, and certain, at multiplier 0."""
        lam = np.maximum(lam, self.config.floor)
        with np.errstate(divide="ignore"):
            extra, left = np.log(pzero), np.log1p(-pzero)
        zero = lambda i, p: np.logaddexp(extra[i], left[i] - lam[i] * p)
        total, seen = bits @ x, x > 0
        p = total / np.maximum(bits @ lam, self.config.floor)
        gain = np.where(total > 0, total * np.log(np.where(total > 0, p, 1.0)), 0.0) - (p - 1) * (bits @ np.where(seen, lam, 0.0))
        for i in range(len(x)):
            gain += bits[:, i : i + 1] * np.where(seen[i], 0.0, zero(i, p) - zero(i, 1.0))
        positive = 2 * (np.where(seen, x * np.log(np.where(seen, x, 1.0) / lam), 0.0) - x + lam)
        own = np.where(seen, positive, -2 * np.logaddexp(extra, left - lam))
        return np.maximum(2 * gain, 0.0), np.maximum(own, 0.0)

    def _gaussian(self, bits, x, mu, var):
        """The same with means p * mu and variances p * var; no multiplier is below the floor."""
        mu, var = np.maximum(mu, self.config.floor), np.maximum(var, self.config.floor)

        def gain(p, a, m, n):
            return np.maximum(a + m - a / p - p * m - n * np.log(p), 0.0)

        a, m = x * x / var, mu * mu / var
        n = bits.sum(1, keepdims=True)
        shared = np.maximum((bits @ x) / np.maximum(bits @ mu, self.config.floor), self.config.floor)
        best = np.maximum(2 * a / (1 + np.sqrt(1 + 4 * m * a)), self.config.floor)
        return gain(shared, bits @ a, bits @ m, n), gain(best, a, m, 1.0)

    def __call__(self, masks: np.ndarray, entries) -> tuple[np.ndarray, np.ndarray]:
        """(degrees, upper bounds of the degrees of all their subsets), a column for each source."""
        stack = lambda name: np.array([list(e[name]) for e in entries], float)
        bits = ((masks[:, None] >> np.arange(len(entries))) & 1).astype(float)
        x, lam, sq, n, top = map(stack, ("x", "lam", "sq", "n", "top"))
        extra = {e: stack(e) for e in extra_of(self.config)}
        od, up, at, flow = [], [], 0, 0
        for s in self.config.sources:
            if s.consistent:
                cut = slice(at, at := at + len(s.categories))
                df = len(s.categories) if self.config.df == "categories" else 1
                if s.family == "zip":
                    together, alone = self._zip(bits, x[:, cut], lam[:, cut], extra["pzero"][:, cut])
                elif s.family == "gaussian":
                    together, alone = self._gaussian(bits, x[:, cut], lam[:, cut], extra["var"][:, cut])
                else:
                    together, alone = self._poisson(bits, x[:, cut], lam[:, cut])
                od.append(chi2_cdf_np(together.sum(1), df))
                up.append(chi2_cdf_np(bits @ alone.sum(1), df))
            else:
                od.append(np.sqrt(np.divide(bits @ sq[:, flow], b := bits @ n[:, flow], out=np.zeros(len(masks)), where=b > 0)))
                up.append((bits * top[:, flow]).max(1) if self.config.bound == "max" else od[-1])
                flow += 1
        # nine digits: equal degrees stay equal whatever the order of sums; a bound is never below the degree that it bounds
        od = np.round(np.column_stack(od), 9)
        return od, np.maximum(np.round(np.column_stack(up), 9), od)


_CANDIDATE = "set_id long, start_slot long, mask long, entries string, od array<double>"


def _name(entries, mask: int) -> str:
    return ";".join(f"{e['region_id']}@{e['slot']}" for i, e in enumerate(entries) if mask >> i & 1)


def _rows(scan_value, row, masks, od) -> pd.DataFrame:
    return pd.DataFrame({"scan_ts": scan_value, "set_id": row.set_id, "start_slot": row.start_slot, "mask": masks, "entries": [_name(row.entries, int(m)) for m in masks], "od": list(od)})


def brute_force(seeds: DataFrame, config: ScanConfig) -> DataFrame:
    """The skyline of all subsets: each row's own skyline first, then over all rows. A candidate may have ``max_entries`` entries."""
    schema = f"scan_ts long, {_CANDIDATE}"
    most = config.max_entries
    guard = F.when(F.size("entries") > most, F.raise_error(F.lit(f"a candidate has more than {most} entries"))).otherwise(F.lit(True))
    seeds = seeds.where(guard)

    def run(frames):
        score = Scorer(config)
        for frame in frames:
            for row in frame.itertuples(index=False):
                masks = np.arange(1, 1 << len(row.entries), dtype=np.int64)
                od, _ = score(masks, row.entries)
                keep = skyline.undominated(od, config.dominance)
                yield _rows(row.scan_ts, row, masks[keep], od[keep])

    local = seeds.mapInPandas(run, schema).dropDuplicates(["scan_ts", "entries"])
    return skyline.batch(local, by="scan_ts", dominance=config.dominance)


def all_candidates(seeds: DataFrame) -> int:
    """How many subsets a scan without pruning scores."""
    return seeds.select(F.sum(F.call_function("shiftleft", F.lit(1).cast("long"), F.size("entries")) - 1)).first()[0] or 0


def children(alive: np.ndarray, n: int, size: int) -> np.ndarray:
    """Masks of ``size - 1`` of n entries all of whose supersets of ``size`` entries are alive: subsets of a mask that
    died on whatever level have a superset that isn't."""
    less = alive[:, None] & ~(np.int64(1) << np.arange(n, dtype=np.int64))
    found, times = np.unique(less[less != alive[:, None]], return_counts=True)
    return found[(times == n - size + 1) & (found > 0)]


def _descend(row, score: Scorer, pruners: np.ndarray, config: ScanConfig, aggressive: bool):
    """(masks and degrees of the row's own skyline, how many subsets were scored), level by level."""
    n, scored = len(row.entries), 0
    alive = np.array([(1 << n) - 1], np.int64)
    best, degrees = np.empty(0, np.int64), np.empty((0, len(config.sources)))
    for size in range(n, 0, -1):
        parts = [score(alive[i : i + AT_ONCE], row.entries) for i in range(0, len(alive), AT_ONCE)]
        if not parts:
            break
        od, up = (np.concatenate(x) for x in zip(*parts, strict=True))
        scored += len(alive)
        best, degrees = np.concatenate([best, alive]), np.concatenate([degrees, od])
        keep = skyline.undominated(degrees, config.dominance)
        best, degrees = best[keep], degrees[keep]
        strongest = degrees[np.argsort(-degrees.sum(1), kind="stable")[:MAX_PRUNERS]]
        reach = od if aggressive else up
        dead = skyline.dominated_by(reach, pruners, config.dominance) | skyline.dominated_by(reach, strongest, config.dominance)
        alive = children(alive[~dead], n, size)
    return best, degrees, scored


def run(seeds: DataFrame, config: ScanConfig, aggressive: bool = False) -> tuple[DataFrame, int]:
    """The skyline, and how many subsets were scored on the way down (the first pass aside).

    A mask whose upper bound the skyline so far dominates takes all its subsets with it. With ``bound="max"`` this is the
    brute-force skyline. ``aggressive`` also leaves the subsets of masks that are dominated themselves (lossy).
    ``emit="on_insert"`` needs one order of all candidates and goes by ``run_by_levels``.
    """
    if config.emit == "on_insert":
        return run_by_levels(seeds, config, aggressive)
    seeds = checkpoint(seeds)  # both passes read it
    schema = f"scan_ts long, {_CANDIDATE}"

    def first(frames):
        score = Scorer(config)
        for frame in frames:
            for row in frame.itertuples(index=False):
                n = len(row.entries)
                masks = np.unique(np.array([(1 << n) - 1, *(1 << i for i in range(n))], np.int64))
                od, _ = score(masks, row.entries)
                keep = skyline.undominated(od, config.dominance)
                yield _rows(row.scan_ts, row, masks[keep], od[keep])

    start = skyline.batch(seeds.mapInPandas(first, schema), by="scan_ts", dominance=config.dominance)
    order = Window.partitionBy("scan_ts").orderBy(F.desc(F.aggregate("od", F.lit(0.0), lambda a, v: a + v)), "set_id", "start_slot", "mask")
    points: dict = {}
    for r in start.withColumn("i", F.row_number().over(order)).where(F.col("i") <= MAX_PRUNERS).select("scan_ts", "od").collect():
        points.setdefault(r["scan_ts"], []).append(list(r["od"]))
    shared = seeds.sparkSession.sparkContext.broadcast({k: np.unique(np.array(v), axis=0) for k, v in points.items()})

    def down(frames):
        score, none = Scorer(config), np.empty((0, len(config.sources)))
        for frame in frames:
            for row in frame.itertuples(index=False):
                masks, od, scored = _descend(row, score, shared.value.get(row.scan_ts, none), config, aggressive)
                out = _rows(row.scan_ts, row, masks, od)
                out["scored"] = [scored] + [0] * (len(masks) - 1)
                yield out

    found = checkpoint(seeds.mapInPandas(down, f"{schema}, scored long"))
    n_scored = found.agg(F.sum("scored")).first()[0] or 0
    local = found.drop("scored").dropDuplicates(["scan_ts", "entries"])
    return checkpoint(skyline.batch(local, by="scan_ts", dominance=config.dominance)), n_scored


def run_by_levels(seeds: DataFrame, config: ScanConfig, aggressive: bool = False) -> tuple[DataFrame, int]:
    """The skyline by levels of all rows together, and how many subsets were scored.

    Round by round: score the frontier, merge it into the skyline, leave out the subsets of each mask whose upper bound
    the skyline dominates, and go on with the other masks less one entry. With ``bound="max"`` and ``emit="final"`` this
    is the brute-force skyline. ``aggressive`` also leaves the subsets of masks that are dominated themselves (lossy).
    A mask leaves the frontier once scored, so the rounds end after as many as a set has entries.
    """
    full = F.call_function("shiftleft", F.lit(1).cast("long"), F.size("entries")) - 1
    frontier = checkpoint(seeds.select("scan_ts", "set_id", "start_slot", "entries", F.array(full).alias("masks"), F.array().cast("array<long>").alias("pruned")))
    types = frontier.schema
    sky = told = None
    n_scored = 0

    def score_rows(frames):
        score = Scorer(config)
        for frame in frames:
            for row in frame.itertuples(index=False):
                masks = np.array(row.masks, dtype=np.int64)
                od, _ = score(masks, row.entries)
                keep = skyline.undominated(od, config.dominance)
                yield _rows(row.scan_ts, row, masks[keep], od[keep])

    while True:
        count = frontier.agg(F.sum(F.size("masks"))).first()[0]
        if not count:
            break
        n_scored += count
        found = frontier.mapInPandas(score_rows, f"scan_ts long, {_CANDIDATE}")
        found = found if sky is None else found.unionByName(sky)
        sky = checkpoint(skyline.batch(found.dropDuplicates(["scan_ts", "entries"]), by="scan_ts", dominance=config.dominance))
        if config.emit == "on_insert":
            told = sky if told is None else checkpoint(told.union(sky).dropDuplicates(["scan_ts", "entries"]))
        strongest = sky.select("scan_ts", "od").orderBy(F.desc(F.aggregate("od", F.lit(0.0), lambda a, v: a + v))).limit(MAX_PRUNERS).collect()
        points: dict = {}
        for r in strongest:
            points.setdefault(r["scan_ts"], []).append(list(r["od"]))
        shared = seeds.sparkSession.sparkContext.broadcast({k: np.array(v) for k, v in points.items()})

        def descend(frames, shared=shared):
            score = Scorer(config)
            for frame in frames:
                masks_out, pruned_out = [], []
                for row in frame.itertuples(index=False):
                    masks = np.array(row.masks, dtype=np.int64)
                    od, up = score(masks, row.entries)
                    pruners = shared.value.get(row.scan_ts, np.empty((0, od.shape[1])))
                    dead = skyline.dominated_by(od if aggressive else up, pruners, config.dominance)
                    gone = list(row.pruned) + masks[dead].tolist()
                    children = {int(m) & ~(1 << i) for m in masks[~dead] for i in range(len(row.entries)) if int(m) >> i & 1}
                    children.discard(0)
                    masks_out.append(sorted(c for c in children if not any(c & g == c for g in gone)))
                    pruned_out.append(gone)
                out = frame.copy()
                out["masks"], out["pruned"] = masks_out, pruned_out
                yield out[[len(m) > 0 for m in masks_out]]

        frontier = checkpoint(frontier.mapInPandas(descend, types))
    if sky is None:
        return seeds.sparkSession.createDataFrame([], f"scan_ts long, {_CANDIDATE}"), 0
    return (told if config.emit == "on_insert" else sky), n_scored
