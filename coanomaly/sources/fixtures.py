"""The experiment inputs on the given tables: an events clock, trade flows by week, points, and injected events."""

from __future__ import annotations

from dataclasses import replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators import distributions, entries, ratio
from ..operators.regions import lattice
from ..spec import ScanConfig, SourceSpec
from .io import table

# events clock: two-hour slots of January 2024
FIRST, HISTORY_END, SCAN_FIRST, SCAN_LAST = 236676, 236676 + 347, 236676 + 355, 236676 + 359
TEN = tuple(str(c) for c in range(10))
EVENT_SOURCES = (SourceSpec("A", ("in", "out")), SourceSpec("B", ("in", "out")), SourceSpec("C", ("-",), TEN, consistent=True))
EVENT_CONFIG = ScanConfig(EVENT_SOURCES, delta_d=300.0)
KINDS = {"view": ("A", "in"), "click": ("A", "out"), "signup": ("B", "in"), "purchase": ("B", "out"), "error": ("C", "-")}
# trade flows: weeks since 1995
WEEK0, WEEK, TRADE_HISTORY_END, TRADE_SCAN_FIRST, TRADE_SCAN_LAST = 788918400, 604800, 299, 300, 349
SEGMENTS = ("AUTOMOBILE", "BUILDING", "FURNITURE", "HOUSEHOLD", "MACHINERY")
TRADE_SOURCES = (SourceSpec("A", ("in", "out"), family="gaussian"), SourceSpec("B", ("in", "out"), family="gaussian"), SourceSpec("C", ("-",), SEGMENTS, consistent=True, family="zip"))
TRADE_CONFIG = ScanConfig(TRADE_SOURCES, delta_d=300.0)


def nations(spark: SparkSession, sf_dir: str) -> DataFrame:
    return lattice(table(spark, sf_dir, "nation"), "n_nationkey", 5)


def users(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Users as regions on a square lattice: as many regions as a city has."""
    ids = table(spark, sf_dir, "events").select("user_id").distinct()
    width = int(max(1, ids.count()) ** 0.5 + 0.999999)
    return lattice(ids, "user_id", width)


def event_instances(spark: SparkSession, sf_dir: str, by_user: bool = False) -> DataFrame:
    """Events as instances: flows A and B with two properties, the categorical source C with ten categories."""
    events = table(spark, sf_dir, "events")
    case_source, case_prop = F.lit(None).cast("string"), F.lit(None).cast("string")
    for kind, (source, prop) in KINDS.items():
        case_source = F.when(F.col("event_type") == kind, source).otherwise(case_source)
        case_prop = F.when(F.col("event_type") == kind, prop).otherwise(case_prop)
    category = F.when(F.col("event_type") == "error", (F.get_json_object("props", "$.k").cast("long") % 10).cast("string")).otherwise("-")
    out = events.select("user_id", "event_id", F.col("ts").cast("timestamp").alias("ts"), case_source.alias("source"), case_prop.alias("prop"), category.alias("category"), F.lit(1.0).alias("weight")).where("source is not null")
    if by_user:
        return out.withColumnRenamed("user_id", "region_id")
    where = table(spark, sf_dir, "customer").select(F.col("c_custkey").alias("user_id"), F.col("c_nationkey").cast("long").alias("region_id"))
    return out.join(where, "user_id")


def event_entries(spark: SparkSession, sf_dir: str, by_user: bool = False) -> DataFrame:
    return entries.project(event_instances(spark, sf_dir, by_user))


def event_keys(spark: SparkSession) -> DataFrame:
    rows = [(s.name, p, c) for s in EVENT_SOURCES for p in s.props for c in s.categories]
    return spark.createDataFrame(rows, "source string, prop string, category string")


def event_shares(entry_rows: DataFrame, last: int = HISTORY_END, prior: float = 0.1) -> DataFrame:
    """Share of each category of C in each region's history counts, smoothed: the count-based estimate."""
    seen = entry_rows.where((F.col("source") == "C") & F.col("slot").between(FIRST, last)).groupBy("region_id", "category").agg(F.sum("x").alias("n"))
    total = seen.groupBy("region_id").agg(F.sum("n").alias("total"))
    frame = total.withColumn("category", F.explode(F.array(*map(F.lit, TEN))))
    out = frame.join(seen, ["region_id", "category"], "left")
    return out.select("region_id", "category", ((F.coalesce("n", F.lit(0.0)) + prior) / (F.col("total") + 10 * prior)).alias("share"))


def event_rates(entry_rows: DataFrame, shares: DataFrame | None = None, last: int = HISTORY_END, per_day: int = 12) -> DataFrame:
    """lam of each (region, slot_of_day, source, prop, category): Poisson means, for C the total by the category's share."""
    st = entries.stats(entry_rows, FIRST, last, per_day)
    flows = distributions.fit_poisson(st.where("source <> 'C'")).select("region_id", "slot_of_day", "source", "prop", "category", "lam")
    total = st.where("source = 'C'").groupBy("region_id", "slot_of_day").agg((F.sum("sx") / F.max("n_total")).alias("lam_total"))
    spread = distributions.allocate(total, shares if shares is not None else event_shares(entry_rows, last), ["region_id"])
    return flows.unionByName(spread.select("region_id", "slot_of_day", F.lit("C").alias("source"), F.lit("-").alias("prop"), "category", "lam"))


def event_scored(spark: SparkSession, sf_dir: str, entry_rows: DataFrame | None = None, scans: list[int] | None = None, shares: DataFrame | None = None, regions: DataFrame | None = None, impl: str = "arrow") -> DataFrame:
    """Dense entries of each scan (named by its last slot) with rate, statistic and degree."""
    entry_rows = event_entries(spark, sf_dir) if entry_rows is None else entry_rows
    scans = scans or [SCAN_LAST]
    regions = nations(spark, sf_dir) if regions is None else regions
    dense = entries.densify(entry_rows, regions, min(scans) - 4, max(scans), event_keys(spark))
    dense = dense.withColumn("slot_of_day", entries.slot_of_day(F.col("slot")))
    joined = dense.join(event_rates(entry_rows, shares), ["region_id", "slot_of_day", "source", "prop", "category"], "left")
    joined = joined.withColumn("lam", F.greatest(F.coalesce("lam", F.lit(0.0)), F.lit(ratio.FLOOR))).withColumn("stat", ratio.poisson("x", "lam"))
    back = F.filter(F.array(*[F.lit(s).cast("long") for s in scans]), lambda s: (F.col("slot") <= s) & (F.col("slot") > s - 5))
    from ..functions.numerics import chi2_cdf

    return joined.withColumn("degree", chi2_cdf("stat", 1, impl)).withColumn("scan_ts", F.explode(back))


def event_families(stats: DataFrame) -> dict[str, str]:
    """Families as found in the history; a source is sparse from three quarters of zeros, as nations are few and large."""
    return distributions.families_of(stats, EVENT_SOURCES, 25 * 12, sparse_zero_share=0.75)


def family_config(config: ScanConfig, families: dict[str, str]) -> ScanConfig:
    """The scan with each source's family stated."""
    return replace(config, sources=tuple(replace(s, family=families[s.name]) for s in config.sources))


def family_scored(spark: SparkSession, sf_dir: str, shares: DataFrame | None = None, scans: list[int] | None = None, zip_as_poisson: bool = False) -> tuple[DataFrame, ScanConfig]:
    """Dense entries of each scan scored by the family of their source, and the scan's settings with these families."""
    entry_rows, scans = event_entries(spark, sf_dir), scans or [SCAN_LAST]
    families = event_families(entries.stats(entry_rows, FIRST, HISTORY_END))
    learnt = distributions.learn(entry_rows, EVENT_SOURCES, families, FIRST, HISTORY_END, shares=shares)
    dense = entries.densify(entry_rows, nations(spark, sf_dir), min(scans) - 4, max(scans), event_keys(spark)).withColumn("slot_of_day", entries.slot_of_day(F.col("slot")))
    back = F.filter(F.array(*[F.lit(s).cast("long") for s in scans]), lambda s: (F.col("slot") <= s) & (F.col("slot") > s - 5))
    scored = distributions.score(dense, learnt, families, zip_as_poisson=zip_as_poisson)
    return scored.withColumn("scan_ts", F.explode(back)), family_config(EVENT_CONFIG, families)


def trade_entries(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Weekly flows between supplier and customer nations, and the sparse urgent orders by segment."""
    items, orders = table(spark, sf_dir, "lineitem"), table(spark, sf_dir, "orders")
    cust = table(spark, sf_dir, "customer").select(F.col("c_custkey").alias("o_custkey"), F.col("c_nationkey").cast("long").alias("cn"), "c_mktsegment")
    supp = table(spark, sf_dir, "supplier").select(F.col("s_suppkey").alias("l_suppkey"), F.col("s_nationkey").cast("long").alias("sn"))
    week = lambda c: F.floor((F.unix_seconds(F.col(c).cast("timestamp")) - WEEK0) / WEEK).cast("long")
    flows = items.select("l_orderkey", "l_suppkey", "l_quantity", (F.col("l_returnflag") == "R").alias("back"), week("l_shipdate").alias("slot"))
    flows = flows.join(orders.select(F.col("o_orderkey").alias("l_orderkey"), "o_custkey"), "l_orderkey").join(cust, "o_custkey").join(supp, "l_suppkey")
    ends = F.array(F.struct(F.col("cn").alias("region_id"), F.when(F.col("back"), "out").otherwise("in").alias("prop")), F.struct(F.col("sn").alias("region_id"), F.when(F.col("back"), "in").otherwise("out").alias("prop")))
    flows = flows.select("slot", "l_quantity", F.when(F.col("back"), "B").otherwise("A").alias("source"), F.explode(ends).alias("e"))
    flows = flows.groupBy(F.col("e.region_id").alias("region_id"), "slot", "source", F.col("e.prop").alias("prop")).agg(F.sum("l_quantity").alias("x")).withColumn("category", F.lit("-"))
    urgent = orders.where("o_orderpriority = '1-URGENT' and o_orderstatus = 'F'").join(cust, "o_custkey")
    urgent = urgent.groupBy(F.col("cn").alias("region_id"), week("o_orderdate").alias("slot"), F.col("c_mktsegment").alias("category")).agg(F.count("*").cast("double").alias("x"))
    urgent = urgent.withColumn("source", F.lit("C")).withColumn("prop", F.lit("-"))
    cols = ["region_id", "slot", "source", "prop", "category", "x"]
    return flows.select(cols).unionByName(urgent.select(cols)).where(F.col("slot").between(0, TRADE_SCAN_LAST))


def trade_keys(spark: SparkSession) -> DataFrame:
    rows = [(s.name, p, c) for s in TRADE_SOURCES for p in s.props for c in s.categories]
    return spark.createDataFrame(rows, "source string, prop string, category string")


def trade_stats(entry_rows: DataFrame) -> DataFrame:
    return entries.stats(entry_rows, 0, TRADE_HISTORY_END, 1, ())


def injected_truth(spark: SparkSession, step: int = 7, shift: int = 3) -> DataFrame:
    """Twenty events of two neighbouring nations and two weeks each; other steps and shifts give other regions."""
    rows = []
    for j in range(1, 21):
        r = (step * j + shift) % 25
        rows += [(j, region, 301 + 2 * j, 302 + 2 * j) for region in (r, r - 1 if r % 5 == 4 else r + 1)]
    return spark.createDataFrame(rows, "event_id int, region_id long, start_slot long, end_slot long")


def inject(dense: DataFrame, stats: DataFrame, truth: DataFrame, strength_in: float = 1.6, strength_out: float = 1.4) -> DataFrame:
    """Dense trade entries with the events put in: flows at mean + a * std, one more order of a category at the start."""
    hist = stats.select("region_id", "source", "prop", "category", distributions.mean_of().alias("m"), F.sqrt(distributions.variance_of()).alias("s"))
    spots = truth.select("event_id", "region_id", F.explode(F.sequence("start_slot", "end_slot")).alias("slot"), "start_slot")
    rows = dense.join(hist, ["region_id", "source", "prop", "category"], "left").join(F.broadcast(spots), ["region_id", "slot"], "left")
    a = F.when(F.col("prop") == "in", strength_in).otherwise(strength_out)
    segment = F.element_at(F.array(*map(F.lit, SEGMENTS)), (F.col("event_id") % 5 + 1).cast("int"))
    more = (F.col("source") == "C") & (F.col("category") == segment) & (F.col("slot") == F.col("start_slot"))
    x = F.when(F.col("event_id").isNull(), F.col("x")).when(F.col("source") != "C", F.coalesce(F.col("m") + a * F.col("s"), "x")).when(more, F.col("x") + 1).otherwise(F.col("x"))
    return rows.withColumn("x", x).select(*dense.columns)


def trade_dense(spark: SparkSession, sf_dir: str, entry_rows: DataFrame, first: int = TRADE_SCAN_FIRST, last: int = TRADE_SCAN_LAST) -> DataFrame:
    return entries.densify(entry_rows, nations(spark, sf_dir), first, last, trade_keys(spark))


def trade_scored(dense: DataFrame, stats: DataFrame, scans: list[int], impl: str = "arrow") -> DataFrame:
    """Dense entries of each scan with rate or mean, statistic and degree: matched Gaussian flows, C zero-inflated."""
    from ..functions.numerics import chi2_cdf

    fitted, sparse = distributions.fit_zip(stats), F.col("source") == "C"
    rate = F.when(sparse, F.col("lam")).otherwise(distributions.mean_of())
    hist = fitted.select("region_id", "source", "prop", "category", rate.alias("lam"), distributions.variance_of().alias("var"), F.when(sparse, F.col("pzero")).otherwise(0.0).alias("pzero"))
    rows = dense.join(hist, ["region_id", "source", "prop", "category"], "left").fillna(0.0, ["lam", "var", "pzero"])
    rows = rows.withColumns({c: F.greatest(c, F.lit(ratio.FLOOR)) for c in ("lam", "var")}).withColumn("family", F.when(sparse, "zip").otherwise("gaussian"))
    rows = rows.withColumn("stat", ratio.of_family())
    back = F.filter(F.array(*[F.lit(s).cast("long") for s in scans]), lambda s: (F.col("slot") <= s) & (F.col("slot") > s - 5))
    return rows.withColumn("degree", chi2_cdf("stat", 1, impl)).withColumn("scan_ts", F.explode(back))
