import math
from dataclasses import replace

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from coanomaly import workloads
from coanomaly.functions import numerics, sqlfn
from coanomaly.functions.numerics import zip_pmf
from coanomaly.operators import deviation, discs, distributions, entries, joins, metrics, ratio, skyline, subsets, verdict
from coanomaly.plans import scan
from coanomaly.sources import fixtures as fx
from coanomaly.spec import ScanConfig, SourceSpec
from coanomaly.topics import model, words


def one(spark, *cols):
    return spark.range(1).select(*[c.alias(f"c{i}") for i, c in enumerate(cols)]).first()


# ---- numbers

def test_worked_tests(spark):
    g, x, p, d, q = one(spark, ratio.gaussian(F.lit(70.0), F.lit(200.0), F.lit(1300.0)), ratio.gaussian(F.lit(70.0), F.lit(200.0), F.lit(1300.0), "exact"),
                        ratio.poisson(F.lit(36.0), F.lit(24.0)), numerics.chi2_cdf(F.lit(14.05)), numerics.chi2_cdf(F.lit(3.8415)))
    assert g == pytest.approx(14.0498, abs=5e-3) and x == pytest.approx(14.0730, abs=5e-3) and p == pytest.approx(5.1935, abs=5e-3)
    assert d == pytest.approx(math.erf(math.sqrt(14.05 / 2)), abs=1e-12) and q == pytest.approx(0.95, abs=1e-5)
    assert numerics.chi2_quantile(0.95) == pytest.approx(3.8415, abs=1e-4)


@pytest.mark.parametrize("df", [1, 2, 5, 10])
def test_chi2_forms_agree(spark, df):
    rows = spark.createDataFrame([(x,) for x in (0.0, 0.01, 1.0, 3.3, 17.0, 90.0, 130.0)], "x double")
    got = rows.select(numerics.chi2_cdf("x", df).alias("a"), numerics.chi2_cdf("x", df, "arrow").alias("b"), "x").collect()
    for r in got:
        assert r.a == pytest.approx(r.b, abs=1e-12)
        if df == 2:
            assert r.a == pytest.approx(1 - math.exp(-r.x / 2), abs=1e-12)


def test_gamma_functions():
    x = np.array([1e-3, 0.5, 1.0, 3.7, 50.0])
    assert np.allclose(numerics.gammaln_np(x), [math.lgamma(v) for v in x], atol=1e-10)
    h = 1e-5
    assert np.allclose(numerics.digamma_np(x[1:]), [(math.lgamma(v + h) - math.lgamma(v - h)) / 2 / h for v in x[1:]], atol=1e-6)


def test_zip_masses_sum_to_one(spark):
    got = spark.range(60).select(F.sum(numerics.zip_pmf(F.col("id").cast("int"), F.lit(2.5), F.lit(0.6)))).first()[0]
    assert got == pytest.approx(1.0, abs=1e-9)


def test_zip_fit_recovers_rates(spark):
    grid = [(n / 1000, 0.7) for n in (5, 50, 500, 3000, 20000)]
    rows = [(100000, 100000 - 100000 * (1 - p) * (1 - math.exp(-lam)), 100000 * (1 - p) * lam, 0.0, lam, p) for lam, p in grid]
    for r in distributions.fit_zip(spark.createDataFrame([(float(a), *b) for a, *b in rows], "n_total double, n_zero double, sx double, sxx double, l double, p double")).collect():
        assert r.lam == pytest.approx(r.l, rel=1e-6) and r.pzero == pytest.approx(r.p, abs=1e-5)


def test_sparse_series_flags_every_event(spark):
    rows = [(i, {10: 1.0, 40: 1.0, 70: 2.0}.get(i, 0.0)) for i in range(100)]
    out = deviation.series(spark.createDataFrame(rows, "i int, x double"))
    assert [(r.x, round(r.z, 2)) for r in out.where("flag").orderBy("i").collect()] == [(1.0, 3.95), (1.0, 3.95), (2.0, 8.07)]


def test_table_of_degrees(spark):
    from coanomaly.workloads import rms_by_source

    table5 = {"A": [(0.274, 0.593, 0.383, 0.282), (0.822, 0.932, 0.612, 0.202)], "B": [(0.796, 0.901, 0.872, 0.953), (0.932, 0.901, 0.983, 0.987)]}
    rows = [(s, i + 1, d) for s, both in table5.items() for i, row in enumerate(both) for d in row]
    got = {(r.source, r.region): r.degree for r in rms_by_source(spark.createDataFrame(rows, "source string, region int, degree double")).collect()}
    assert got == {("A", 1): 0.4040, ("A", 2): 0.6999, ("A", None): 0.5715, ("B", 1): 0.8823, ("B", 2): 0.9514, ("B", None): 0.9175}


def test_worked_ratio_tests(spark):
    from coanomaly.workloads import three_tests

    rows = [("a", 70.0, 200.0, 1300.0, 14.0, 8.0), ("b", 70.0, 200.0, 1300.0, 14.0, 10.0), ("c", 70.0, 200.0, 1300.0, 8.0, 6.0)]
    got = {(r.test, r.event_type): (r.stat, r.degree) for r in three_tests(spark.createDataFrame(rows, "event_type string, x double, mu double, var double, n double, lam double")).collect()}
    assert got["gaussian", "a"] == (14.0498, 0.99982) and got["gaussian exact", "a"][0] == 14.073 and got["poisson", "all"] == (5.1935, 0.97733)


def test_zip_mass_on_a_grid(spark):
    grid = [(x, lam / 4, p / 5) for x in range(31) for lam in range(1, 9) for p in range(5)]
    for r in spark.createDataFrame(grid, "x int, lam double, pzero double").withColumn("m", zip_pmf("x", "lam", "pzero")).collect():
        poisson = math.exp(r.x * math.log(r.lam) - r.lam - math.lgamma(r.x + 1))
        assert r.m == pytest.approx((r.pzero if r.x == 0 else 0) + (1 - r.pzero) * poisson, abs=1e-9)


@pytest.mark.parametrize("name", ["base_sparse_series", "degree_rms_table5", "downsample_kl_topics", "entry_subsets", "entry_vectors", "lrt_worked_examples", "zip_pmf_grid"])
def test_queries_read_given_tables(spark, sf, name):
    from coanomaly.workloads import QUERIES

    out = QUERIES[name](spark, sf)
    assert out.count() > 0 and (name == "downsample_kl_topics" or any("/events.parquet" in f or "/orders.parquet" in f for f in out.inputFiles()))


# ---- bounds

floats = st.floats(0.01, 30)


@settings(max_examples=100, deadline=None)
@given(st.lists(st.tuples(st.integers(0, 20), floats), min_size=1, max_size=8), st.data())
def test_saturated_bound_holds(pairs, data):
    """No subset of a consistent source beats the sum of its entries' saturated statistics; none is negative."""
    config = ScanConfig((SourceSpec("C", categories=("0",), consistent=True),))
    rows = [{"x": [float(x)], "lam": [lam], "sq": [], "n": [], "top": []} for x, lam in pairs]
    full = (1 << len(rows)) - 1
    od, up = scan.Scorer(config)(np.arange(1, full + 1), rows)
    assert (od >= 0).all() and (od <= 1).all() and (od[:, 0] <= up[-1, 0] + 1e-9).all()


def test_rms_bound_is_unsound_and_max_is_not():
    row = [{"x": [], "lam": [], "sq": [d * d], "n": [1.0], "top": [d]} for d in (0.9, 0.1)]
    source = (SourceSpec("A"),)
    masks = np.array([1, 2, 3])
    od, up = scan.Scorer(ScanConfig(source, bound="rms"))(masks, row)
    assert od[2, 0] == pytest.approx(0.6403, abs=1e-4) and up[2, 0] < od[0, 0]
    assert scan.Scorer(ScanConfig(source))(masks, row)[1][2, 0] == pytest.approx(0.9)


# ---- geometry

def test_disc_turns_through_three_sets(spark):
    places = spark.createDataFrame([(1, 0.0, 0.0), (5, 400.0, 0.0), (6, 200.0, 346.4)], "region_id long, cx double, cy double")
    pairs = discs.neighbours(places, 600.0)
    of_first = {tuple(r.members) for r in discs.sweep(pairs.where("a = 1"), 600.0, "all").collect()}
    assert {(1, 5), (1, 5, 6)} <= of_first or {(1, 6), (1, 5, 6)} <= of_first
    every = {tuple(r.members) for r in discs.sweep(pairs, 600.0, "all").collect()} | {tuple(r.members) for r in discs.sweep_sql(pairs, 600.0).collect()}
    assert (1, 5, 6) in every
    assert {tuple(r.members) for r in discs.disc_sets(places, 600.0).collect()} == {(1, 5, 6)}


def test_triangle_is_a_clique_but_no_disc(spark):
    s = 0.99 * 600
    places = spark.createDataFrame([(1, 0.0, 0.0), (2, s, 0.0), (3, s / 2, s * math.sqrt(3) / 2)], "region_id long, cx double, cy double")
    assert {tuple(r.members) for r in discs.clique_sets(places, 600.0).collect()} == {(1, 2, 3)}
    assert all(len(r.members) == 2 for r in discs.disc_sets(places, 600.0).collect())


def test_sweeps_agree_and_same_places_share(spark):
    rng = np.random.default_rng(5)
    rows = [(i, float(x), float(y)) for i, (x, y) in enumerate(rng.uniform(0, 1000, (60, 2)))] + [(60, 100.0, 100.0), (61, 100.0, 100.0), (62, 9e4, 9e4)]
    places = spark.createDataFrame(rows, "region_id long, cx double, cy double")
    a = {tuple(r.members) for r in discs.disc_sets(places, 250.0).collect()}
    assert a == {tuple(r.members) for r in discs.disc_sets(places, 250.0, impl="sql").collect()}
    assert any({60, 61} <= set(m) for m in a) and (62,) in a
    at = {i: (x, y) for i, x, y in rows}
    assert all(math.dist(at[i], at[j]) <= 250 + 1e-6 for m in a for i in m for j in m)


def test_subsets(spark):
    df = spark.createDataFrame([(4,)], "n int")
    assert subsets.enumerate_masks(df, "n").count() == 15
    with pytest.raises(Exception, match="levelwise"):
        subsets.enumerate_masks(spark.createDataFrame([(17,)], "n int"), "n").count()
    e = F.array(*[F.struct(F.lit(float(x)).alias("cx"), F.lit(0.0).alias("cy"), F.lit(s).alias("slot")) for x, s in ((0, 1), (500, 2))])
    assert one(spark, subsets.satisfies(e, 600, 2), subsets.satisfies(e, 400, 2), subsets.satisfies(e, 600, 1), subsets.satisfies(e, 600, 1, "start"))[:] == (True, False, False, True)


# ---- skylines and scans

def test_skyline_merge_is_batch(spark):
    rng = np.random.default_rng(1)
    rows = [(i, i % 3, rng.integers(0, 6, 3).astype(float).tolist()) for i in range(300)]
    df = spark.createDataFrame(rows, "id long, scan_ts long, od array<double>").repartition(5)
    for kind in ("strict", "pareto"):
        whole = {r.id for r in skyline.batch(df, dominance=kind).collect()}
        half = skyline.batch(df.where("id % 2 = 0"), dominance=kind)
        assert {r.id for r in skyline.merge(half, df.where("id % 2 = 1"), dominance=kind).collect()} == whole
        for i, t, p in rows:
            beats = any(t == u and (all(a > b for a, b in zip(q, p)) if kind == "strict" else all(a >= b for a, b in zip(q, p)) and q != p) for _, u, q in rows)
            assert (i in whole) == (not beats)
    assert {r.id for r in skyline.batch(df, dominance="pareto").collect()} <= {r.id for r in skyline.batch(df).collect()}


def test_pruned_scan_is_brute_force(spark, sf):
    scored = fx.event_scored(spark, sf)
    sets = discs.disc_sets(fx.nations(spark, sf), 500.0)
    seeds = scan.seed(scan.entry_evidence(scored, fx.EVENT_CONFIG), sets, fx.EVENT_CONFIG).cache()
    brute = {r.entries for r in scan.brute_force(seeds, fx.EVENT_CONFIG).collect()}
    found, n = scan.run(seeds, fx.EVENT_CONFIG)
    assert {r.entries for r in found.collect()} == brute and n <= scan.all_candidates(seeds)


def test_scan_of_nothing(spark, sf):
    empty = fx.event_scored(spark, sf).where("false")
    seeds = scan.seed(scan.entry_evidence(empty, fx.EVENT_CONFIG), discs.disc_sets(fx.nations(spark, sf), 300.0), fx.EVENT_CONFIG)
    found, n = scan.run(seeds, fx.EVENT_CONFIG)
    assert n == 0 and found.count() == 0


def test_verdict_sides(spark):
    archive = spark.createDataFrame([(i, [0.5 + 0.01 * (i % 5), 0.5]) for i in range(50)], "scan_ts long, od array<double>")
    points = spark.createDataFrame([(1, [0.0, 0.0]), (2, [1.0, 1.0]), (3, [0.5, 0.5])], "id long, od array<double>")
    both = {r.id for r in verdict.archive_distance(points, archive, 2, "stddev").where("verdict").collect()}
    high = {r.id for r in verdict.archive_distance(points, archive, 2, "stddev", side="high").where("verdict").collect()}
    assert both == {1, 2} and high == {2}
    assert {r.id for r in verdict.norm(points, archive).where("verdict").collect()} == {2}
    assert verdict.expire(archive, 50, 10).count() == 10


def test_asof_and_overlap_joins(spark):
    left = spark.createDataFrame([(1, 5), (1, 1), (2, 9)], "k long, t long")
    right = spark.createDataFrame([(1, 2), (1, 5), (3, 1)], "k long, t long")
    assert {(r.k, r.t, r["match"]) for r in joins.asof(left, right, "k", "t").collect()} == {(1, 5, 5), (1, 1, None), (2, 9, None)}
    spans = spark.createDataFrame([(1, 0, 25, "a"), (1, 24, 24, "b")], "k long, lo long, hi long, name string")
    points = spark.createDataFrame([(1, 24), (1, 26), (2, 3)], "k long, t long")
    assert {(r.t, r.name) for r in joins.overlaps(spans, points, "k", "t", "lo", "hi", 10).collect()} == {(24, "a"), (24, "b")}


# ---- topics

def packed(spark, seed=3, **options):
    cells, feats, mix, phi = model.generate(seed, **options)
    df = spark.createDataFrame([(d, f"s{s}", w, float(n)) for d, s, w, n in cells], "doc_id long, word_set string, word_id int, n double")
    return words.pack(df, spark.createDataFrame(feats, "doc_id long, features array<double>"), ["s0", "s1"]), cells, mix, phi


def test_gradient(spark):
    docs, *_ = packed(spark, n_docs=8, lengths=(40, 20))
    rng = np.random.default_rng(0)
    topics = rng.integers(0, 9, (8, 4)).astype(float)
    state = spark.createDataFrame([(i, [1.0, *rng.normal(size=3).tolist()], t.tolist()) for i, t in enumerate(topics)], "doc_id long, features array<double>, topics array<double>")
    eta, h = rng.normal(scale=0.3, size=(4, 4)), 1e-5
    steps = [(i, j) for i, j in ((0, 0), (1, 2), (3, 3))]
    moved = []
    for i, j in steps:
        for s in (h, -h):
            e = eta.copy()
            e[i, j] += s
            moved.append(e)
    (_, grad), *values = model.posterior(state, [eta, *moved])
    for n, (i, j) in enumerate(steps):
        assert grad[i, j] == pytest.approx((values[2 * n][0] - values[2 * n + 1][0]) / 2 / h, rel=1e-4, abs=1e-4)
    better, value = model.optimise(state, eta, evaluations=6)
    assert value > model.posterior(state, [eta])[0][0]


@pytest.mark.parametrize("sampler", ["token", "cell", "expected"])
def test_samplers_keep_counts_and_partitions_dont_matter(spark, sampler):
    docs, cells, *_ = packed(spark, n_docs=12, lengths=(60, 30))
    total = {d: sum(n for e, _, _, n in cells if e == d) for d in range(12)}
    out = []
    for parts in (1, 4):
        m = model.fit(docs.repartition(parts), ["s0", "s1"], [20, 30], k=3, sampler=sampler, rounds=2, optimise_every=2, evaluations=2)
        rows = {r.doc_id: r.topics for r in m.docs.collect()}
        assert all(sum(t) == pytest.approx(total[d]) for d, t in rows.items())
        out.append(rows)
        s = model.interval_shares(model.shares(m, "s0"), 5).groupBy("doc_id", "interval").agg(F.sum("share").alias("s")).collect()
        assert all(r.s == pytest.approx(1.0) for r in s)
    assert all(out[0][d] == pytest.approx(out[1][d]) for d in out[0])


def test_planted_topics_come_back(spark):
    docs, _, _, phi = packed(spark)
    m = model.fit(docs, ["s0", "s1"], [20, 30], k=4, sampler="expected", rounds=25, prior="fixed", seed=0)
    far = [min(0.5 * np.abs(m.phi[1][a] - phi[1][b]).sum() for a in range(4)) for b in range(4)]
    assert np.mean(far) < 0.15


@pytest.mark.parametrize("delta", [60.0, 100.0])
def test_cells_tell_the_maximal_sets_without_moving_any(spark, delta):
    """The same sets as by taking all of the sweep's and removing those inside another; regions without a finite place stand alone."""
    rng = np.random.default_rng(1)
    rows = [(int(i), float(x), float(y)) for i, (x, y) in zip(rng.permutation(150), rng.normal(0, 100, (150, 2)), strict=True)]
    rows += [(200 + i, (i % 6) * 30.0, (i // 6) * 30.0) for i in range(36)] + [(300, 0.0, 0.0), (301, 0.0, 0.0), (302, 9e5, 0.0)]
    make = lambda r: spark.createDataFrame(r, "region_id long, cx double, cy double")
    places = make(rows)
    want = {tuple(r.members) for r in discs.canonical(discs.sweep(discs.neighbours(places, delta), delta), places).collect()}
    odd = discs.disc_sets(make([*rows, (400, None, 0.0), (401, math.nan, 0.0), (402, math.inf, 0.0)]), delta)
    got = [tuple(r.members) for r in odd.collect()]
    assert len(got) == len(set(got)) and set(got) == want | {(400,), (401,), (402,)}
    plan = odd._jdf.queryExecution().sparkPlan().toString() + discs.disc_sets(places, delta)._jdf.queryExecution().optimizedPlan().toString()
    assert "Join" not in plan and "FlatMapGroupsInPandas" in plan


def test_topics_beat_counts_once_the_sparse_set_is_thin(spark):
    from coanomaly.workloads import planted_kl

    kl = {(r.x, r.estimate): r.kl for r in planted_kl(spark, 3, (8, 32), rounds=12).collect()}
    assert kl[8, "topics"] < kl[8, "counts"] and kl[32, "topics"] < kl[32, "counts"] and kl[32, "counts"] > kl[8, "counts"]


def test_sql_functions(spark):
    sqlfn.register(spark)
    r = spark.sql("select chi2_degree(14.05D, 1) a, poisson_stat(36D, 24D) b, ln_gamma(5D) c").first()
    assert r.a == pytest.approx(0.99982, abs=1e-5) and r.b == pytest.approx(5.1935, abs=1e-3) and r.c == pytest.approx(math.log(24))
    assert spark.sql("select * from entry_subsets(4)").count() == 15
    assert spark.sql("select rms(d) from values (0.3D), (0.4D) t(d)").first()[0] == pytest.approx(math.sqrt(0.125))
    sets = spark.sql("select members from disc_sets_of(1L, array(5L), array(400D), array(0D), 600D)").collect()
    assert [list(r.members) for r in sets] == [[1, 5]]


def test_pipeline_fits_and_detects(spark, sf, tmp_path):
    from coanomaly.plans import pipeline
    from coanomaly.workloads import nation_features

    rows = fx.event_entries(spark, sf).cache()
    root, archive = str(tmp_path / "model"), str(tmp_path / "archive")
    regions = fx.nations(spark, sf)
    pipeline.fit(spark, root, 1, fx.EVENT_CONFIG, regions, rows, fx.FIRST, fx.HISTORY_END, sparse="C")
    pipeline.fit(spark, root, 2, fx.EVENT_CONFIG, regions, rows, fx.FIRST, fx.HISTORY_END, fx.event_instances(spark, sf), nation_features(spark, sf), "C", "A", topics=3, rounds=2)
    first = pipeline.detect(spark, root, fx.EVENT_CONFIG, rows, [fx.SCAN_LAST - 12], archive, at_most=1)
    again = pipeline.detect(spark, root, fx.EVENT_CONFIG, rows, [fx.SCAN_LAST], archive)
    assert first.count() > 0 and again.count() > 0
    assert spark.read.parquet(archive).select("scan_ts").distinct().count() == 2


def test_late_rows_are_dropped_and_repeats_count_once(spark, tmp_path):
    from coanomaly.streaming import live

    schema = "id long, ts timestamp, region_id long, source string, prop string, category string, weight double"
    rows = lambda xs: spark.createDataFrame([(i, None, 1, "A", "in", "-", 1.0, t) for i, t in xs], schema.replace("ts timestamp", "t0 string") + ", t string").select("id", F.to_timestamp("t").alias("ts"), "region_id", "source", "prop", "category", "weight")
    src = str(tmp_path / "in")
    (tmp_path / "in").mkdir()
    stream = spark.readStream.schema(rows([]).schema).parquet(src)
    got = []

    def replay(batches):
        for i, b in enumerate(batches):
            rows(b).coalesce(1).write.mode("append").parquet(src)
            live.scan_query(live.hourly_counts(stream, "1 hour", unique="id"), str(tmp_path / "state"), lambda df, n: got.extend((r.hour % 24, r.x) for r in df.collect())).awaitTermination()

    replay([[(1, "2024-01-01 00:10"), (1, "2024-01-01 00:10"), (2, "2024-01-01 00:50")], [(3, "2024-01-01 05:00")], [(4, "2024-01-01 00:55"), (5, "2024-01-01 09:00")], [(6, "2024-01-01 14:00")]])
    assert (0, 2.0) in got and all(x == 2.0 for h, x in got if h == 0) and (5, 1.0) in got


def test_entries_statistics_count_implicit_zeros(spark):
    rows = spark.createDataFrame([(1, 24, "A", "in", "-", 3.0), (1, 36, "A", "in", "-", 0.0), (1, 25, "A", "in", "-", 2.0)], "region_id long, slot long, source string, prop string, category string, x double")
    got = {(r.slot_of_day, r.n_total, r.n_zero, r.sx) for r in entries.stats(rows, 24, 59).collect()}
    assert got == {(0, 3, 2, 3.0), (1, 3, 2, 2.0)}


def test_retrieval_measures(spark):
    truth = spark.createDataFrame([(1, 5, 10, 11), (2, 6, 20, 20)], "event_id int, region_id long, start_slot long, end_slot long")
    flagged = spark.createDataFrame([(5, 11), (5, 12), (7, 20)], "region_id long, slot long")
    r = metrics.recall_precision(flagged, truth, 2).first()
    assert (r.flagged, r.hitting, r.events_hit, r.recall) == (3, 1, 1, 0.5) and r.precision == pytest.approx(1 / 3)
    assert metrics.lead_slots(flagged, truth).first().lead == 1
    none = metrics.recall_precision(flagged.limit(0), truth, 2).first()
    assert none.flagged == 0 and none.recall == 0 and none.precision is None


def test_a_mask_lives_if_all_its_supersets_do():
    """Levels by counting parents against subsets of any dead mask, told one by one."""
    rng = np.random.default_rng(3)
    for n in (1, 2, 5, 7):
        alive, dead = np.array([(1 << n) - 1]), []
        for size in range(n, 1, -1):
            gone = rng.random(len(alive)) < 0.3
            dead += alive[gone].tolist()
            every = [m for m in range(1, 1 << n) if bin(m).count("1") == size - 1]
            alive = scan.children(alive[~gone], n, size)
            assert alive.tolist() == [m for m in every if not any(m & g == m for g in dead)]


def test_pruned_scan_is_brute_force_beyond_two_by_two(spark, sf):
    for dominance in ("strict", "pareto"):
        config = replace(fx.EVENT_CONFIG, dominance=dominance)
        seeds, _ = workloads._seeds(spark, sf, 600.0, config=config)
        brute, (found, n) = scan.brute_force(seeds, config), scan.run(seeds, config)
        told = lambda df: sorted((r.entries, tuple(r.od)) for r in df.collect())
        assert told(found) == told(brute) and 0 < n < scan.all_candidates(seeds)


def test_token_is_drawn_without_itself():
    """One conditional by hand: prior plus the document's other tokens, times the word's share among the topic's others."""
    a, own = np.array([0.5, 1.0]), np.array([3.0, 0.0])
    p = model.token_weights(a, own, np.array([4.0, 1.0]), np.array([10.0, 6.0]), 0.1, 5)
    assert p == pytest.approx([3.5 * 4.1 / 10.5, 1.0 * 1.1 / 6.5])
    drawn = []
    for seed in range(4000):  # one document with two tokens of one word, both of topic 0, and a second word of topic 1
        rng = np.random.default_rng(seed)
        counts = [np.array([[2.0, 0.0, 5.0], [0.0, 1.0, 4.0]])]
        last = np.array([[1.0, 0.0], [0.0, 1.0]])
        split = model._token_sweep(rng, a, last, last.sum(0), (counts, [counts[0].sum(1)]), np.array([0, 0]), np.array([0, 1]), 0.1)
        assert split.sum(1).tolist() == [1, 1]
        drawn.append(split[0, 0])
    w = np.array([0.5 * 1.1 / 6.3, 2.0 * 0.1 / 5.3])  # the first token: one other of its word in topic 0, six others in all
    assert np.mean(drawn) == pytest.approx(w[0] / w.sum(), abs=0.03)


def test_fractions_keep_their_mean():
    got = [model.whole_counts(np.array([0.06, 2.5, 3.0]), np.random.default_rng(i)) for i in range(6000)]
    assert np.mean(got, 0) == pytest.approx([0.06, 2.5, 3.0], abs=0.03)


def test_skyline_of_repeated_points():
    rng = np.random.default_rng(5)
    for dominance in ("strict", "pareto"):
        for _ in range(40):
            p = rng.integers(0, 4, (30, 3)).astype(float)
            beats = (lambda q, r: (q > r).all()) if dominance == "strict" else (lambda q, r: (q >= r).all() and (q > r).any())
            assert skyline.undominated(p, dominance).tolist() == [not any(beats(q, r) for q in p) for r in p]
