"""Sources of each family: what is learnt, and the scan's statistics and bounds."""

from dataclasses import replace

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from coanomaly.operators import discs, distributions, ratio
from coanomaly.plans import pipeline, scan
from coanomaly.sources import fixtures as fx
from coanomaly.spec import ScanConfig, SourceSpec

positive = st.floats(0.01, 30)


def scorer(family):
    return scan.Scorer(ScanConfig((SourceSpec("C", categories=("0", "1"), consistent=True, family=family),)))


def rows_of(entries):
    return [{"x": list(x), "lam": list(lam), "var": list(var), "pzero": list(p), "sq": [], "n": [], "top": []} for x, lam, var, p in entries]


pair = lambda s: st.tuples(s, s)
evidence = st.lists(st.tuples(pair(st.integers(0, 20).map(float)), pair(positive), pair(positive), pair(st.floats(0, 0.95))), min_size=1, max_size=6)


@settings(max_examples=80, deadline=None)
@given(evidence, st.sampled_from(["poisson", "zip", "gaussian"]))
def test_bounds_hold_for_every_family(entries, family):
    """The bound of a mask is at least the degree of each of its subsets."""
    masks = np.arange(1, 1 << len(entries))
    od, up = scorer(family)(masks, rows_of(entries))
    assert (od >= 0).all() and (od <= 1).all()
    for m, bound in zip(masks, up[:, 0], strict=True):
        assert od[(masks & m) == masks, 0].max() <= bound + 1e-9


@settings(max_examples=50, deadline=None)
@given(evidence)
def test_zip_without_extra_zeros_is_poisson(entries):
    entries = [(x, lam, var, (0.0, 0.0)) for x, lam, var, _ in entries]
    masks = np.arange(1, 1 << len(entries))
    assert scorer("zip")(masks, rows_of(entries))[0] == pytest.approx(scorer("poisson")(masks, rows_of(entries))[0], abs=1e-7)


@settings(max_examples=50, deadline=None)
@given(evidence)
def test_statistics_equal_plain_likelihoods(entries):
    """One multiplier from the totals, by the densities themselves."""
    x, lam, var, p = (np.array(c) for c in zip(*entries, strict=True))
    bits = np.ones((1, len(entries)))
    q = x.sum(0) / lam.sum(0)
    zip_ll = lambda m: np.where(x > 0, np.log(1 - p) + x * np.log(np.maximum(lam * m, 1e-300)) - lam * m, np.log(np.maximum(p + (1 - p) * np.exp(-lam * m), 1e-300))).sum(0)
    want = np.maximum(2 * (zip_ll(q) - zip_ll(1.0)), 0)
    assert scorer("zip")._zip(bits, x, lam, p)[0][0] == pytest.approx(want, rel=1e-6, abs=1e-6)
    q = np.maximum(q, 1e-3)
    normal = lambda m: (-0.5 * np.log(m * var) - (x - m * lam) ** 2 / (2 * m * var)).sum(0)
    want = np.maximum(2 * (normal(q) - normal(1.0)), 0)
    var = np.maximum(var, 1e-3)
    assert scorer("gaussian")._gaussian(bits, x, lam, var)[0][0] == pytest.approx(want, rel=1e-6, abs=1e-6)


def test_one_entry_by_family(spark):
    rows = [("zip", 0.0, 2.0, 0.0, 0.4), ("zip", 3.0, 2.0, 0.0, 0.4), ("poisson", 0.0, 2.0, 0.0, 0.4), ("gaussian", 70.0, 200.0, 1300.0, 0.0)]
    out = [r.s for r in spark.createDataFrame(rows, "family string, x double, lam double, var double, pzero double").select(ratio.of_family().alias("s")).collect()]
    assert out == pytest.approx([-2 * np.log(0.4 + 0.6 * np.exp(-2)), 2 * (3 * np.log(1.5) - 1), 4.0, 14.05], abs=1e-2)


def test_learnt_by_family(spark):
    sources = (SourceSpec("F", ("in",), family="gaussian"), SourceSpec("P", family="poisson"), SourceSpec("Z", categories=("a", "b"), family="zip"), SourceSpec("none"))
    rows = [(1, s, "F", "in", "-", x) for s, x in enumerate((4.0, 0.0, 8.0, 4.0))] + [(1, 2, "P", "-", "-", 2.0), (1, 0, "Z", "-", "a", 2.0), (1, 0, "Z", "-", "b", 1.0), (1, 9, "P", "-", "-", 50.0), (1, 0, "other", "-", "-", 1.0), (1, 0, None, "-", "-", 1.0)]
    df = spark.createDataFrame(rows, "region_id long, slot long, source string, prop string, category string, x double")
    families = distributions.families_of(distributions.entries.stats(df, 0, 3, 1), sources, 1)
    assert families == {"F": "gaussian", "P": "poisson", "Z": "zip", "none": "poisson"}
    got = {(r.source, r.category): (r.family, r.lam, r.var, r.pzero) for r in distributions.learn(df, sources, families, 0, 3, 1).collect()}
    assert got["F", "-"] == ("gaussian", 4.0, 8.0, 0.0) and got["P", "-"] == ("poisson", 0.5, 0.0, 0.0) and len(got) == 4
    rate = 2.82143937  # solves rate / (1 - exp(-rate)) = 3
    assert got["Z", "a"] == ("zip", pytest.approx(rate * 2.1 / 3.2), 0.0, pytest.approx(1 - 0.75 / rate))
    assert got["Z", "b"] == ("zip", pytest.approx(rate * 1.1 / 3.2), 0.0, pytest.approx(1 - 0.75 / rate))
    own = spark.createDataFrame([(1, 0, "Z", "a", 0.75), (1, 0, "Z", "b", 0.25)], "region_id long, slot_of_day int, source string, category string, share double")
    again = {r.category: r.lam for r in distributions.learn(df, sources, families, 0, 3, 1, own).where("source = 'Z'").collect()}
    assert again == {"a": pytest.approx(rate * 0.75), "b": pytest.approx(rate * 0.25)}
    assert distributions.learn(df.limit(0), sources, families, 0, 3, 1).count() == 0


@pytest.mark.parametrize("family", ["zip", "gaussian"])
def test_pruned_scan_is_brute_force(spark, family):
    rng = np.random.default_rng(5)
    sources = (SourceSpec("A"), SourceSpec("C", categories=("0", "1"), consistent=True, family=family))
    config = ScanConfig(sources, delta_d=400.0)
    rows = [(9, r, s, src, "-", c, float(rng.poisson(1.5)), 0.7 + r / 10, 1.0, 0.4, float(rng.random())) for r in range(6) for s in (8, 9) for src, c in (("A", "-"), ("C", "0"), ("C", "1"))]
    scored = spark.createDataFrame(rows, "scan_ts long, region_id long, slot long, source string, prop string, category string, x double, lam double, var double, pzero double, degree double")
    places = spark.createDataFrame([(r, 150.0 * r, 0.0) for r in range(6)], "region_id long, cx double, cy double")
    seeds = scan.seed(scan.entry_evidence(scored, config), discs.disc_sets(places, 400.0), config).cache()
    told = lambda df: {(r.entries, tuple(r.od)) for r in df.collect()}
    brute = told(scan.brute_force(seeds, config))
    assert brute and told(scan.run(seeds, config)[0]) == brute
    assert told(scan.run_by_levels(seeds, config)[0]) == brute


def test_shares_keep_the_time_of_day(spark):
    from coanomaly.topics import model, words

    cells = [(d, "C", w, float(1 + (w * 7 + d) % 5)) for d in (1, 2) for w in range(12)]
    packed = words.pack(spark.createDataFrame(cells, "doc_id long, word_set string, word_id int, n double"), spark.createDataFrame([(1, [1.0]), (2, [1.0])], "doc_id long, features array<double>"), ["C"])
    out = pipeline.slot_shares(model.fit(packed, ["C"], [12], k=2, rounds=2, sampler="expected", prior="fixed"), "C", ["x", "y"]).collect()
    by_slot = {}
    for r in out:
        by_slot.setdefault((r.region_id, r.slot_of_day), {})[r.category] = r.share
    assert by_slot.keys() == {(d, s) for d in (1, 2) for s in range(12)}
    assert all(sum(v.values()) == pytest.approx(1) and v.keys() == {"x", "y"} for v in by_slot.values())
    assert all(by_slot[d, s] == by_slot[d, s + 1] for d in (1, 2) for s in range(0, 12, 2)) and by_slot[1, 0] != by_slot[1, 2]


def test_family_of_the_scan_is_read(spark, sf):
    scored, config = fx.family_scored(spark, sf)
    assert {s.name: s.family for s in config.sources}["C"] == "zip" and scan.extra_of(config) == ["pzero"]
    assert scan.extra_of(replace(config, sources=fx.EVENT_SOURCES)) == [] and scored.where("source = 'C' and pzero > 0").count() > 0
