"""Queries without SQL tell all their rows."""

from collections import defaultdict

import numpy as np
import pytest

from coanomaly import workloads
from coanomaly.topics import model, words


def test_exact_zip_covers_every_slot_and_equals_brute_force(spark):
    folder = "/root/testdata/sf0.01"
    entries = defaultdict(list)
    for r in workloads._zip_entries(spark, folder).collect():
        entries[r.region_id, r.slot].append((r.x, r.lam, r.pzero))
    got = {(r.region_id, r.slot): (r.matched, r.stat) for r in workloads.lrt_zip_exact(spark, folder).collect()}
    assert got.keys() == entries.keys() == {(r, s) for r in range(25) for s in range(300, 350)}
    for key, e in entries.items():
        x, lam, pzero = (np.array(c)[:, None] for c in zip(*e, strict=True))

        def likelihood(p, x=x, lam=lam, pzero=pzero):
            seen = np.log(1 - pzero) + x * np.log(np.maximum(lam * p, 1e-300)) - lam * p
            return np.where(x > 0, seen, np.log(np.maximum(pzero + (1 - pzero) * np.exp(-lam * p), 1e-300))).sum(0)

        grid = np.r_[1e-12, np.geomspace(1e-6, 1e3 * max(1, x.sum() / lam.sum()), 4000)]
        best = max(0, 2 * (likelihood(grid).max() - likelihood(np.ones(1))[0]))
        matched, stat = got[key]
        assert matched <= stat + 1e-5 and best - 2e-5 <= stat <= best + 1e-2 * max(1, best)


def test_verdicts_are_not_capped(spark, sf):
    rows = defaultdict(list)
    for r in workloads.scan_verdicts(spark, sf).collect():
        rows[r.scan_ts].append((r.rank, -r.norm))
    assert max(map(len, rows.values())) > 5
    for each in rows.values():
        each.sort()
        assert [k for k, _ in each] == list(range(1, len(each) + 1)) and [n for _, n in each] == sorted(n for _, n in each)


def test_every_language_and_source_is_a_feature(spark):
    rows = [(1, "pt", "a.b"), (2, "de", "a.b"), (3, None, "c"), (4, "xx", None)]
    out = {r.doc_id: tuple(r.features) for r in workloads.document_features(spark.createDataFrame(rows, "doc_id long, lang string, source string")).collect()}
    assert all(len(f) == 1 + 4 + 3 for f in out.values()) and len(set(out.values())) == 4


def test_topics_stop_at_convergence_and_never_before(spark):
    cells, feats, _, _ = model.generate(3, n_docs=20)
    df = spark.createDataFrame([(d, f"s{s}", w, float(n)) for d, s, w, n in cells], "doc_id long, word_set string, word_id int, n double")
    packed = words.pack(df, spark.createDataFrame(feats, "doc_id long, features array<double>"), ["s0", "s1"])
    fit = lambda rounds: model.fit(packed, ["s0", "s1"], [20, 30], k=2, rounds=rounds, sampler="expected", prior="fixed", optimise_every=2, tolerance=0.02)
    assert 2 < len(fit(200).trace) < 200
    with pytest.raises(RuntimeError):
        fit(2)
