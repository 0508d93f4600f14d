import random
import re

import numpy as np
import pytest

from coanomaly.llm import ngram_join
from coanomaly.llm.components import connected_components
from tests.oracle import assert_same

_UP = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


def shingles(text):
    w = re.findall(r"[^\x20\x09-\x0D]+", (text or "").translate(_UP))
    return {tuple(w[i : i + 5]) for i in range(len(w) - 4)} if len(w) >= 5 else {tuple(w)} if w else set()


def brute(rows):
    sets = [shingles(t) for _, t in rows]
    up = list(range(len(rows)))

    def find(i):
        while up[i] != i:
            i = up[i]
        return i

    for i, a in enumerate(sets):
        for j in range(i):
            b = sets[j]
            if a and b and 100 * len(a & b) >= 80 * len(a | b):
                up[find(i)] = find(j)
    low = {}
    for i, (d, _) in enumerate(rows):
        if d is not None:
            low[find(i)] = min(d, low.get(find(i), d))
    return sorted(((d, len(s), low.get(find(i)) if s else d) for i, ((d, _), s) in enumerate(zip(rows, sets))), key=repr)


def run(spark, rows, **options):
    df = spark.createDataFrame([(d, t, 7, "x") for d, t in rows], "doc_id long, text string, n long, th string").repartition(5)
    return sorted(((r.doc_id, r.n_shingles, r.component_id) for r in ngram_join.classes_of(df, **options).collect()), key=repr)


def corpus(seed, n=150):
    rng = random.Random(seed)
    vocabulary = [f"w{i}" for i in range(4000)]
    passage = " ".join(rng.choices(vocabulary, k=45))
    texts = [" ".join(rng.choices(vocabulary, k=rng.choice([1, 3, 5, 40, 70, 120]))) for _ in range(n // 3)]
    texts = [t + " " + passage if rng.random() < 0.4 else t for t in texts]
    base = " ".join(rng.choices(vocabulary, k=120))
    for _ in range(n // 3):  # a chain of near copies around the limit
        words = base.split()
        for _ in range(rng.choice([0, 1, 2, 3])):
            words[rng.randrange(len(words))] = rng.choice(vocabulary)
        texts.append(" ".join(words))
    texts += [rng.choice(texts) for _ in range(n // 6)] + [None, "", "  \n", "A b C", "a B c", passage, passage.upper()]
    return list(enumerate(texts, 10)) + [(10, texts[0]), (11, "other text under the same id as before"), (None, texts[3]), (None, None)]


@pytest.mark.parametrize("chunk", [3, 20, 384])
def test_equals_brute_force(spark, chunk):
    rows = corpus(chunk)
    assert run(spark, rows, chunk=chunk) == brute(rows)


def test_whole_table_equals_sql(spark, sf):
    assert_same(spark, sf, ngram_join.op1_ngram_join, ngram_join.oracle())


def test_empty_table(spark):
    assert run(spark, []) == []


def test_one_of_each_class(spark):
    rows = corpus(5, 60)
    df = spark.createDataFrame(rows, "doc_id long, text string")
    kept = sorted((r.doc_id for r in ngram_join.one_of_each_class(df).collect() if r.doc_id is not None))
    want = sorted({(d, t) for (d, t) in rows if d is not None and (d, len(shingles(t)), d) in {x for x in brute(rows)}}, key=repr)
    named = {x[2] for x in brute(rows) if x[2] is not None}
    assert set(kept) == named and len(kept) <= len(want)


def test_components_of_a_long_chain(spark):
    links = spark.createDataFrame([(i, i + 1) for i in range(0, 60)] + [(200, 100)], "a long, b long")
    got = {r.id: r.component for r in connected_components(links).collect()}
    assert all(got[i] == 0 for i in range(61)) and got[200] == got[100] == 100


def test_frequent_shingles_sort_last(spark):
    """The number of a shingle is never negative, so that shingles beyond a signed 16-bit frequency stay the last ones."""
    from pyspark.sql import functions as F

    df = spark.createDataFrame([(1,), (32_767,), (32_768,), (40_000,), (65_535,), (10**9,)], "df long").withColumn("h", F.lit(-1).cast("long"))
    keys = [r[0] for r in df.select(ngram_join.shingle_key(F.col("df"), F.col("h"))).collect()]
    assert keys == sorted(keys) and keys[0] > 0 and len(set(keys[1:])) == 1


def test_rows_of_a_hot_set_get_its_name_without_a_shuffle_join(spark, monkeypatch):
    rows = corpus(5, 60)
    plain = run(spark, rows)
    monkeypatch.setattr(ngram_join, "HOT_COPIES", 2)
    assert run(spark, rows) == plain == brute(rows)


def test_hash_tables_are_held_once_and_slices_are_small():
    from coanomaly.llm import ngram_join, shingles

    for n in (5000, 20000, 100000, 40000):
        shingles.SpanHashes(np.zeros(n, np.uint8))
    assert len(shingles._HELD) == 2 and len(shingles._HELD[0]) >= 100000 and ngram_join.SLICE <= 1 << 19
