import collections
import hashlib
import random

from coanomaly.llm import repeats


def brute(rows, length):
    texts = [(d, (t or "").encode()) for d, t in rows]
    seen = collections.Counter(b[p : p + length] for _, b in texts for p in range(len(b) - length + 1))
    out = []
    for d, b in texts:
        gone = bytearray(len(b))
        for p in range(len(b) - length + 1):
            if seen[b[p : p + length]] > 1:
                gone[p : p + length] = b"\1" * length
        kept = bytes(x for x, g in zip(b, gone, strict=True) if not g)
        spans = sum(1 for i, g in enumerate(gone) if g and (i == 0 or not gone[i - 1]))
        out.append((d, len(b), sum(gone), spans, hashlib.sha256(kept).hexdigest()))
    return sorted(out, key=repr)


def run(spark, rows, **options):
    df = spark.createDataFrame([(d, t, 1, "k") for d, t in rows], "doc_id long, text string, p int, key string").repartition(4)
    return sorted((tuple(r) for r in repeats.remove(df, **options).collect()), key=repr)


def corpus(seed):
    rng = random.Random(seed)
    noise = lambda n: "".join(rng.choices("abcdeé ", k=n))
    passages = [noise(n) for n in (199, 200, 201, 215, 216, 230, 400)]
    rows = [(i, noise(rng.randint(0, 300)) + rng.choice(passages) + noise(rng.randint(0, 300))) for i in range(60)]
    rows += [(100 + i, noise(50) + p[3:-2] + noise(9) + p) for i, p in enumerate(passages)]
    rows += [(200, "a" * 900), (201, "ab" * 300 + noise(40)), (202, passages[5] * 3), (203, None), (204, ""), (205, "x" * 199), (206, "x" * 200), (206, "x" * 200), (None, noise(300)), (None, None)]
    return rows


def test_equals_brute_force(spark):
    for seed in (1, 2):
        assert run(spark, corpus(seed)) == brute(corpus(seed), 200)


def test_long_texts_go_by_pieces(spark, monkeypatch):
    rows = corpus(7)[:40] + [(500, "".join(t or "" for _, t in corpus(8))[:6000])]
    data = [(d, t) for d, t in rows]
    full = run(spark, data)
    assert full == brute(data, 200)
    pieces = []
    monkeypatch.setattr(repeats, "PIECE", 700)
    monkeypatch.setattr(repeats, "SLICE", 500)
    own = rows[-1][1].encode()
    import numpy as np

    for cut, at, row, shift in repeats._pieces(np.frombuffer(own, np.uint8), np.array([0, len(own)]), 200):
        r, p, m, *_ = repeats.sampled(cut, at, 200, 64)
        pieces += [q + shift for a, b in zip(p, m, strict=True) for q in range(a, a + b)]
    assert sorted(pieces) == list(range(len(own) - 199))


def test_table(spark, sf):
    rows = [(r.doc_id, r.text) for r in spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "text").collect()]
    assert sorted((tuple(r) for r in repeats.op5_suffix_dedup(spark, sf).collect()), key=repr) == brute(rows, 200)


def test_empty(spark):
    assert run(spark, []) == []


def test_kept_bytes(spark):
    df = spark.createDataFrame([(1, "q" * 250 + "é end"), (2, "q" * 250)], "doc_id long, text string")
    got = {r.doc_id: bytes(r.kept).decode() for r in repeats.remove(df, with_text=True).collect()}
    assert got == {1: "é end", 2: ""}


def test_beyond_the_broadcast_limit(spark, monkeypatch):
    monkeypatch.setattr(repeats, "MAX_PLACES", -1)
    assert run(spark, corpus(3)) == brute(corpus(3), 200)
