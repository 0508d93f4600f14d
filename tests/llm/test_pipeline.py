"""The pipeline against plain Python on a small corpus."""

import random

import corpus_pipeline as cp
from coanomaly.llm import packing, pii, toxicity
from tests.llm.test_ngram_join import brute as classes
from tests.llm.test_ngram_join import corpus as near_copies


def fixture(spark, folder):
    rng = random.Random(11)
    words = [f"v{i}" for i in range(500)]
    item = " ".join(rng.choices(words, k=20))
    docs = [(i, t) for i, t in near_copies(9, 90) if i is not None]
    docs += [(1000 + i, " ".join(rng.choices(words, k=30)) + " you idiot moron " + " ".join(rng.choices(words, k=20))) for i in range(5)]
    docs += [(1100, "start " + " ".join(item.split()[4:16]) + " end"), (1101, " ".join(item.split()[4:13])), (1102, "mail me@x.org or +1 (234) 555-7890 now")]
    table = spark.createDataFrame([(d, t, "en", "s", len(t or "")) for d, t in docs], "doc_id long, text string, lang string, source string, n_chars long")
    table.write.parquet(f"{folder}/documents.parquet")
    spark.createDataFrame([(1, item)], "item_id long, text string").write.parquet(f"{folder}/benchmark.parquet")
    spark.createDataFrame([], "doc_id long, quality int, toxic int").write.parquet(f"{folder}/labels.parquet")
    return docs, item.split()


def expected(docs, item):
    lexicon = toxicity.FuzzyLexicon(toxicity.LEXICON)

    def toxic(t):
        z = toxicity.DEFAULT[0] + sum(w * x for w, x in zip(toxicity.DEFAULT[1:], toxicity.features(t or "", lexicon)))
        return round(1 / (1 + 2.718281828459045**-z), 9) >= 0.7

    left = [(d, t) for d, t in docs if not toxic(t)]
    named = {(d, n) for d, n, c in classes(left) if d == c}
    from tests.llm.test_ngram_join import shingles

    seen, one = set(), []
    for d, t in left:
        if (d, len(shingles(t))) in named and (d, t) not in seen:
            seen.add((d, t))
            one.append((d, t))
    windows = {" ".join(item[i : i + 10]) for i in range(len(item) - 9)}
    clean = [(d, t) for d, t in one if not any(" ".join((t or "").lower().split()[i : i + 10]) in windows for i in range(max(0, len((t or "").split()) - 9)))]
    out = []
    for d, t in clean:
        if t:
            for s, k, e in reversed(pii.base_spans(t)):
                t = t[:s] + f"[{pii.KINDS[k].upper()}]" + t[e:]
        out.append((d, t))
    return out


def test_stages_and_run(spark, tmp_path):
    docs, item = fixture(spark, str(tmp_path))
    want = expected(docs, item)
    rows = spark.read.parquet(f"{tmp_path}/documents.parquet")
    columns = rows.columns
    for name, stage in cp.STAGES[:-1]:
        stage(spark, rows, str(tmp_path)).write.parquet(f"{tmp_path}/{name}")
        rows = spark.read.parquet(f"{tmp_path}/{name}")
        assert rows.columns == columns
    assert sorted(((r.doc_id, r.text) for r in rows.collect()), key=repr) == sorted(want, key=repr)
    encode = packing.vocabulary()
    pieces = cp.run(spark, str(tmp_path)).collect()
    assert {r.doc_id for r in pieces} == {d for d, _ in want}
    total = sum(len(encode(t or "")) + 1 for _, t in want)
    assert sum(r.length for r in pieces) == total


def test_stage_order():
    assert [n for n, _ in cp.STAGES] == ["toxicity", "near_copies", "decontamination", "personal_data", "packing"]
