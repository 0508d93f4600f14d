"""Language identification, toxicity, page text, top-k, packing: held-out accuracy, brute force and round trips."""

import math
import random
import zlib
from fractions import Fraction

import numpy as np
import pytest
from pyspark.sql import functions as F

from coanomaly.llm import html_text, language_id, packing, toxicity, top_k
from tests.oracle import assert_same

TEN = "/root/testdata/sf0.01"


def held(doc_id, n):
    return zlib.crc32(str(doc_id).encode()) % n


def test_language(spark):
    truth = {r.doc_id: r.lang for r in spark.read.parquet(f"{TEN}/documents.parquet").select("doc_id", "lang").collect()}
    rows = language_id.op3_language_id(spark, TEN).collect()
    assert len(rows) == len(truth) and all(r.held_out == (held(r.doc_id, 5) == 0) and 0 <= r.score <= 1 for r in rows)
    out = [r for r in rows if r.held_out and r.lang_pred != "und"]
    assert np.mean([r.lang_pred == truth[r.doc_id] for r in out]) > 0.97


def test_language_odd_rows(spark):
    docs = spark.createDataFrame([(1, "der die das und", "de", 1), (2, "the of and it", "en", 2), (3, None, "en", 3), (4, "123 !?", None, 4), (4, "123 !?", None, 4), (5, "", "de", 5), (None, "und das", None, 6)], "doc_id long, text string, lang string, score int")
    langs, model = language_id.learn(docs.where("lang is not null and text is not null"))
    got = sorted(((r.doc_id, r.lang_pred, round(r.score, 3)) for r in language_id.predict(docs, langs, model).collect()), key=repr)
    assert [x[1] for x in got] == ["de", "en", "und", "und", "und", "und", "de"]
    langs, model = language_id.learn(docs.where("false"))
    assert {r.lang_pred for r in language_id.predict(docs, langs, model).collect()} == {"und"}
    assert language_id.predict(docs.where("false"), langs, model).count() == 0


def test_scoring_in_slices_is_the_same(spark, monkeypatch):
    texts = ["der hund und die katze " * 3, "a", "", "the dog and the cat", "ñandú é über"]
    data, offsets = language_id.utf8_column(__import__("pyarrow").array(texts))
    points, at = language_id.code_points(data, offsets)
    whole = list(language_id.grams(points, at))
    for i in range(len(texts)):
        p, a = language_id.code_points(data[offsets[i] : offsets[i + 1]], offsets[i : i + 2] - offsets[i])
        for w, one in zip(whole, language_id.grams(p, a), strict=True):
            assert (w[at[i] : at[i + 1]] == one).all()


def bucket(gram, buckets):
    """The hash of one n-gram, in plain whole numbers."""
    h, fold = 0, 0xFFFFFFFF
    for n, c in enumerate(gram, 1):
        low = c.lower() if ord(c) < 0x3000 and len(c.lower()) == 1 else c
        h = (h * 0x9E3779B1 + n + ord(low) * [0x9E3779B1, 0x85EBCA77, 0xC2B2AE3D, 0x27D4EB2F][n % 4]) & fold
    return (((h ^ (h >> 15)) * 0x85EBCA77) & fold) >> (32 - buckets.bit_length() + 1)


def test_language_equals_plain_naive_bayes(spark):
    """Counts, log probabilities, predictions and ties against plain Python, with another column of a clashing name."""
    rng, buckets = random.Random(12), 64
    rows = [(i, "".join(rng.choice("abcdé ÑZ9") for _ in range(rng.randint(0, 30))), rng.choice(["xx", "yy", "zz", "aa"]), "x") for i in range(120)]
    rows += [(500 + i, t, lang, "x") for i, (t, lang) in enumerate([("same text", "pp"), ("same text", "oo")])]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string, lang_pred string").repartition(4)
    langs, model = language_id.learn(docs, buckets)
    grams = lambda t: [bucket(t[i : i + n], buckets) for n in (1, 2, 3) for i in range(len(t) - n + 1)]
    count = {k: [0] * buckets for k in sorted({r[2] for r in rows})}
    for _, t, lang, _ in rows:
        for g in grams(t):
            count[lang][g] += 1
    logs = {k: [math.log((c + 0.1) / (sum(v) + 0.1 * buckets)) for c in v] for k, v in count.items()}
    prior = {k: math.log(sum(r[2] == k for r in rows) / len(rows)) for k in count}
    assert langs == list(count)
    assert np.allclose(model[:buckets].T, [logs[k] for k in langs], atol=1e-5) and np.allclose(model[-1], [prior[k] for k in langs], atol=1e-6)
    got = {r.doc_id: r.lang_pred for r in language_id.predict(docs, langs, model).collect()}
    for i, t, _, _ in rows:
        total = {k: prior[k] + sum(logs[k][g] for g in grams(t)) for k in langs}
        top = max(total.values())
        if not any(c.isalpha() for c in t):
            assert got[i] == "und"
        else:
            assert total[got[i]] >= top - 1e-3
    tied = language_id.predict(docs, ["pp", "qq"], np.repeat(model[:, langs.index("pp")][:, None], 2, 1)).where("lang_pred != 'und'")
    assert {r.lang_pred for r in tied.collect()} == {"pp"}  # equal scores go to the first by name


def test_any_number_of_languages(spark):
    docs = spark.range(3000).selectExpr("id doc_id", "concat('word ', id) text", "concat('l', id) lang")
    langs, model = language_id.learn(docs)
    assert len(langs) == 3000 and model.size <= language_id.MATRIX + 2 * len(langs)
    assert language_id.predict(docs.limit(5), langs, model).where("lang_pred != 'und'").count() == 5


def levenshtein(a, b):
    row = list(range(len(b) + 1))
    for i, x in enumerate(a, 1):
        last, row[0] = row[0], i
        for j, y in enumerate(b, 1):
            last, row[j] = row[j], min(row[j] + 1, row[j - 1] + 1, last + (x != y))
    return row[-1]


def test_automaton_is_edit_distance():
    rng = random.Random(3)
    terms = ["idiot", "moron", "trash", "pathetic", "worthless", "ab", "scum"]
    lexicon = toxicity.FuzzyLexicon(terms)
    words = []
    for _ in range(3000):
        w = list(rng.choice(terms))
        for _ in range(rng.randint(0, 3)):
            i = rng.randrange(len(w) + 1)
            w[i : i + rng.randint(0, 1)] = rng.choice(["", "a", "i", "t", "x"])
        words.append("".join(w))
    for w in words:
        best = min((d for t in terms if (d := levenshtein(w, t)) <= (len(t) >= 5) + (len(t) >= 9)), default=9)
        assert lexicon.edits(w) == best, w


def test_quotation_counts_apart():
    lexicon = toxicity.FuzzyLexicon(toxicity.LEXICON)
    f = dict(zip(toxicity.FEATURES, toxicity.features("You idiot, you m0ron!", lexicon)))
    assert f["exact"] > 0 and f["fuzzy"] > 0 and f["quoted"] == 0 and f["address"] > 0
    q = dict(zip(toxicity.FEATURES, toxicity.features('He said "idiot" twice', lexicon)))
    assert q["exact"] == 0 and q["quoted"] > 0


def test_toxicity(spark):
    labels = {r.doc_id: r.toxic for r in spark.read.parquet(f"{TEN}/labels.parquet").collect()}
    rows = toxicity.op6_toxicity(spark, TEN).collect()
    assert all(r.held_out == (held(r.doc_id, 3) == 1) and r.predicted == (r.score >= 0.7) for r in rows)
    out = [r for r in rows if r.held_out and r.doc_id in labels]
    clean = [r for r in out if labels[r.doc_id] == 0]
    assert np.mean([r.predicted for r in clean]) < 0.02 and sum(r.predicted for r in out if labels[r.doc_id]) >= 10


def test_toxicity_odd_rows(spark):
    docs = spark.createDataFrame([(1, None, 1), (1, None, 1), (2, "", 1), (None, "idiot " * 500, 1)], "doc_id long, text string, exact int")
    labels = spark.createDataFrame([], "doc_id long, quality int, toxic int")
    rows = sorted((r.score for r in toxicity.score(docs, labels).collect()))
    assert len(rows) == 4 and rows[0] == rows[2] and rows[3] > 0.7
    assert toxicity.score(docs.limit(0), labels).count() == 0


def test_pages():
    model, rng, right = html_text.default_model(), random.Random(99), []
    for _ in range(150):
        page, labels = html_text.with_labels(html_text.labelled_page(rng))
        right += [(q >= 0.5) == y for t, q, y in zip(page.text, model.marginals(page), labels) if t is not None]
    assert np.mean(right) > 0.97


def test_marginals_equal_enumeration():
    """Sum-product on a small tree against all labellings."""
    model = html_text.default_model()
    page = html_text.Page("<body><nav><a href=x>Home</a></nav><p>Some text, long enough to be read.</p></body>")
    n, w = len(page.parent), model.weights
    total = np.zeros(n)
    z = 0.0
    for code in range(1 << n):
        y = [code >> i & 1 for i in range(n)]
        e = sum(y[i] * sum(w.get(f, 0.0) for f in page.features[i]) for i in range(n))
        e += sum(model.pairs[page.text[i] is not None][y[page.parent[i]]][y[i]] for i in range(1, n))
        z += np.exp(e)
        total += np.exp(e) * np.array(y)
    assert np.allclose(model.marginals(page), total / z, atol=1e-9)


@pytest.mark.parametrize("source, text", [
    (None, ""), ("", ""), ("<nav><a href=x>Menu here</a></nav>", ""),
    ('<html><head><title>T</title><script>var x="</p>";</script></head><body><nav><ul><li><a href="/a">Go</a></li></ul></nav><article><h1>A &amp; B</h1><p><b>One\n two.<br><p>Three &eacute;.</article><footer>&copy; x</footer></body></html>', "A & B\n\nOne two.\n\nThree é."),
    ("<article><p>a < b and c <d</p></article>", None), ("<div>" * 3000 + "deep" + "</div>" * 10, None), ("<!-- open <p>x</p>", ""),
])
def test_markup(source, text):
    got = html_text.default_model().extract(source)
    assert text is None or got == text


def test_page_table(spark, sf):
    pages = spark.read.parquet(f"{sf}/pages.parquet").withColumn("text", F.lit("clash"))
    pages = pages.unionByName(spark.createDataFrame([(None, None, None, None)] * 2, "page_id long, url string, html string, text string"))
    rows = html_text.main_text(pages).collect()
    assert len(rows) == pages.count() and all(len(r.text) == r.n_chars for r in rows)
    assert html_text.main_text(pages.limit(0)).count() == 0


def test_top_k_equals_sql(spark, sf):
    assert_same(spark, sf, top_k.op10_top_k, top_k.oracle())


def test_top_k_brute(spark, monkeypatch):
    rng = np.random.default_rng(4)
    rows = [(i, rng.normal(size=8).round(1).tolist()) for i in range(160)] + [(i, [0.5] * 8) for i in range(160, 260)]
    rows += [(300, None), (301, [1.0, None] * 4), (302, [float("nan")] * 8), (303, [float("inf")] * 8), (304, []), (305, [9.0]), (306, [-3e8] * 8), (None, [1.0] * 8)]
    df = spark.createDataFrame([(i, v, "x") for i, v in rows], "vec_id long, embedding array<double>, score string").repartition(6)
    monkeypatch.setattr(top_k, "QUERY_BLOCK", 7)
    got = sorted((r.query_id, r.rank, r.vec_id, r.score) for r in top_k.search(df, F.col("vec_id") % 10 == 0).collect())
    ints = {i: [int(np.floor(256 * x)) for x in v] for i, v in rows if i is not None and v and all(x is not None and np.isfinite(x) for x in v)}
    want = []
    for q in sorted(i for i in ints if i % 10 == 0):
        scores = sorted((-sum(a * b for a, b in zip(ints[q], v)), i) for i, v in ints.items() if i != q and len(v) == len(ints[q]))
        want += [(q, k, i, -s) for k, (s, i) in enumerate(scores[:5], 1)]
    assert got == sorted(want)
    assert top_k.search(df.limit(0), F.col("vec_id") % 10 == 0).count() == 0


def test_top_k_of_large_components(spark, monkeypatch):
    """Beyond what floating point and longs hold: ranks by the exact whole numbers, scores at the nearest long."""
    monkeypatch.setattr(top_k, "PROBE", 2)
    rng = random.Random(6)
    big = [2.0**34, -(2.0**40), 1e15, 1e30, -1e30, 1e300, 1.7e308, 0.25, -3.5, 2.0**62]
    rows = [(i, [rng.choice(big) if rng.random() < 0.4 else rng.uniform(-2, 2) for _ in range(4)]) for i in range(60)]
    rows += [(60, [2.0**34] * 4), (61, [2.0**34] * 4), (62, [1.0] * 4)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>").repartition(3)
    got = sorted((r.query_id, r.rank, r.vec_id, r.score) for r in top_k.search(df, F.col("vec_id") % 10 == 0).collect())
    ints = {i: [math.floor(256 * Fraction(x)) for x in v] for i, v in rows}
    want = []
    for q in range(0, 63, 10):
        scores = sorted((-sum(a * b for a, b in zip(ints[q], v)), i) for i, v in ints.items() if i != q)
        want += [(q, k, i, max(-(1 << 63), min((1 << 63) - 1, -s))) for k, (s, i) in enumerate(scores[:5], 1)]
    assert got == sorted(want)


def test_jobs_of_top_k_do_not_grow_with_queries(spark, monkeypatch):
    df = spark.createDataFrame([(i, [float(i % 7), 1.0]) for i in range(300)], "vec_id long, embedding array<double>")

    def jobs(block):
        monkeypatch.setattr(top_k, "QUERY_BLOCK", block)
        group = f"top-k-{block}"
        spark.sparkContext.setJobGroup(group, group)
        rows = top_k.search(df, F.col("vec_id") % 3 == 0).count()
        found = len(spark.sparkContext.statusTracker().getJobIdsForGroup(group))
        spark.sparkContext.setLocalProperty("spark.jobGroup.id", None)
        return rows, found

    assert jobs(1000) == jobs(9)


def check_packing(rows, ids_of, size=2048):
    by_doc, by_sequence = {}, {}
    for r in rows:
        by_doc.setdefault(r.doc_id, []).append(r)
        by_sequence.setdefault(r.sequence_id, []).append(r)
    for doc, ids in ids_of.items():
        at = 0
        for r in sorted(by_doc[doc], key=lambda r: r.start):
            part = np.array(ids[at : at + r.length], "<u4")
            assert r.start == at and r.ids_crc32 == zlib.crc32(part.tobytes()) and r.doc_tokens == len(ids)
            at += r.length
        assert at == len(ids)
    for pieces in by_sequence.values():
        at = 0
        for r in sorted(pieces, key=lambda r: r.offset):
            assert r.offset == at
            at += r.length
        assert at <= size
    used = sum(r.length for r in rows)
    return 1 - used / (size * len(by_sequence))


def test_packing_round_trip(spark, sf):
    from coanomaly import _tokenizer_assets
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))
    t.encode_special_tokens = True
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    ids = {r.doc_id: [*t.encode(r.text, add_special_tokens=False).ids, 1] for r in docs.select("doc_id", "text").collect()}
    assert check_packing(packing.op7_packing(spark, sf).collect(), ids) < 0.05


def test_packing_odd_rows(spark):
    docs = spark.createDataFrame([(1, None, 1), (2, "", 1), (3, "a b c " * 9000, 1), (4, "<|endoftext|> é\n\n  x", 1)], "doc_id long, text string, start int").repartition(3)
    encode = packing.vocabulary()
    ids = {r.doc_id: [*encode(r.text or ""), 1] for r in docs.collect()}
    check_packing(packing.pack(docs, open_windows=2).collect(), ids)
    twice = packing.pack(docs.where("doc_id < 3").union(docs.where("doc_id < 3"))).collect()
    assert sorted(r.doc_id for r in twice) == [1, 1, 2, 2]
    assert packing.pack(docs.limit(0)).count() == 0


@pytest.mark.parametrize("size", [100, 19_000, 25_000, 400_000])
def test_long_quoted_attributes_are_no_text(size):
    state = "{'a': 1 > 0} leaked words. " * (size // 27)
    for quoted in (f'"{state}"', "'" + state.replace("'", '"') + "'", f"'\"' data-b=\"{state}\""):
        assert html_text.default_model().extract(f"<article><p data-state={quoted}>A sentence, to be read.</p></article>") == "A sentence, to be read."


def test_unclosed_quotes_are_read_in_linear_time():
    import time

    start = time.perf_counter()
    html_text.Page('<a ">" ' * 100_000)
    html_text.Page("<a '\">" * 100_000)
    assert time.perf_counter() - start < 20


def test_punctuation_counts_over_the_whole_run():
    page = html_text.Page("<p>" + "word " * 200 + "one, two, three.</p>")
    assert "commas=3" in page.features[-1]


def test_added_token_as_in_the_json_vocabulary():
    from coanomaly import _tokenizer_assets
    from tokenizers import Tokenizer

    t, encode = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json")), packing.vocabulary()
    for text in ("a<|endoftext|> é\n\n  x", "<|endoftext|><|endoftext|>", " <|endoftext|", "x  <|endoftext|>  y", "don't 123"):
        assert encode(text) == t.encode(text, add_special_tokens=False).ids, text
    assert encode("<|endoftext|>") == [50256]


def invented(rng, n, stems):
    """Texts of made-up words; every fourth is toxic and holds words that begin with one of the stems."""
    syllables = [c + v for c in "bdfgklmnprst" for v in "aeiou"]
    rows = []
    for i in range(n):
        words = ["".join(rng.choices(syllables, k=rng.randint(2, 4))) for _ in range(rng.randint(4, 80))]
        if i % 4 == 0:
            for _ in range(rng.randint(1, 3)):
                words.insert(rng.randrange(len(words)), rng.choice(stems) + rng.choice(["x", "wy", "zon", "qua", "vex"]))
        rows.append((i, " ".join(words), int(i % 4 == 0)))
    return rows


def test_insults_no_list_holds_are_learnt(spark):
    rows = invented(random.Random(8), 1200, ["zwirpa", "quolve"])
    docs = spark.createDataFrame([r[:2] for r in rows], "doc_id long, text string")
    labels = spark.createDataFrame([(r[0], r[2]) for r in rows], "doc_id long, toxic int")
    out = [r for r in toxicity.score(docs, labels).collect() if r.held_out]
    hit = [r.predicted for r in out if rows[r.doc_id][2]]
    assert len(hit) > 60 and np.mean(hit) >= 0.95 and not any(r.predicted for r in out if not rows[r.doc_id][2])


def test_induced_weights_equal_plain_counts(spark):
    rows = invented(random.Random(9), 400, ["zwirpa"])
    texts = spark.createDataFrame([r[1:] for r in rows], "text string, toxic int").repartition(5)
    words, stems = toxicity.induce(texts, listed=["idiot"])
    count = {}
    for _, text, y in rows:
        own = set(toxicity._TOKEN.findall(text))
        for t in own | {w[:k] + "*" for w in own for k in toxicity.STEMS if k < len(w)}:
            count.setdefault(t, [0, 0])[1 - y] += 1
    tried = sum(a + b >= 3 for a, b in count.values()) + 1  # the row of totals
    weigh = toxicity.Weigher(100, 300, 2 * np.log(tried))
    want = {t: weigh(*n) for t, n in count.items() if sum(n) >= 3 and not t.endswith("*") and weigh(*n) > 0}
    assert {t: w[0] for t, w in words.items() if t != "idiot"} == pytest.approx(want)
    assert words["idiot"][0] == toxicity.UNSEEN and list(stems) == ["zwirpa"]


@pytest.mark.parametrize("lang, least", [("en", 0.85), ("de", 0.85), ("fr", 0.85), ("es", 0.5)])
def test_toxicity_held_out_recall(tenth, lang, least):
    out = [r for r in tenth if r.lang == lang]
    assert np.mean([r.predicted for r in out if r.toxic]) >= least
    assert np.mean([r.predicted for r in out if not r.toxic]) <= 0.01


@pytest.fixture(scope="module")
def tenth(spark):
    d = "/root/testdata/sf0.1"
    scored = toxicity.op6_toxicity(spark, d).where("held_out").select("doc_id", "predicted")
    docs, labels = (spark.read.parquet(f"{d}/{t}.parquet") for t in ("documents", "labels"))
    return scored.join(docs.select("doc_id", "lang"), "doc_id").join(labels, "doc_id").collect()
