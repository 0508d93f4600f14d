import re
import time

import pytest

from coanomaly.llm import pii

FORMATS = [
    (r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", lambda m: True),
    (r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", lambda m: all(int(p) <= 255 for p in m.split("."))),
    (r"[0-9]([\x20-]?[0-9])+", lambda m: 12 <= len(d := re.sub("[^0-9]", "", m)) <= 19 and pii.luhn(d)),
    (r"\+[0-9][\x20().0-9-]+[0-9]", lambda m: 9 <= len(re.sub("[^0-9]", "", m)) <= 15),
]


def brute(text):
    return sorted((m.start(), k, m.end()) for k, (p, ok) in enumerate(FORMATS) for m in re.finditer(p, text) if ok(m[0]))


def test_base_spans_equal_the_plain_formats(spark, sf):
    odd = ["", "a@b.c@d.e", "@a.b@c.d x@y z@y..w", "1.2.3.4.5.6.7.8 1.2.3.400 01.002.3.4. 1..2.3.4.5", "+1 (017) 555-7713- +12 +1+2345678901",
           "4111 1111 1111 1111 4111-1111-1111-1112", "1" * 5000, "٣@x.y é@x.yé 1.2.3.0000255", "a" * 3000 + "@b.c"]
    for text in odd + [r.text for r in spark.read.parquet(f"{sf}/documents.parquet").select("text").collect()]:
        assert pii.base_spans(text) == brute(text)


def test_contexts_find_values_that_formats_miss(spark):
    good = [(i, f"note {i}\ncard: 4539 1488 0343 {t}" if pii.luhn(f"453914880343{t}") else f"card: 453914880343{t}") for i, t in enumerate(range(6400, 6480))]
    rows = [*good, (900, "the list: apples and 1234567890123 pears"), (901, None), (901, None), (None, "")]
    out = {(r.doc_id, r.spans) for r in pii.find(spark.createDataFrame(rows, "doc_id long, text string"), min_score=0.05).collect()}
    assert all(any(d == i and s.startswith("card:") for d, s in out) for i, _ in good)
    assert (900, "") in out and (901, "") in out and (None, "") in out


def test_repeated_rows_stay_and_clashing_columns_are_ignored(spark):
    rows = [(1, "mail a@b.cd", 1, "x"), (1, "mail a@b.cd", 1, "x"), (2, None, None, None)]
    out = pii.find(spark.createDataFrame(rows, "doc_id long, text string, row long, pattern string")).collect()
    assert sorted(r.n_email for r in out) == [0, 1, 1]
    assert pii.find(spark.createDataFrame([], "doc_id long, text string")).count() == 0


def test_mask(spark):
    rows = [(1, "so a@b.cd and 1.2.3.4!"), (2, "none"), (3, None)]
    out = {r.doc_id: r.text for r in pii.mask(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert out == {1: "so [EMAIL] and [IP]!", 2: "none", 3: None}


def test_contexts_without_delimiter_and_their_second_generation_at_the_defaults(spark):
    """Seeds trust "reach them under", its plain numbers trust "ring", which stands beside no seed at all."""
    rows = [(i, f"reach them under +1 555 010 77{i:02}") for i in range(6)]
    rows += [(10 + i, f"reach them under 555 010 88{i:02}") for i in range(4)]
    rows += [(20 + i, f"ring 555 010 88{i:02}") for i in range(4)] + [(30, "ring 555 010 9999"), (31, "we walked under 555 010 9999"), (32, "count 555 010 8888888")]
    out = {r.doc_id: r.spans for r in pii.find(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert all(out[10 + i] == "phone:17:29" and out[20 + i] == "phone:5:17" for i in range(4)) and out[30] == "phone:5:17"
    assert out[32] == ""


def test_a_context_mostly_before_ordinary_words_is_not_trusted(spark):
    rows = [(i, f"under +1 555 010 77{i:02}") for i in range(6)] + [(10, "under 555 010 8800")] + [(20 + i, "under trees") for i in range(9)]
    out = {r.doc_id: r.spans for r in pii.find(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert out[10] == "" and out[0] == "phone:6:21"


def test_counts_meet_the_contexts_of_values():
    text = "Call:\n (555) 010 7788 now. ip=fe80::1:2, x@host; " + "w" * 90 + " 5550107788"
    found = pii.candidates(text, [])
    assert [text[s:e] for s, e, _ in found] == ["(555) 010 7788", "fe80::1:2", "x@host", "5550107788"]
    keys = {p for row in pii.contexts(text, [v[:2] for v in found]) for p in row if p}
    assert set(pii.count_contexts([text], frozenset(keys))) == keys


@pytest.mark.parametrize("unit", ["a", "1", "1.", "@a", "a@", "+", "+1 ", ":", "a.", "(1", "1 ", "é", "a:", "f:.", "+1(", "1-"])
def test_a_megabyte_of_one_thing_takes_linear_time(unit):
    start, text = time.perf_counter(), unit * (1_000_000 // len(unit))
    base = pii.base_spans(text)
    found = pii.candidates(text, base)
    pii.contexts(text, [v[:2] for v in found])
    pii.count_contexts([text], frozenset(["a"]))
    assert time.perf_counter() - start < 20
