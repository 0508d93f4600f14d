"""License scan and decontamination against SQL, on the table and on odd rows."""

import pytest

from coanomaly.llm import decontaminate, license_scan
from tests.oracle import assert_same, connect, rows_of

ODD = [(1, None), (1, None), (2, ""), (3, "under the MIT license, Under the mit-license; licensed under CC BY-NC 4.0"), (4, "é" * 3000 + " apache license version 2"), (None, "cc by nc"), (5, "word " * 4000 + "under the mit license " + "word " * 100),
       (6, "Licensed under the GNU General Public License, version 3."), (7, "permission is hereby granted, free of charge, to any person who obtains a copy of this software")]


def both(spark, docs, query, sql, benchmark=()):
    from pyspark.sql import types as T

    schema = "doc_id long, text string, w string, items int, th string"
    df = spark.createDataFrame([(i, t, "x", 1, "y") for i, t in docs], schema)
    b = spark.createDataFrame(list(benchmark), "item_id long, text string")
    got = query(df, b).toPandas()
    con = connect("/root/testdata/sf0.001")
    con.execute("drop view documents; drop view benchmark")
    con.execute("create table documents(doc_id bigint, text varchar); create table benchmark(item_id bigint, text varchar)")
    if docs:
        con.executemany("insert into documents values (?, ?)", [list(r) for r in docs])
    if benchmark:
        con.executemany("insert into benchmark values (?, ?)", [list(r) for r in benchmark])
    want = con.execute(sql).df()
    assert rows_of(got[list(want.columns)]) == rows_of(want)


@pytest.mark.parametrize("docs", [ODD, []])
def test_licenses(spark, docs):
    both(spark, docs, lambda d, b: license_scan.scan(d), license_scan.oracle())


def test_license_phrases_by_contract(spark):
    """Worked by hand: phrases stand with all their words, a label's own name is none."""
    docs = [(1, "Released UNDER the MIT-License; under the mit license"), (2, "mit apache-2 cc-by-nc"), (3, "the Apache License, Version 2.0, cc by nc"), (4, "under the mit"), (5, None)]
    rows = license_scan.scan(spark.createDataFrame(docs, "doc_id long, text string")).collect()
    got = {r.doc_id: (r.n_words, r.n_base, r.first_word, r.last_word, r.base_labels) for r in rows}
    assert got == {1: (9, 2, 1, 5, "mit"), 2: (6, 1, 3, 3, "cc-by-nc"), 3: (9, 2, 1, 6, "apache-2,cc-by-nc"), 4: (3, 0, None, None, ""), 5: (0, 0, None, None, "")}


ITEMS = [(1, "a b c d e f g h i j k l"), (2, "one two three"), (3, None), (4, ""), (5, "x"), (1, "a b c d e f g h i j k l"), (6, "z " * 30), (None, "null item of exactly ten words to see what happens")]
LEAKS = [(1, "before A, b! c d e f g h i j after"), (2, "a b c d e f g h i"), (3, "say One Two Three and x"), (4, "z " * 500), (5, None), (5, None), (6, "b c d e f g h i j k l a b c d e f g h i j k"), (None, "x"), (7, "q " * 300 + "a b c d e f g h i j k l"),
         (8, "null item of exactly ten words to see what happens"), (6, "other words under an id that was used")]


@pytest.mark.parametrize("docs", [LEAKS, []])
@pytest.mark.parametrize("items", [ITEMS, []])
def test_contamination(spark, docs, items):
    both(spark, docs, decontaminate.contamination, decontaminate.oracle(), items)


def test_tables(spark, sf):
    assert_same(spark, sf, license_scan.op8_license_scan, license_scan.oracle())
    assert_same(spark, sf, decontaminate.op2_decontamination, decontaminate.oracle())


def test_plans_have_no_python(spark, sf):
    docs, items = (spark.read.parquet(f"{sf}/{t}.parquet") for t in ("documents", "benchmark"))
    for df in (license_scan.scan(docs), decontaminate.contamination(docs, items)):
        assert not any(x in df._jdf.queryExecution().executedPlan().toString() for x in ("Python", "Arrow", "Pandas"))


def test_window_of_many_items_beyond_the_broadcast_limit(spark, monkeypatch):
    monkeypatch.setattr(decontaminate, "MAX_WINDOW_BYTES", -1)
    items = [(i, f"w{i} " + " ".join("abcdefghijk")) for i in range(300)]
    both(spark, LEAKS, decontaminate.contamination, decontaminate.oracle(), items)
