"""Registered queries go over their whole job."""

import duckdb
from pyspark.sql import functions as F

import __spark_entry__ as driver
from matchrules import experiments
from matchrules.search.grammar import Grammar
from matchrules.search.naive import _tiny, learn_naive
from matchrules.search.verify import Matrix
from matchrules.workloads import texts


def test_length_range_of_all_brands(spark, sf):
    con = duckdb.connect()
    con.sql(f"CREATE VIEW part AS SELECT * FROM '{sf}/part.parquet'")
    want = con.sql(f"SELECT l_id, r_id FROM ({driver.oracle_sql()['match_length_range_all']})").fetchall()
    got = [(r["l_id"], r["r_id"]) for r in driver.queries()["match_length_range_all"](spark, sf).collect()]
    assert sorted(got) == sorted(want) and len(got) > driver.queries()["match_length_range"](spark, sf).count()


def test_application_takes_whole_tables(spark, sf):
    left, right = experiments.apply_sides(spark, sf, "parts", None)
    rows = experiments.application_whole(spark, sf, "parts").collect()
    assert {r["pairs"] for r in rows} == {left.count() * right.count()} and len(rows) == 6
    every = {r["rule"]: r["matches"] for r in experiments.application(spark, sf, "parts", 10**6).collect() if r["way"] == "all"}
    assert {r["rule"]: r["matches"] for r in rows if r["way"] == "lossless"} == every


def test_lines_are_whole(spark):
    docs = spark.createDataFrame([(1, "a" * 200 + "\n" + "b" * 90 + "\nc\n" + "d" * 100, "en", "s", 393)], "doc_id long, text string, lang string, source string, n_chars long")
    r = texts.document_records(docs).select(*(F.length(c).alias(c) for c in ("l1", "l2", "l3", "ll"))).first()
    assert tuple(r) == (200, 90, 1, 100)


def test_naive_space_is_enumerated_whole():
    import numpy as np

    r = np.random.default_rng(1)
    s = {(a, f): r.choice([0, 400, 1000], 60).astype(np.int16) for a in "xy" for f in ("equal", "jaccard_g2")}
    m = Matrix(np.arange(60), r.random(60) < 0.5, s)
    found = learn_naive(m, Grammar(2, 2), max_enumerated=None)
    assert found.stops[0].startswith("enumerated") and found.confusion.f == max(m.confusion(x)[0].f for x in _tiny(m, 6))
