"""Rows that share an id, or have none, are told apart by their texts."""

import corpus_pipeline
from matchrules.llm import neardup

A, B, C, D = (" ".join(f"{letter}{i}" for i in range(60)) for letter in "abcd")
ROWS = [(None, A), (None, B), (7, C), (7, D), (8, B), (9, C), (9, C), (10, A + " more"), (-(2**63), "alone " + D[:40]), (None, None), (11, "")]


def test_texts_under_one_id_stay_apart(spark):
    docs = spark.createDataFrame(ROWS, "doc_id long, text string")
    key = lambda r: tuple((x is not None, x or 0) for x in r)
    want = [(None, None, 1), (None, None, 2), (7, 7, 3), (7, 7, 1), (8, None, 2), (9, 7, 3), (9, 7, 3), (10, None, 1), (-(2**63), -(2**63), 1), (None, None, 2), (11, None, 2)]
    assert sorted(map(tuple, neardup.near_duplicates(docs).collect()), key=key) == sorted(want, key=key)


def test_stage_keeps_one_row_of_each_class(spark):
    docs = spark.createDataFrame([(*r, "s") for r in ROWS], "doc_id long, text string, source string")
    kept = corpus_pipeline.drop_near_duplicates(spark, docs, "")
    got = [(r["doc_id"], r["text"] or "") for r in kept.collect()]
    assert kept.columns == docs.columns
    assert sorted(got, key=str) == sorted([(None, A), (None, B), (7, C), (7, D), (-(2**63), "alone " + D[:40]), (None, "")], key=str)
