"""Contained passages against a plain search."""

import pytest

from matchrules.plans.containment import contained, run_keys

BASE = "one two\nthree four five six seven eight nine ten"
PASSAGES = [
    (1, BASE), (2, "tiny"), (3, "the quick brown fox jumps over the lazy dog"), (4, ""), (5, None), (6, "two\nthree"), (7, "(x) is it, or is it not?"), (8, "\U0001f600" * 30), (9, "x" * 24), (9, "x" * 24), (10, "y" * 23),
]
DOCUMENTS = [
    (1, "intro " + BASE + " outro"), (2, 'he said "the quick brown fox jumps over the lazy dog" (twice)'), (3, "a tiny text"), (4, None), (5, ""), (6, "so:(x) is it, or is it not?no"), (7, BASE), (7, BASE),
    (8, "a" + "\U0001f600" * 40), (9, "x" * 23), (10, "x" * 25), (11, "one two three four five six seven eight nine ten"), (None, "tiny " + "y" * 50),
]


def test_contained_matches_plain_search(spark):
    items = spark.createDataFrame(PASSAGES, "item_id long, text string")
    docs = spark.createDataFrame(DOCUMENTS, "doc_id long, text string")
    want = [(i, d) for i, p in PASSAGES for d, t in DOCUMENTS if p and t is not None and p in t]
    key = lambda x: (x[0], x[1] is not None, x[1] or 0)
    assert sorted(map(tuple, contained(items, docs).collect()), key=key) == sorted(want, key=key)


@pytest.mark.parametrize("at", [0, 1, 7, 40])
def test_run_keys_do_not_depend_on_their_place(at):
    text = "".join(chr(97 + (i * i + 3 * i) % 26) for i in range(60))
    assert run_keys("z" * at + text)[at:].tolist() == run_keys(text).tolist() and len(run_keys(text)) == 60 - 24 + 1
