"""Grams of long texts: each character is gone to once, whatever stands before it; and set joins of few items."""

import time

import numpy as np
import pytest
from pyspark.sql import functions as F

from matchrules.functions import native
from matchrules.plans import blocking

TEXTS = ["", " ", "a", "Ab", "abc", "ÀÉîß", "a\nb\r c", "\U0001f600x\U0001f601", "éé", "İstanbul", "aaaa", "日本語テキスト", "x" * 50 + " y", "$1 \\ ^.*", None]


@pytest.mark.parametrize("q", [2, 3])
def test_grams_are_the_runs_of_characters(spark, q):
    rows = spark.createDataFrame([(i, t) for i, t in enumerate(TEXTS)], "id int, t string")
    for r in rows.select("id", F.lower("t").alias("low"), native._grams(F.col("t"), q).alias("g")).collect():
        low = r["low"]
        assert r["g"] == (None if low is None else [low[i : i + q] for i in range(max(len(low) - q + 1, 1))] if low else []), TEXTS[r["id"]]


def test_grams_of_a_long_text_take_no_quadratic_time(spark):
    rows = spark.range(1).select(F.repeat(F.lit("some words and more "), 5_000).alias("t"))
    began = time.perf_counter()
    assert rows.select(F.size(native.VIEWS["g2"](F.col("t")))).first()[0] == len({("some words and more " * 2)[i : i + 2] for i in range(20)})
    assert time.perf_counter() - began < 5


def test_products_of_few_items_find_the_pairs_of_the_join(spark, monkeypatch):
    r = np.random.default_rng(5)
    made = lambda n, at: spark.createDataFrame([(at + i, sorted(map(int, r.choice(40, r.integers(1, 25), replace=False) * 7 - 90))) for i in range(n)] + [(at + n, [])], "v long, s array<long>")
    a, b = made(150, 0).cache(), made(130, 1000).cache()
    both = [sorted(map(tuple, blocking.value_pairs(a, b, t).collect())) for t in (0.3, 0.5, 0.8)]
    sets = [{x["v"]: set(x["s"]) for x in d.collect()} for d in (a, b)]
    want = lambda t: sorted((i, j) for i, x in sets[0].items() for j, y in sets[1].items() if x & y and len(x & y) >= t * len(x | y) - 1e-9)
    assert both == [want(t) for t in (0.3, 0.5, 0.8)] and both[0]
    monkeypatch.setattr(blocking, "DENSE_ITEMS", 0)
    assert both == [sorted(map(tuple, blocking.value_pairs(a, b, t).collect())) for t in (0.3, 0.5, 0.8)]
