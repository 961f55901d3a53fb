"""Repeated query and candidate rows in the top-k search."""

import numpy as np

from matchrules.llm import nearest


def test_repeated_rows_lose_no_neighbour(spark):
    r = np.random.default_rng(8)
    rows = [(i, r.normal(size=8).round(3).tolist()) for i in range(120)]
    rows += [rows[0]] * 12 + [rows[50]] * 3 + [rows[7]] * 2 + [(100, (np.array(rows[100][1]) * 9).tolist())]  # the last: one id, two vectors
    frame = spark.createDataFrame(rows, "vec_id long, embedding array<float>")
    exact = [(i, np.floor(np.array(v, np.float32).astype(float) * 256).astype(int)) for i, v in rows]
    got = {}
    for x in nearest.top_k(frame, block_rows=40, block_queries=4).collect():
        got.setdefault(x["query_id"], []).append((x["rank"], x["vec_id"], x["score"]))
    assert set(got) == {0, 50, 100}
    for q in got:
        vectors = {tuple(v) for i, v in exact if i == q}
        want = sorted((-int(np.array(v) @ c), i) for v in vectors for i, c in exact if i != q)[:5]
        assert sorted(got[q]) == [(n, i, -s) for n, (s, i) in enumerate(want, 1)]


def test_own_copies_do_not_raise_the_bound():
    x = np.array([[900, 900]] * 12 + [[10 + i, 5] for i in range(40)], np.int64)
    ids = np.array([0] * 12 + list(range(1, 41)))
    hits = nearest.ImpactIndex(x).top_k(x[:1], ids, ids[:1], 5)
    assert [h[1] for h in hits] == [40, 39, 38, 37, 36]
