"""Near-duplicates, packing, mixing and top-k against brute force, exact round trips and odd inputs."""

import zlib

import numpy as np
import pytest

import corpus_pipeline
from matchrules.llm import mixing, neardup, nearest, packing, queries
from matchrules.llm.common import table

SF = "/root/testdata/sf0.001"
ODD = [(1, None, None), (2, "", "s"), (3, "one two", "s"), (3, "one two", "s"), (4, "word " * 9000, None), (5, "word " * 9000, "t"), (None, "no id", "t")]


@pytest.fixture(scope="module")
def odd(spark):
    rows = spark.createDataFrame([(*r, "x", 1) for r in ODD], "doc_id long, text string, source string, head string, size int")
    return rows


def brute_classes(rows):
    known = neardup._WordHashes()
    bags = [neardup.shingle_bag(t, known) for _, t in rows]
    parent = list(range(len(rows)))

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for i in range(len(rows)):
        for j in range(i):
            if neardup.similarity(bags[i], bags[j]) >= neardup.LIKE:
                a, b = find(i), find(j)
                parent[max(a, b)] = min(a, b)
    return {rows[i][0]: rows[find(i)][0] for i in range(len(rows))}


def test_similarity_is_multiset_overlap():
    known = neardup._WordHashes()
    a, b = neardup.shingle_bag("a a a a a a b", known), neardup.shingle_bag("a a a a a a a", known)
    assert neardup.similarity(a, b) == pytest.approx(2 / 4)


def test_signatures_are_unbiased():
    r = np.random.default_rng(0)
    h = np.sort(r.integers(0, 2**63, 400).astype(np.uint64))
    c, d = r.integers(1, 9, 400), r.integers(1, 9, 400)
    s = neardup.signatures([(h, c), (h, d)], 4000)
    assert (s[0] == s[1]).mean() == pytest.approx(np.minimum(c, d).sum() / np.maximum(c, d).sum(), abs=0.03)


def test_classes_match_brute_force(spark):
    docs = table(spark, SF, "documents").select("doc_id", "text").orderBy("doc_id")
    r = np.random.default_rng(5)
    words = [f"w{i}" for i in range(400)]
    base = r.choice(words, 200).tolist()
    more = []
    for k in range(60):  # copies of one text with more and more of its words changed
        copy = list(base)
        for i in r.integers(0, 200, k // 6):
            copy[i] = str(r.choice(words))
        more.append((10_000 + k, " ".join(copy)))
    docs = docs.union(spark.createDataFrame(more, "doc_id long, text string"))
    rows = sorted((x["doc_id"], x["text"]) for x in docs.collect())
    got = {x["doc_id"]: x["class_id"] for x in neardup.near_duplicates(docs).collect()}
    assert got == brute_classes(rows)


def test_near_duplicates_of_odd_rows(spark, odd):
    got = [(r["doc_id"], r["class_id"], r["n_copies"]) for r in neardup.near_duplicates(odd).collect()]
    assert len(got) == len(ODD) and {c for d, c, _ in got if d in (1, 2)} == {1} and {c for d, c, _ in got if d in (4, 5)} == {4}
    assert neardup.near_duplicates(odd.limit(0)).count() == 0


def check_packing(rows, size):
    used = {}
    for r in rows:
        used.setdefault(r["sequence_id"], []).append((r["offset"], r["length"]))
    for places in used.values():
        at = 0
        for offset, length in sorted(places):
            assert offset == at
            at += length
        assert at <= size
    return len(used)


def test_packing_round_trip(spark):
    from tokenizers import Tokenizer

    coder = Tokenizer.from_file(packing.tokenizer_files()[0])
    rows = queries.op3_packing(spark, SF).collect()
    bins = check_packing(rows, 2048)
    assert bins == packing.lower_bound({n: sum(1 for r in rows if r["length"] == n) for n in {r["length"] for r in rows}})
    by_doc = {}
    for r in rows:
        by_doc.setdefault(r["doc_id"], []).append(r)
    for d in table(spark, SF, "documents").collect():
        ids = [*coder.encode(d["text"] or "", add_special_tokens=False).ids, 0]
        parts = sorted(by_doc[d["doc_id"]], key=lambda r: r["piece"])
        assert [r["piece"] for r in parts] == list(range(-(-len(ids) // 2048))) and all(r["length"] == 2048 for r in parts[1:])
        at = 0
        for r in parts:
            assert r["start"] == at and r["ids_crc32"] == zlib.crc32(np.array(ids[at : at + r["length"]], "<u4").tobytes())
            at += r["length"]
        assert at == len(ids)


def test_packing_of_odd_rows(spark, odd):
    rows = packing.pack(odd).collect()
    assert {r["length"] for r in rows if r["doc_id"] in (1, 2)} == {1} and check_packing(rows, 2048)
    assert packing.pack(odd.limit(0)).count() == 0


def test_bin_completion_is_optimal_on_small_cases():
    r = np.random.default_rng(4)
    for _ in range(20):
        sizes = r.integers(1, 20, 7).tolist()
        best = min(_bins(sizes, order, 20) for order in _orders(len(sizes)))
        plan = packing.pack_histogram({x: sizes.count(x) for x in set(sizes)}, 20)
        assert sum(t for _, t in plan) <= best + 1
        assert sorted(x for f, t in plan for x in f * t) == sorted(sizes)


def _orders(n):
    import itertools

    return itertools.islice(itertools.permutations(range(n)), 0, None, 7)


def _bins(sizes, order, room):
    left, bins = 0, 0
    for i in order:
        if sizes[i] > left:
            bins, left = bins + 1, room
        left -= sizes[i]
    return bins


def test_mix_meets_its_targets(spark, odd):
    rows = mixing.mix(table(spark, SF, "documents")).toPandas()
    assert (rows["taken"] <= 2 * rows["size"]).all() and (rows["taken"] >= 0).all()
    docs = table(spark, SF, "documents").select("doc_id", "source").toPandas()
    by = rows.merge(docs, on="doc_id").groupby("source").agg(taken=("taken", "sum"), target=("target", "first"), size=("size", "sum"))
    assert (abs(by["taken"] - by["target"]) <= 1).all() and by["target"].sum() == pytest.approx(1.5 * rows["size"].sum())
    again = mixing.mix(odd, ("doc_id", "size")).count()
    assert again == len(ODD) and mixing.mix(odd.limit(0)).count() == 0


def test_top_k_is_exact(spark):
    r = np.random.default_rng(6)
    rows = [(i, r.normal(size=8).round(3).tolist()) for i in range(300)] + [(300, None), (301, [float("nan")] * 8), (302, [None] * 8), (303, [0.0] * 8), (304, [0.0] * 8), (305, [])]
    frame = spark.createDataFrame([(*x, "y") for x in rows], "vec_id long, embedding array<float>, score string")
    got = {}
    for x in nearest.top_k(frame, block_rows=64, block_queries=4).collect():
        got.setdefault(x["query_id"], []).append((x["rank"], x["vec_id"], x["score"]))
    good = {i: np.floor(np.array(v, np.float32).astype(float) * 256).astype(int) for i, v in rows if v and all(c is not None and c == c for c in v)}
    for q in [i for i in good if i % 50 == 0]:
        want = sorted(((-int(good[q] @ v), i) for i, v in good.items() if i != q))[:5]
        assert sorted(got[q]) == [(n, i, -s) for n, (s, i) in enumerate(want, 1)]
    assert nearest.top_k(frame.limit(0)).count() == 0


def test_pipeline_stages(spark):
    docs = table(spark, SF, "documents")
    columns = docs.columns
    before = docs.count()
    for name, stage in corpus_pipeline.STAGES[:3]:
        docs = stage(spark, docs, SF)
        assert docs.columns == columns
        docs = spark.createDataFrame(docs.toPandas(), docs.schema)
        assert 0 < docs.count() <= before, name
    ids = [r["doc_id"] for r in docs.select("doc_id").collect()]
    assert len(ids) == len(set(ids))
    mixed = corpus_pipeline.STAGES[3][1](spark, docs, SF)
    assert mixed.columns == columns and mixed.groupBy("doc_id").count().agg({"count": "max"}).first()[0] <= 2
    assert check_packing(corpus_pipeline.STAGES[4][1](spark, mixed, SF).collect(), 2048)
