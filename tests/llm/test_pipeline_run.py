"""The whole pipeline, and its stages on tables whose other columns have the names of the stages' own."""

import numpy as np
import pytest

import corpus_pipeline
from matchrules.llm import neardup, packing, quality, toxicity
from matchrules.llm.common import free_name, table

SF = "/root/testdata/sf0.001"
CLASHES = ("size", "target", "taken", "source_size", "toxic_score", "Quality_Score", "times", "turn", "kept_key", "key", "tie", "row", "name", "rng", "id", "bands", "label", "held_out")


def check_bins(rows, size=2048):
    held = {}
    for r in rows:
        held.setdefault(r["sequence_id"], []).append((r["offset"], r["length"]))
    for places in held.values():
        at = 0
        for offset, length in sorted(places):
            assert offset == at
            at += length
        assert at <= size


def test_run_does_what_its_stages_say(spark):
    docs, labels = table(spark, SF, "documents"), table(spark, SF, "labels")
    rows = {r["doc_id"]: r for r in docs.collect()}
    toxic = toxicity.score_toxicity(docs, toxicity.train_toxicity(docs, labels)).collect()
    kept = {r["doc_id"] for r in toxic if r["toxic_score"] < toxicity.CUT}
    first = docs.where(docs["doc_id"].isin(sorted(kept)))
    good = quality.score_quality(first, quality.train_quality(first, labels)).collect()
    kept = sorted(r["doc_id"] for r in good if r["quality_score"] >= quality.CUT)
    words = neardup._WordHashes()
    bags = {i: neardup.shingle_bag(rows[i]["text"], words) for i in kept}
    parent = {i: i for i in kept}

    def find(i):
        while parent[i] != i:
            i = parent[i]
        return i

    for n, i in enumerate(kept):
        for j in kept[:n]:
            if neardup.similarity(bags[i], bags[j]) >= neardup.LIKE:
                a, b = find(i), find(j)
                parent[max(a, b)] = min(a, b)
    firsts = {i for i in kept if find(i) == i}
    packed = corpus_pipeline.run(spark, SF).collect()
    check_bins(packed)
    assert {r["doc_id"] for r in packed} <= firsts
    sizes = {i: len(rows[i]["text"].split()) for i in firsts}
    times = {}
    for r in packed:
        if r["piece"] == 0:
            times[r["doc_id"]] = times.get(r["doc_id"], 0) + 1
    taken = {}
    for i, n in times.items():
        assert n <= 2
        taken[rows[i]["source"]] = taken.get(rows[i]["source"], 0) + n * sizes[i]
    total = sum(sizes.values())
    assert sum(taken.values()) == pytest.approx(1.5 * total, abs=len(taken) * max(sizes.values()))
    encoder = packing.TextEncoder(packing.tokenizer_files()[1])
    assert all(sum(r["length"] for r in packed if r["doc_id"] == i) == times[i] * (len(np.frombuffer(encoder.encode(rows[i]["text"]), "<u4")) + 1) for i in list(times)[:20])


def test_stages_take_clashing_columns(spark):
    words = "lorem ipsum dolor sit amet consetetur sadipscing elitr sed diam".split()
    rows = [(i, " ".join(words[(i * k) % 10] + str(i % 7) for k in range(1, 30)), None if i % 9 == 0 else "en", "s%d" % (i % 2), 10) for i in range(40)] + [(None, None, None, None, None), (3, "", "de", None, 0), (3, "", "de", None, 0)]
    schema = "doc_id long, text string, lang string, source string, n_chars long, " + ", ".join(f"{c} string" for c in CLASHES)
    docs = spark.createDataFrame([(*r, *[f"{c}!" for c in CLASHES]) for r in rows], schema)
    whole = {r["doc_id"]: r["text"] for r in docs.collect()}
    for name, stage in corpus_pipeline.STAGES[:4]:
        for frame in (docs, docs.limit(0)):
            got = stage(spark, frame, SF)
            assert got.columns == docs.columns, name
            found = got.collect()
            assert all(r["size"] == "size!" and r["row"] == "row!" and r["text"] == whole[r["doc_id"]] or r["doc_id"] == 3 for r in found)
    assert corpus_pipeline.STAGES[4][1](spark, docs, SF).count() == len(rows)


def test_one_row_of_equal_rows_is_always_the_same(spark):
    docs = spark.createDataFrame([(1, "a b c d e f", f"s{i}") for i in range(20)], "doc_id long, text string, source string")
    got = {corpus_pipeline.drop_near_duplicates(spark, docs.repartition(n), "").first()["source"] for n in (1, 3, 7)}
    assert len(got) == 1


def test_blank_texts_are_one_class(spark):
    docs = spark.createDataFrame([(1, "   "), (2, "\n\t"), (3, ""), (4, None), (5, "a b")], "doc_id long, text string")
    assert {r["doc_id"]: r["class_id"] for r in neardup.near_duplicates(docs).collect()} == {1: 1, 2: 1, 3: 1, 4: 1, 5: 5}


def test_free_names(spark):
    frame = spark.createDataFrame([(1, 2)], "Score int, score_ int")
    assert free_name(frame, "score") == "score__" and free_name(frame, "other") == "other"


def test_many_copies_of_one_text_and_a_busy_centre(spark):
    base = [f"w{i}" for i in range(120)]
    rows = [(i, " ".join(base)) for i in range(2000)]
    for i in range(300):  # near copies of one text: one word changed
        rows.append((5000 + i, " ".join([*base[: i % 120], f"x{i}", *base[i % 120 + 1 :]])))
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    got = neardup.near_duplicates(docs).collect()
    assert len(got) == len(rows) and {r["class_id"] for r in got} == {0}
    pairs = spark.createDataFrame([(i, 0) for i in range(1, 60)], "a long, b long")
    texts = spark.createDataFrame([(i, rows[-i][1]) for i in range(1, 60)] + [(0, rows[0][1])], "id long, text string")
    one, many = (sorted(map(tuple, neardup.verified(pairs, texts, slice_rows=n).collect())) for n in (1000, 7))
    assert one == many and len(one) == 59


def test_repeated_rows_count_once(spark):
    base = [f"w{i}" for i in range(60)]
    rows = [(1, " ".join(base))] * 5 + [(2, " ".join([*base[:30], "x", *base[31:]]))] * 4 + [(3, " ".join([*base[:59], "y"]))]
    got = neardup.near_duplicates(spark.createDataFrame(rows, "doc_id long, text string")).collect()
    assert sorted(map(tuple, got)) == [(1, 1, 5)] * 5 + [(2, 1, 4)] * 4 + [(3, 1, 1)]


def test_recall_of_planted_near_copies(spark):
    r = np.random.default_rng(1)
    words = np.array([f"v{i}" for i in range(5000)])
    rows, planted = [], []
    for i in range(120):
        text = r.choice(words, 200)
        copy = text.copy()
        copy[r.integers(0, 200, 1 + i % 5)] = "changed"
        rows += [(2 * i, " ".join(text)), (2 * i + 1, " ".join(copy))]
        known = neardup._WordHashes()
        planted.append((2 * i, neardup.similarity(neardup.shingle_bag(rows[-2][1], known), neardup.shingle_bag(rows[-1][1], known)) >= neardup.LIKE))
    got = {x["doc_id"]: x["class_id"] for x in neardup.near_duplicates(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert sum(y for _, y in planted) > 80
    assert all((got[i + 1] == i) == y and got[i] == i for i, y in planted)
