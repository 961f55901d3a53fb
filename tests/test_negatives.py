"""Negatives are made without comparing or moving the pairs that stay."""

from pyspark.sql import functions as F

from matchrules import pairs


def plan_rows(df):
    """Rows that exchanges wrote and cross joins made when ``df`` was last run."""
    found, left = [], [df._jdf.queryExecution().executedPlan()]
    while left:
        node = left.pop()
        left += [node.children().apply(i) for i in range(node.children().size())]
        left += [node.executedPlan()] if node.nodeName() == "AdaptiveSparkPlan" else [node.plan()] if node.nodeName().endswith("QueryStage") else []
        for metric in ("shuffleRecordsWritten", "numOutputRows"):
            if metric == "shuffleRecordsWritten" or any(x in node.nodeName() for x in ("NestedLoop", "Cartesian")):
                found += [node.metrics().apply(metric).value()] if node.metrics().contains(metric) else []
    return found


def grams(text):
    text = text.lower()
    return {text[k : k + 3] for k in range(max(len(text) - 2, 1))} if text else set()


def jaccard(a, b):
    return int((1.0 if not a and not b else len(a & b) / len(a | b)) * 1000 + 0.5)


def test_pairs_that_stay_are_not_moved(spark, monkeypatch):
    monkeypatch.setattr(pairs, "CELL", 64)
    rows = spark.range(300).select("id", F.concat(F.lit("Supplier#"), F.lpad("id", 9, "0")).alias("name"), (F.col("id") % 2).cast("string").alias("nation"))
    same = rows.select(F.col("id").alias("l_id"), F.col("id").alias("r_id"))
    df = pairs.make_negatives(rows, rows, same, max_tri_jaccard=700).select("l_id", "r_id")
    held = {r["id"]: grams(f"{r['name']} {r['nation']}") for r in rows.collect()}
    got = df.collect()
    want = {(a, b) for a, x in held.items() for b, y in held.items() if a != b and jaccard(x, y) <= 700}
    assert len(got) == len(want) and set(map(tuple, got)) == want and len(want) < 300 * 299
    assert max(plan_rows(df)) < 20_000  # of 90000 pairs


def test_odd_records_and_positives(spark):
    names = [(1, "abcdef"), (2, "abcdeg"), (3, ""), (4, None), (5, "ab"), (6, "AB"), (6, "xyzxyz"), (7, "xyzxyz"), (None, "qqqq")]
    rows = spark.createDataFrame(names, "id long, name string")
    positives = spark.createDataFrame([(1, 5), (1, 5), (7, 1), (2, 99)], "l_id long, r_id long")
    for most in (0, 500, 700, 1000):
        got = pairs.make_negatives(rows, rows, positives, max_tri_jaccard=most).select("l_id", "r_id").collect()
        want = [(a, b) for a, x in names for b, y in names if jaccard(grams(x or ""), grams(y or "")) <= most and (a, b) not in {(1, 5), (7, 1), (2, 99)}]
        key = lambda t: tuple(-1 if x is None else x for x in t)
        assert sorted(map(key, got)) == sorted(map(key, want))
