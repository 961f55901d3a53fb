"""Records that share their values are matched, scored and counted once for all of them."""

import duckdb
import pytest
from pyspark.sql import functions as F

import __spark_entry__ as driver
from matchrules.operators import apply
from matchrules.queries import ALL_PAIRS
from matchrules.workloads import parts


@pytest.fixture(scope="module")
def copies(spark, sf, tmp_path_factory):
    """A folder whose parts are those of ``sf`` eight times with shifted keys."""
    path = tmp_path_factory.mktemp("copies")
    duckdb.sql(f"COPY (SELECT * REPLACE (CAST(p_partkey + j * 200 AS BIGINT) AS p_partkey) FROM '{sf}/part.parquet', (SELECT unnest(range(8)) AS j)) TO '{path}/part.parquet'")
    return str(path)


def rows_of_plan(df, name):
    """Rows that the nodes of this name made when ``df`` was last run."""
    found, left = [], [df._jdf.queryExecution().executedPlan()]
    while left:
        node = left.pop()
        left += [node.children().apply(i) for i in range(node.children().size())]
        left += [node.executedPlan()] if node.nodeName() == "AdaptiveSparkPlan" else [node.plan()] if node.nodeName().endswith("QueryStage") else []
        if name in node.nodeName() and node.metrics().contains("numOutputRows"):
            found.append(node.metrics().apply("numOutputRows").value())
    return found


def same_as_sql(spark, folder, name):
    con = duckdb.connect()
    con.sql(f"CREATE VIEW part AS SELECT * FROM '{folder}/part.parquet'")
    key = lambda rows: sorted((tuple(round(x, 9) if isinstance(x, float) else x for x in r) for r in rows), key=repr)
    df = driver.queries()[name](spark, folder)
    got = df.collect()
    assert key(got) == key(con.sql(driver.oracle_sql()[name]).fetchall())
    return df, len(got)


@pytest.mark.parametrize("name", ["common_matches_parts", "extra_matches_parts"])
def test_second_rule_makes_no_pairs_of_its_own(spark, copies, name):
    df, n = same_as_sql(spark, copies, name)
    assert n and max(rows_of_plan(df, "Join")) <= n


def test_recall_is_counted_on_values(spark, copies):
    part = spark.read.parquet(f"{copies}/part.parquet")
    l, r = parts.left_records(part), parts.right_records(part)
    plain = apply.compare_matches(apply.match_lossless(l, r, ALL_PAIRS), apply.match_bucketed(l, r, ALL_PAIRS)).first()
    df = driver.queries()["bucket_recall"](spark, copies)
    assert df.collect() == [plain] and plain["both"] > 8000
    assert max(rows_of_plan(df, "Join")) < plain["both"]


def test_values_keep_nulls_and_ids(spark):
    rows = [(1, "red pin", None, "k"), (2, "red pin", None, "k"), (3, "red pin", "b", "k"), (4, None, "b", "k"), (5, "red pin", "b", None)]
    l = spark.createDataFrame(rows, "id long, name string, brand string, price string")
    got = {tuple(x) for x in apply.match_lossless(l, l.withColumn("id", F.col("id") + 10), ALL_PAIRS).collect()}
    assert got == {tuple(x) for x in apply.match_all(l, l.withColumn("id", F.col("id") + 10), ALL_PAIRS).collect()} and (1, 12) in got


@pytest.mark.parametrize("fold", [False, True])
def test_counts_are_those_of_the_pairs(spark, copies, fold):
    from matchrules import counted
    from matchrules.queries import GUARDED
    from matchrules.scores import score_columns

    keys, w = GUARDED.score_keys(), parts.build(spark, copies)
    want = counted.plain_counts(score_columns(w.pairs, w.left, w.right, keys), fold)
    got = parts.counts(spark, copies, keys, fold).select(*want.columns)
    assert sorted(map(tuple, got.collect())) == sorted(map(tuple, want.collect())) and got.count() > 8


@pytest.mark.parametrize("name", ["atom_curve", "best_single_atom", "compose_best_pairs", "fold_metrics", "cube_report"])
def test_reports_make_no_row_for_each_pair(spark, copies, name):
    df, _ = same_as_sql(spark, copies, name)
    assert max(rows_of_plan(df, "Join"), default=0) <= 1600  # of 62,000 pairs; compose_best_pairs has run before its frame is made


def test_best_matches_make_no_row_for_each_pair(spark, copies):
    df, n = same_as_sql(spark, copies, "best_match_per_record")
    assert n == 1600 and sum(rows_of_plan(df, "Join")) < parts.build(spark, copies).pairs.count()


def test_weighted_rows_count_and_are_drawn_as_their_pairs():
    import numpy as np

    from matchrules.formula import Atom
    from matchrules.search.grammar import Grammar
    from matchrules.search.loop import learn_rule
    from matchrules.search.verify import Matrix

    r = np.random.default_rng(5)
    s, y, n = {("x", "equal"): r.choice([0, 400, 1000], 40).astype(np.int16), ("y", "equal"): r.choice([0, 1000], 40).astype(np.int16)}, r.random(40) < 0.5, r.integers(1, 50, 40)
    few, many = Matrix(np.arange(40), y, s, n), Matrix(np.arange(n.sum()), np.repeat(y, n), {k: np.repeat(v, n) for k, v in s.items()})
    for atom in (Atom("x", "equal", 700), Atom("y", "equal", 1000)):
        assert few.confusion(atom)[0] == many.confusion(atom)[0]
    heavy = Matrix(np.arange(3), np.ones(3, bool), {}, np.array([1, 1, 8]))
    drawn = [heavy.drawn(np.ones(3, bool), 0, step, 0) for step in range(2000)]
    assert abs(drawn.count(2) / 2000 - 0.8) < 0.04
    found = learn_rule(few, Grammar(3, 3), max_steps=8, restarts=2)
    assert found.confusion == many.confusion(found.rule)[0]
    single = Matrix(few.ids, y, s, np.ones(40, np.int64))
    assert [c.rule for c in learn_rule(single, Grammar(3, 3), max_steps=8).candidates] == [c.rule for c in learn_rule(Matrix(few.ids, y, s), Grammar(3, 3), max_steps=8).candidates]


def test_learning_queries_make_no_row_for_each_pair(spark, copies, monkeypatch):
    from matchrules import queries

    monkeypatch.setattr(queries, "_parts_scores", lambda *_: pytest.fail("pairs were made as rows"))
    rows = driver.queries()["learn_search"](spark, copies).collect()
    assert all(r["tp"] + r["fn"] == 8 * 140 for r in rows) and len(rows) > 3


def test_page_pairs_are_counted_and_not_made(spark, sf):
    from matchrules.pairs import dataset_stats, single_stats
    from matchrules.workloads import texts

    w = texts.pages(spark, sf)
    df = driver.queries()["pairs_page_stats"](spark, sf)
    assert df.collect() == dataset_stats(w.pairs, w.left, w.right).collect()
    assert sum(rows_of_plan(df, "NestedLoop") + rows_of_plan(df, "Cartesian")) <= 1  # of all 1225 pairs of 50 pages
    records = spark.createDataFrame([(1, "a"), (1, None), (2, "b"), (3, None)], "id long, x string")
    gold = spark.createDataFrame([(1, 2)], "l_id long, r_id long")
    assert tuple(single_stats(gold, records).first()) == (2, 5, 1, 4.0)


def test_alike_texts_are_compared_once(spark, sf):
    from matchrules.pairs import make_negatives

    one = spark.read.parquet(f"{sf}/supplier.parquet").select(F.col("s_suppkey").alias("id"), F.col("s_name").alias("name"), F.col("s_nationkey").cast("string").alias("nation"))
    rows = one.crossJoin(spark.range(6).withColumnRenamed("id", "j")).select((F.col("id") + 10 * F.col("j")).alias("id"), "name", F.when(F.col("id") > 2, F.col("nation")).alias("nation"))
    same = rows.select(F.col("id").alias("l_id"), F.col("id").alias("r_id"))
    df = make_negatives(rows, rows, same, max_tri_jaccard=700).select("l_id", "r_id")
    held = {r["id"]: " ".join(x for x in (r["name"], r["nation"]) if x is not None) for r in rows.collect()}
    grams = {i: {t[k : k + 3] for k in range(len(t) - 2)} for i, t in held.items()}
    got, far = {tuple(r) for r in df.collect()}, lambda a, b: int(len(a & b) / len(a | b) * 1000 + 0.5) <= 700
    assert got == {(i, j) for i in grams for j in grams if i != j and far(grams[i], grams[j])} and got
    assert max(rows_of_plan(df, "NestedLoop") + rows_of_plan(df, "Cartesian")) <= 100  # ten texts; sixty suppliers


def test_trees_weigh_rows_of_counts(spark, copies, monkeypatch):
    from matchrules import queries
    from matchrules.baselines import models

    scores, counts = queries._parts_scores(spark, copies), queries._parts_counts(spark, copies, queries.CORE)
    plain, weighed = models.tree(scores, 2), models.tree(counts, 2)
    assert plain.confusion(scores) == weighed.confusion(counts) and models.tree_to_rule(plain) == models.tree_to_rule(weighed)
    with pytest.raises(ValueError):
        models.tree(counts, 2, least=5)
