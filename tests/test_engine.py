"""Whole-relation operators against brute force, workloads against known counts, entry points and streams."""

import duckdb
import pytest
from pyspark.sql import functions as F

import __spark_entry__ as driver
from matchrules.formula import And, Atom, Or
from matchrules.operators import apply
from matchrules.plans import blocking
from matchrules.queries import ALL_PAIRS, GUARDED
from matchrules.register import register
from matchrules.scores import score_columns
from matchrules.sources import tables
from matchrules.streaming import matching
from matchrules.workloads import parts, persons


def test_parts_have_the_known_counts(spark, sf):
    w = parts.build(spark, sf)
    assert {r["label"]: r["count"] for r in w.pairs.groupBy("label").count().collect()} == {True: 140, False: 962}
    assert {r["fold"]: r["n"] for r in w.pairs.where("label").groupBy("fold").agg(F.count("*").alias("n")).collect()} == dict.fromkeys(range(5), 28)
    s = score_columns(w.pairs, w.left, w.right, GUARDED.score_keys())
    from matchrules.measures import confusion

    c = confusion(GUARDED, s)
    assert (c.tp, c.fp, c.fn) == (120, 1, 20)


def test_persons_scores(spark):
    w = persons.build(spark)
    rows = score_columns(w.pairs, w.left, w.right, [("name", "jaccard_g2"), ("name", "levenshtein")])
    got = {(r["l_id"], r["r_id"]): (r[3 + 1], r[3 + 2]) for r in rows.select("l_id", "r_id", "pair_id", "label", "s__name__jaccard_g2", "s__name__levenshtein").collect()}
    assert got[1, 101] == (1000, 1000) and got[2, 101] == (478, 591) and got[4, 102] == (545, 800) and got[1, 102] == (36, 136) and got[4, 101] == (34, 136)
    assert all(r.atom_count() >= 4 for r in persons.hand_rules().values())


def test_ways_of_matching_agree(spark, sf):
    part = spark.read.parquet(f"{sf}/part.parquet")
    l, r = parts.left_records(part), parts.right_records(part)
    every = {tuple(x) for x in apply.match_all(l, r, ALL_PAIRS).collect()}
    assert every == {tuple(x) for x in apply.match_lossless(l, r, ALL_PAIRS).collect()}
    kept = {tuple(x) for x in apply.match_bucketed(l, r, ALL_PAIRS).collect()}
    assert kept <= every and len(kept) >= 0.9 * len(every)
    same = And((Atom("name", "jaccard_g2", 2000), Atom("brand", "equal", 1000)))
    assert {tuple(x) for x in apply.match_bucketed(l, r, same).collect()} == {tuple(x) for x in apply.match_all(l, r, same).collect()}


def test_blocks():
    a, b = Atom("x", "jaccard_g2", 1000), Atom("y", "equal", 1000)
    assert blocking.plan(And((a, b)))[0].fn == "equal" and len(blocking.plan(Or((a, b)))) == 2
    assert blocking.plan(Or((a, Atom("z", "levenshtein", 1000)))) is None
    bands, rows = blocking.choose_bands(0.5)
    assert bands * rows <= 128 and 1 - (1 - 0.7**rows) ** bands > 0.9


@pytest.mark.parametrize("name", ["scores_jaccard_g3", "scores_block_g3", "fold_metrics", "vote_best", "threshold_separation", "match_equi_key", "gold_documents", "learned_rule_eval"])
def test_queries_match_their_sql(spark, sf, name):
    con = duckdb.connect()
    for t in "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split():
        con.sql(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    got = driver.queries()[name](spark, sf).toPandas()
    con.register("got", got)
    columns = ", ".join(f'"{c}"' for c in sorted(got.columns))
    con.sql(f"CREATE TABLE want AS SELECT {columns} FROM ({driver.oracle_sql()[name]})")
    assert con.sql(f"SELECT count(*) FROM (SELECT {columns} FROM got EXCEPT ALL SELECT * FROM want)").fetchall() == [(0,)]
    assert len(got) == con.sql("SELECT count(*) FROM want").fetchall()[0][0]


def test_every_oracle_has_a_query():
    assert set(driver.oracle_sql()) <= set(driver.queries())


def test_streams(spark, sf, tmp_path):
    part = spark.read.parquet(f"{sf}/part.parquet")
    l, r = parts.left_records(part), parts.right_records(part)
    l.repartition(2).write.parquet(str(tmp_path / "in"))
    stream = tables.stream_relation(spark, str(tmp_path / "in"), "id long, name string, brand string, kind string, price string")
    rule = And((Atom("brand", "equal", 1000), Atom("name", "jaccard_g2", 1000)))
    q = matching.match_against(stream, r, rule).writeStream.format("memory").queryName("met").option("checkpointLocation", str(tmp_path / "c")).start()
    q.processAllAvailable()
    q.stop()
    assert {tuple(x) for x in spark.table("met").collect()} == {tuple(x) for x in apply.match_all(l, r, rule).collect()}


def test_sql_surface(spark):
    assert "match_rule" in register(spark)
    rule = And((Atom("a", "equal", 1000), Atom("b", "jaccard_g2", 800)))
    assert spark.sql(f"SELECT * FROM explain_rule('{rule.to_json()}')").count() == 2
    assert spark.sql("SELECT sim_jaro('martha', 'marhta') AS s").first()["s"] == 944
    got = spark.sql(f"SELECT match_rule('{rule.to_json()}', map('a__equal', 1000, 'b__jaccard_g2', 300)) AS hit").first()["hit"]
    assert got is False
