"""Candidates by implied Jaccard thresholds: lossless for every hashable function, and recall of its buckets."""

import pytest

from matchrules.formula import And, Atom, Or
from matchrules.functions import registry
from matchrules.functions.registry import sim
from matchrules.operators import apply
from matchrules.plans import blocking
from matchrules.workloads import parts

SETS = [f for f in registry.hashable() if f != "equal"]


@pytest.fixture(scope="module")
def sides(spark):
    words = "red blue hot cold old new bolt ring plate nut gear gear".split()
    rows = [(i, " ".join(words[(i * k * k + k) % 12] for k in range(1, 2 + i % 5))) for i in range(90)] + [(90, ""), (91, " "), (92, None), (93, "x"), (94, "bolt")]
    left = spark.createDataFrame([(i, t, f"b{i % 3}" if i % 7 else None, str(i % 4)) for i, t in rows], "id long, name string, brand string, price string")
    right = spark.createDataFrame([(1000 + i, t and t.replace("ring", "rings"), f"b{i % 2}", str(i % 5)) for i, t in rows], "id long, name string, brand string, price string")
    return left, right


def pairs(frame):
    return {(r["l_id"], r["r_id"]) for r in frame.collect()}


def test_at_least_seven_functions_are_hashable():
    assert len(registry.hashable()) >= 7 and {"equal", "jaccard_g2", "cosine_token", "dice_g3", "matching_coefficient", "block_g3", "matching_soundex"} <= set(registry.hashable())


@pytest.mark.parametrize("fn", SETS)
def test_every_hashable_function_loses_nothing(sides, fn):
    rule = Atom("name", fn, 1000 if fn.endswith("token") else 1301)
    every = pairs(apply.match_all(*sides, rule))
    assert pairs(apply.match_lossless(*sides, rule)) == every and every
    kept = pairs(apply.match_bucketed(*sides, rule))
    assert kept <= every and len(kept) >= 0.85 * len(every), (fn, len(kept), len(every))


def test_equalities_join_with_sets(sides):
    name, brand, price = Atom("name", "jaccard_g2", 1000), Atom("brand", "equal", 1000), Atom("price", "equal", 1000)
    rule = And((name, Or((brand, price))))
    blocks = blocking.plan(rule)
    assert {b.keys for b in blocks} == {("brand",), ("price",)} and {b.fn for b in blocks} == {"jaccard_g2"}
    assert blocking.plan(And((name, brand, price))) == [blocking.Block("brand", "equal", 1.0, ("price",))]
    for r in (rule, And((name, brand, price)), Or((brand, And((name, price))))):
        assert pairs(apply.match_lossless(*sides, r)) == pairs(apply.match_all(*sides, r)), r.pretty()


def test_self_pairs(spark, sides):
    left = sides[0]
    rule = Atom("name", "dice_g2", 1500)
    assert pairs(apply.match_lossless(left, left, rule, self_pairs=True)) == pairs(apply.match_all(left, left, rule, self_pairs=True))


def test_rounded_scores_are_not_lost():
    b = blocking.plan(Atom("x", "jaccard_g2", 1000))[0]
    assert b.theta == pytest.approx(0.4995) and sim("jaccard_g2").jaccard_bound(0.3) == 0.3
    assert blocking.plan(Atom("x", "overlap_g2", 1000)) is None


@pytest.mark.parametrize("query", ["bucket_recall", "match_bucketed"])
def test_bucket_recall_of_parts(spark, sf, query):
    part = spark.read.parquet(f"{sf}/part.parquet")
    l, r = parts.left_records(part), parts.right_records(part)
    from matchrules.queries import ALL_PAIRS, queries

    every = pairs(apply.match_all(l, r, ALL_PAIRS))
    if query == "match_bucketed":
        kept = pairs(queries()[query](spark, sf))
        assert kept <= every and len(kept) >= 0.9 * len(every)
    else:
        row = queries()[query](spark, sf).first()
        assert row["both"] + row["only_a"] == len(every) and row["only_b"] == 0 and row["recall"] >= 0.9
