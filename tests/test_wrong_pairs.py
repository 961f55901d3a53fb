"""counterexamples_fixed joins on what its rule needs: no row is made for each labelled pair."""

import pytest

import __spark_entry__ as driver
from matchrules.formula import And, Atom, Guard
from matchrules.operators import apply
from matchrules.queries import GUARDED
from matchrules.scores import score_columns
from matchrules.workloads import parts

NESTED = Guard("price", GUARDED.then, Guard("brand", GUARDED.other, And((Atom("kind", "equal", 1000), Atom("name", "jaccard_g2", 1400)))))


@pytest.mark.parametrize("rule", [GUARDED, NESTED, Atom("brand", "equal", 1000)])
def test_wrong_pairs_are_those_of_the_score_table(spark, sf, rule):
    w = parts.build(spark, sf)
    want = apply.counterexamples(score_columns(w.pairs, w.left, w.right, sorted(rule.score_keys())), rule)
    got = parts.wrong_pairs(spark, sf, rule)
    assert got.columns == want.columns and got.schema.simpleString() == want.schema.simpleString()
    found = sorted(map(tuple, got.collect()))
    assert found == sorted(map(tuple, want.collect())) and found


def test_counterexamples_make_no_labelled_pairs(spark, sf, monkeypatch):
    def never(*_, **__):
        raise AssertionError("a row for each pair")

    monkeypatch.setattr(parts.pairs, "residue_pairs", never)
    assert driver.queries()["counterexamples_fixed"](spark, sf).count()
