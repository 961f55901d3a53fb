"""Formulas: forms, equivalences under simplification, and equal answers of masks, columns and SQL."""

import duckdb
import numpy as np
import pandas as pd
from hypothesis import given, settings
from hypothesis import strategies as st

from matchrules.formula import And, Atom, Const, Guard, Not, Or, Vote, from_json, is_conjunctive, is_dnf, score_name, simplify
from matchrules.functions.registry import names

ATTRS = ("a", "b", "c")
atoms = st.builds(Atom, st.sampled_from(ATTRS), st.sampled_from(("f", "g")), st.sampled_from((0, 400, 1001, 1500, 2001)))


def compound(inner):
    many = st.lists(inner, min_size=1, max_size=3).map(tuple)
    return st.one_of(st.builds(Not, inner), st.builds(And, many), st.builds(Or, many), st.builds(Guard, st.sampled_from(ATTRS), inner, inner), st.builds(Vote, many, st.integers(0, 4)))


rules = st.recursive(st.one_of(atoms, st.builds(Const, st.booleans())), compound, max_leaves=8)
GRID = {(a, f): np.array([int(v) for v in np.random.default_rng(i * 7 + j).choice([0, 200, 501, 750, 1000], 60)]) for i, a in enumerate(ATTRS) for j, f in enumerate(("f", "g", "no_nulls"))}


@settings(max_examples=200, deadline=None)
@given(rules)
def test_simplify_keeps_truth_and_does_not_grow(rule):
    small = simplify(rule)
    assert (small.mask(GRID) == rule.mask(GRID)).all()
    if not any(isinstance(x, Vote) for x in rule.walk()):
        assert small.atom_count() <= rule.atom_count()


@settings(max_examples=60, deadline=None)
@given(rules)
def test_json_and_sql_agree_with_masks(rule):
    assert from_json(rule.to_json()) == rule
    frame = pd.DataFrame({score_name(*k): v for k, v in GRID.items()})
    got = duckdb.sql(f"SELECT {rule.sql()} AS hit FROM frame").df()["hit"].to_numpy(bool)
    assert (got == rule.mask(GRID)).all()


def test_columns_agree_with_masks(spark):
    frame = spark.createDataFrame(pd.DataFrame({"n": range(60), **{score_name(*k): v for k, v in GRID.items()}}))
    some = [Guard("a", And((Atom("a", "f", 1001), Not(Atom("b", "g", 400)))), Or((Atom("c", "f", 1500), Atom("b", "f", 400)))), Vote((Atom("a", "f", 400), Atom("b", "f", 1001), Atom("c", "g", 1500)), 2)]
    rows = frame.select("n", *[r.column().alias(f"r{i}") for i, r in enumerate(some)]).orderBy("n").toPandas()
    for i, r in enumerate(some):
        assert (rows[f"r{i}"].to_numpy(bool) == r.mask(GRID)).all()


def test_guard_takes_out_common_parts():
    name, price, brand = Atom("name", "jaccard_g2", 600), Atom("price", "equal", 1000), Atom("brand", "equal", 1000)
    rule = simplify(Guard("price", And((price, name)), And((brand, name))))
    assert rule == And((name, Guard("price", price, brand))) and rule.atom_count() == 4


def test_forms():
    a, b = Atom("a", "f", 2), Atom("b", "f", 2)
    assert is_conjunctive(And((a, b))) and not is_conjunctive(And((a, Atom("a", "g", 2))))
    assert is_dnf(Or((And((a, b)), a))) and not is_dnf(Or((And((a, b)), Atom("a", "f", 4))), one_setting_per_attr=True)
    assert simplify(Vote((a, b), 1)) == Or((a, b)) and simplify(Vote((a, b), 2)) == And((a, b)) and simplify(Vote((a, b), 0)) == Const(True)


def test_registry_has_twenty_nine_scores():
    assert len(names()) == 29
