"""Synthesis and search: thresholds, smallest rules, known-rule recovery, combination over truth tables."""

import itertools

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from matchrules import measures
from matchrules.combine.compose import collapse, compose, headroom, top_rules, vote
from matchrules.formula import And, Atom, Guard, Not, Or
from matchrules.search.exact import Working, is_consistent, separating_threshold, synthesize
from matchrules.search.grammar import Grammar, dnf_space_size, largest_size, preset
from matchrules.search.loop import learn_rule
from matchrules.search.naive import learn_naive
from matchrules.search.verify import Matrix

scores = st.lists(st.integers(0, 1000), max_size=6)


@pytest.mark.parametrize(("yes", "no", "want"), [([1000, 478], [], 478), ([0], [], None), ([], [300], 1300), ([], [1000], None), ([500], [500], None), ([600], [599], 1199)])
def test_threshold_edges(yes, no, want):
    assert separating_threshold(yes, no) == want


@given(scores, scores)
def test_threshold_separates_or_nothing_does(yes, no):
    t = separating_threshold(yes, no)
    if t is not None:
        assert all(2 * s >= t for s in yes) and not any(2 * s >= t for s in no)
    elif yes and no:
        assert max(no) >= min(yes)


def random_rows(seed, m=8):
    r = np.random.default_rng(seed)
    s = {(a, f): r.choice([0, 300, 600, 1000], m).astype(np.int64) for a in "ab" for f in ("equal", "jaccard_g2")}
    s |= {(a, "no_nulls"): r.choice([0, 1000], m).astype(np.int64) for a in "ab"}
    return Working(r.random(m) < 0.5, s)


@settings(max_examples=40, deadline=None)
@given(st.integers(0, 10_000))
def test_synthesis_is_consistent_and_smallest(seed):
    rows = random_rows(seed)
    rule, bound, spent = synthesize(rows, Grammar(4, 3))
    if rule is not None:
        assert is_consistent(rule, rows) and rule.atom_count() <= 4 and rule.depth() <= 3
        cuts = sorted({int(x) for v in rows.scores.values() for x in v})
        single = [Atom(a, f, x + y) for (a, f) in rows.scores if f != "no_nulls" for x, y in itertools.pairwise([0, *cuts, 1000])]
        single += [Not(x) for x in single]
        if rule.atom_count() > 1:
            assert not any(is_consistent(x, rows) for x in single)
        if rule.atom_count() > 2:
            assert not any(is_consistent(k((x, y)), rows) for x, y in itertools.combinations(single[:24], 2) for k in (And, Or))


def hidden_matrix(flip=0.0, n=600):
    r = np.random.default_rng(3)
    s = {(a, f): r.integers(0, 1001, n).astype(np.int16) for a in ("x", "y", "z") for f in ("equal", "jaccard_g2")}
    s |= {(a, "no_nulls"): np.where(r.random(n) < 0.7, 1000, 0).astype(np.int16) for a in ("x", "y", "z")}
    hidden = And((Atom("x", "jaccard_g2", 801), Or((Atom("y", "equal", 1201), Atom("z", "jaccard_g2", 1401)))))
    labels = hidden.mask(s)
    labels ^= r.random(n) < flip
    return Matrix(np.arange(n), labels, s)


def test_known_rule_is_recovered_and_result_is_best_of_trace():
    m = hidden_matrix()
    found = learn_rule(m, Grammar(4, 3), max_steps=60, restarts=3)
    assert found.confusion.f >= 0.97
    assert found.confusion.f == max(c.confusion.f for c in found.candidates)
    p = int(m.labels.sum())
    assert found.confusion.f >= 2 * p / (len(m.ids) + p)
    for k in range(3):
        bounds = [c.bound for c in found.candidates if c.restart == k]
        assert bounds == sorted(bounds)


def test_noise_and_naive():
    m = hidden_matrix(0.02)
    assert learn_rule(m, Grammar(4, 3), max_steps=30, restarts=3).confusion.f >= 0.8
    assert learn_naive(m, Grammar(2, 2), max_enumerated=300).confusion.f > 0.3


def test_modes_agree(spark):
    import pandas as pd

    from matchrules.formula import score_name

    m = hidden_matrix(n=200)
    frame = spark.createDataFrame(pd.DataFrame({"pair_id": m.ids, "label": m.labels, **{score_name(*k): v for k, v in m.scores.items()}}))
    one, two = (learn_rule(frame, Grammar(3, 3), max_steps=6, restarts=2, mode=x) for x in ("matrix", "shipped"))
    assert one.rule == two.rule and one.confusion == two.confusion
    spread = learn_rule(frame.repartition(5), Grammar(3, 3), max_steps=4, restarts=2, mode="distributed")
    again = learn_rule(frame.repartition(2), Grammar(3, 3), max_steps=4, restarts=2, mode="distributed")
    assert spread.rule == again.rule and spread.confusion == again.confusion
    with pytest.raises(ValueError):
        learn_rule(frame.where("label"), Grammar(3, 3))


def test_combinations_match_whole_counts():
    m = hidden_matrix(0.1)
    found = learn_rule(m, Grammar(3, 3), max_steps=15, restarts=2)
    rules = [c.rule for c in top_rules(found.candidates, 6)]
    for rule, counts in (compose(rules, m, 3), compose(rules, m, 2, "any"), vote(rules, m, 3)):
        assert m.confusion(rule)[0] == counts
    assert compose(rules, m, 3)[1].f >= m.confusion(rules[0])[0].f - 1e-12
    _, pos, neg = collapse(rules, m)
    assert headroom(pos, neg) >= compose(rules, m, 3)[1].f - 1e-12
    assert vote(rules[:1], m, 1)[1].f >= m.confusion(rules[0])[0].f - 1e-12


def test_sizes_and_measures():
    assert dnf_space_size(5) == 4_294_967_295 and largest_size(4) == 15 and preset("voted").pick == 5
    c = measures.Confusion(8, 2, 4, 10)
    assert c.f == pytest.approx(2 * c.precision * c.recall / (c.precision + c.recall)) and measures.Confusion(0, 0, 3, 1).f == 0.0
    assert measures.student_t(99) == pytest.approx(2.6264, abs=1e-3)
    assert [round(x, 2) for x in measures.preference_share()] == [67.13, 23.15, 9.72]
    assert Guard("a", Atom("a", "equal", 2), Atom("b", "equal", 2)).atom_count() == 3
