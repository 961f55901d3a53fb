"""Presets are searched with the published settings, bounded by nothing else."""

import math

import numpy as np
import pytest

from matchrules.formula import And, Atom
from matchrules.search import exact, loop
from matchrules.search.exact import Budget, Working, synthesize
from matchrules.search.grammar import Grammar, preset
from matchrules.search.loop import learn_rule
from matchrules.search.verify import Matrix

KEYS = [(a, f) for a in ("x", "y", "z") for f in ("equal", "jaccard_g2")]


@pytest.mark.parametrize("form", ["search", "composed", "voted"])
def test_a_preset_is_bounded_by_time_alone(monkeypatch, form):
    met = []
    monkeypatch.setattr(loop, "learn_rule", lambda scores, grammar, **settings: met.append(settings))
    loop.learn_preset(None, preset(form))
    assert met[0]["max_nodes"] == math.inf and met[0]["step_seconds"] == 900 and met[0]["max_steps"] == 1000 and met[0]["restarts"] == 5


def test_arrays_are_shipped_a_restart_a_task(spark):
    r = np.random.default_rng(3)
    s = {k: r.integers(0, 1001, 300).astype(np.int16) for k in KEYS}
    hidden = And((Atom("x", "jaccard_g2", 801), Atom("y", "equal", 901)))
    m = Matrix(np.arange(300), hidden.mask(s) ^ (r.random(300) < 0.05), s)
    one, other = (learn_rule(m, Grammar(3, 3), max_steps=6, restarts=3, mode=x) for x in ("matrix", "shipped"))
    assert [(c.restart, c.step, c.rule) for c in one.candidates] == [(c.restart, c.step, c.rule) for c in other.candidates] and one.rule == other.rule


def test_contradictory_examples_need_no_search():
    s = {k: np.array([0, 300, 300, 1000, 700, 200]) for k in KEYS}
    rule, _, spent = synthesize(Working(np.array([0, 1, 0, 1, 0, 1], bool), s), Grammar(8, 4), Budget())
    assert rule is None and not spent.nodes and not spent.stopped


def test_forgotten_failures_lose_no_formula(monkeypatch):
    r = np.random.default_rng(1)
    s = {k: r.choice([0, 300, 600, 1000], 12).astype(np.int64) for k in KEYS}
    rows = Working(And((Atom("x", "equal", 901), Atom("y", "jaccard_g2", 501), Atom("z", "equal", 301))).mask(s), s)
    want = synthesize(rows, Grammar(4, 3), Budget(max_nodes=math.inf))[0]
    monkeypatch.setattr(exact, "FAILED", 3)
    got, _, spent = synthesize(rows, Grammar(4, 3), Budget(max_nodes=math.inf))
    assert got == want is not None and not spent.stopped
