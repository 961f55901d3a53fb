"""Banks lose no formula, and all modes draw the same examples."""

import numpy as np
import pandas as pd
import pytest
from pyspark.sql import functions as F

from matchrules.formula import And, Atom, Or, score_name
from matchrules.search.exact import Budget, Working, is_consistent, synthesize
from matchrules.search.grammar import Grammar
from matchrules.search.loop import learn_rule
from matchrules.search.verify import Matrix, _draw, draws

KEYS = [(a, f) for a in ("x", "y", "z") for f in ("equal", "jaccard_g2")]
HIDDEN = Or((And((Atom("x", "jaccard_g2", 801), Atom("y", "equal", 901))), And((Atom("z", "jaccard_g2", 1101), Atom("x", "equal", 701)))))


@pytest.mark.parametrize("most", [1, 5, 50])
def test_small_banks_lose_no_formula(most):
    for seed in range(6):
        r = np.random.default_rng(seed)
        s = {k: r.choice([0, 300, 600, 1000], 12).astype(np.int64) for k in KEYS}
        rows = Working(HIDDEN.mask(s), s)
        rule, _, spent = synthesize(rows, Grammar(4, 3, allow_not=False), Budget(max_bank=most, max_nodes=10**7))
        want, _, _ = synthesize(rows, Grammar(4, 3, allow_not=False), Budget(max_nodes=10**7))
        assert rule is not None and is_consistent(rule, rows) and rule.atom_count() == want.atom_count() and not spent.stopped


def test_a_stop_is_told():
    r = np.random.default_rng(0)
    s = {k: r.integers(0, 1001, 20).astype(np.int64) for k in KEYS}
    rule, _, spent = synthesize(Working(r.random(20) < 0.5, s), Grammar(5, 4), Budget(max_bank=20, max_nodes=300))
    assert rule is not None or spent.stopped == "nodes"


def test_draws_are_the_tables_draws(spark):
    ids = np.array([0, 1, -1, 5, 2**40 + 7, -(2**62), 2**63 - 1])
    frame = spark.createDataFrame(pd.DataFrame({"pair_id": ids}))
    for seed, step, salt in ((0, -1, 0), (3, 7, 2), (2**40, 0, 1)):
        got = {r["pair_id"]: r["d"] for r in frame.select("pair_id", _draw(seed, step, salt).alias("d")).collect()}
        assert [got[int(i)] for i in ids] == draws(ids, seed, step, salt).tolist()


def test_all_modes_give_the_same_rule(spark):
    r = np.random.default_rng(3)
    s = {k: r.integers(0, 1001, 300).astype(np.int16) for k in KEYS}
    m = Matrix(np.arange(300), HIDDEN.mask(s) ^ (r.random(300) < 0.05), s)
    frame = spark.createDataFrame(pd.DataFrame({"pair_id": m.ids, "label": m.labels, **{score_name(*k): v for k, v in m.scores.items()}}))
    found = [learn_rule(frame, Grammar(3, 3), max_steps=8, restarts=3, mode=x) for x in ("distributed", "matrix", "shipped")]
    traces = [[(c.restart, c.step, c.rule, c.confusion) for c in f.candidates] for f in found]
    assert traces[0] == traces[1] == traces[2] and found[0].rule == found[1].rule == found[2].rule and len(traces[0]) > 3
    assert frame.where(F.col("label")).count() == int(m.labels.sum())
