"""Exact synthesis against a brute-force enumeration of all formulas, and formulas with guards in both halves."""

import itertools

import numpy as np
import pytest

from matchrules.formula import And, Atom, Guard, Or
from matchrules.search.exact import Budget, Working, is_consistent, synthesize
from matchrules.search.grammar import Grammar


def two_valued(r, attrs, m, guards):
    s = {(a, "equal"): r.choice([0, 1000], m).astype(np.int64) for a in attrs}
    for a in guards:
        s[a, "no_nulls"] = r.choice([0, 1000], m).astype(np.int64)
        s[a, "equal"] = np.where(s[a, "no_nulls"] > 0, s[a, "equal"], 0)
    return s


def smallest(rows, max_atoms, max_depth, allow_not=True):
    """Fewest atoms of any formula that is right on all rows, by all truth vectors of each size and depth; None beyond the bounds."""
    full = (1 << len(rows)) - 1
    as_int = lambda mask: sum(1 << i for i, x in enumerate(mask) if x)
    target = as_int(rows.labels)
    single = set()
    for (_, f), s in rows.scores.items():
        if f == "no_nulls":
            continue
        for cut in {0, *s.tolist(), 1001}:
            mask = as_int(s >= cut)
            if (mask == full and s.min() == 0) or (mask == 0 and s.max() == 1000):
                continue  # no threshold gives it
            single.add(mask)
    guards = [as_int(s > 0) for (_, f), s in rows.scores.items() if f == "no_nulls"]
    made = {1: {1: single, 2: {full & ~x for x in single} if allow_not else set()}}  # size -> depth -> masks; a negation is a level
    if target in made[1][1] | made[1][2]:
        return 1
    for size in range(2, max_atoms + 1):
        made[size] = {}
        for depth in range(2, max_depth + 1):
            out = set()
            held = lambda k, d=depth: set().union(*(made[k].get(e, set()) for e in range(1, d)))
            for i in range(1, size):
                for x, y in itertools.product(held(i), held(size - i)):
                    out |= {x & y, x | y}
            for g in guards:
                for i in range(1, size - 1):
                    out |= {(x & g) | (y & ~g & full) for x, y in itertools.product(held(i), held(size - 1 - i))}
            made[size][depth] = out
            if target in out:
                return size
    return None


@pytest.mark.parametrize("seed", range(40))
def test_smallest_formula_of_up_to_five_atoms(seed):
    r = np.random.default_rng(seed)
    attrs = "abc"
    rows = Working(r.random(7) < 0.5, two_valued(r, attrs, 7, attrs[: seed % 3]))
    depth, allow_not = 2 + seed % 3, seed % 4 != 0
    rule, _, spent = synthesize(rows, Grammar(5, depth, allow_not=allow_not), Budget(max_nodes=10**6))
    want = smallest(rows, 5, depth, allow_not)
    assert not spent.stopped
    assert (rule.atom_count() if rule else None) == want
    if rule:
        assert is_consistent(rule, rows)


def test_two_guards_in_one_conjunction_and_disjunction():
    r = np.random.default_rng(11)
    s = two_valued(r, "abcd", 36, "ab")
    first, second = (Guard(x, Atom(x, "equal", 1000), Atom(y, "equal", 1000)) for x, y in ("ac", "bd"))
    for kind in (And, Or):
        rows = Working(kind((first, second)).mask(s), s)
        for depth in (6, 8):
            rule, _, spent = synthesize(rows, Grammar(depth, 4), Budget())
            assert rule is not None and is_consistent(rule, rows) and rule.atom_count() <= 6 and not spent.stopped


def test_depth_bounds_keep_shallow_formulas():
    r = np.random.default_rng(5)
    s = two_valued(r, "abcd", 16, "")
    want = Or((And((Atom("a", "equal", 1000), Atom("b", "equal", 1000))), And((Atom("c", "equal", 1000), Atom("d", "equal", 1000)))))
    rows = Working(want.mask(s), s)
    rule, _, spent = synthesize(rows, Grammar(4, 3), Budget())
    assert rule is not None and rule.depth() <= 3 and is_consistent(rule, rows) and not spent.stopped
