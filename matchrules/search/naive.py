"""The naive way: exact search on all examples at once, else the best of all formulas of tiny size."""

from __future__ import annotations

from collections.abc import Iterator

from ..formula import And, Atom, Const, Or, Rule
from .exact import Budget, Working, synthesize
from .grammar import Grammar
from .loop import Candidate, LearnResult
from .verify import Matrix


def learn_naive(matrix: Matrix, grammar: Grammar, max_enumerated: int | None = 2000, cuts: int = 6) -> LearnResult:
    """Equal rows are merged first; then one exact synthesis; then every single atom and pair of atoms over a few cuts each."""
    distinct: dict[tuple, tuple[bool, dict]] = {}
    for i in range(len(matrix.ids)):
        label, row = matrix.row(i)
        distinct.setdefault((label, *row.values()), (label, row))
    rows = list(distinct.values())
    conflicts = len({tuple(r.values()) for _, r in rows}) < len(rows)
    stop = "enumerated"
    if not conflicts:
        from .verify import working

        rule, bound, spent = synthesize(working(rows), grammar, Budget(max_nodes=20_000))
        if rule is not None:
            c, _ = matrix.confusion(rule)
            return LearnResult(rule, c, [Candidate(rule, c, 0, 0, bound)], {0: "exact"})
        stop = f"enumerated; synthesis ended by {spent.stopped or 'its grammar'}"
    best, best_c = Const(True), matrix.confusion(Const(True))[0]
    for tried, rule in enumerate(_tiny(matrix, cuts)):
        if max_enumerated is not None and tried >= max_enumerated:
            return LearnResult(best, best_c, [], {0: "enumeration limit"})
        c, _ = matrix.confusion(rule)
        if c.f > best_c.f:
            best, best_c = rule, c
    return LearnResult(best, best_c, [], {0: stop})


def _tiny(matrix: Matrix, cuts: int) -> Iterator[Rule]:
    atoms = [Atom(a, f, 2 * (1000 * k // cuts)) for (a, f) in matrix.scores if f != "no_nulls" for k in range(1, cuts + 1)]
    yield from atoms
    for i, a in enumerate(atoms):
        for b in atoms[:i]:
            if a.attr != b.attr:
                yield And((a, b))
                yield Or((a, b))


__all__ = ["Working", "learn_naive"]
