"""Exact synthesis on a small working set.

Each (attribute, function) gives one truth mask for each gap between its sorted scores, with the gap's midpoint as threshold:
these are the splits that some threshold separates. Formulas grow by size; for each mask and size only the shallowest one
is kept, which stands for all others of that mask. The
search for a size goes from the top: a conjunction's first part must hold on all positives, so what is left to its second
part are only the rows that the first part lets through, and so on; rows that no longer matter are left open.
"""

from __future__ import annotations

import time
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np

from ..formula import NULL_GUARD, And, Atom, Guard, Not, Or, Rule
from ..functions.registry import cost, sim
from .grammar import Grammar


def separating_threshold(wanted_true: list[int] | np.ndarray, wanted_false: list[int] | np.ndarray) -> int | None:
    """theta2 that is met by all of the first and none of the second scores; None where there is none."""
    low = max((int(x) for x in wanted_false), default=0)
    high = min((int(x) for x in wanted_true), default=1000)
    return low + high if low < high else None


#: Failures that a search remembers at once, to bound its memory; what is forgotten is only searched again.
FAILED = 500_000


@dataclass
class Working:
    """A working set: labels and the scores of every key, row by row."""

    labels: np.ndarray
    scores: dict[tuple[str, str], np.ndarray]

    def __len__(self) -> int:
        return len(self.labels)

    def add(self, label: bool, row: dict[tuple[str, str], int]) -> Working:
        return Working(np.append(self.labels, label), {k: np.append(v, row[k]) for k, v in self.scores.items()})


@dataclass
class Budget:
    """Limits of one synthesis; which of them ended a search is told in ``stopped``."""

    seconds: float | None = None
    max_bank: int = 4000
    max_nodes: float = 60_000
    thresholds: str = "separate"  # or "grid": fixed cuts, without the threshold finder
    grid: int = 10
    stopped: str = ""
    began: float = field(default_factory=time.monotonic)
    nodes: int = 0

    def spend(self) -> bool:
        self.nodes += 1
        if self.nodes > self.max_nodes:
            self.stopped = "nodes"
        elif self.seconds is not None and self.nodes % 64 == 0 and time.monotonic() - self.began > self.seconds:
            self.stopped = "time"
        return not self.stopped


def _as_int(mask: np.ndarray) -> int:
    return int.from_bytes(np.packbits(mask, bitorder="little").tobytes(), "little")


def atom_masks(rows: Working, grammar: Grammar, budget: Budget) -> dict[int, Rule]:
    """One atom (or negated atom) for each truth mask that some threshold gives, the cheapest and widest-margined first."""
    m = len(rows)
    full = (1 << m) - 1
    found: list[tuple[tuple, int, Rule]] = []
    for (attr, fn), s in sorted(rows.scores.items()):
        if fn == NULL_GUARD:
            continue
        if budget.thresholds == "grid":
            cuts = [(2000 * k // budget.grid, 0) for k in range(budget.grid + 1)]
        else:
            levels = np.unique(s).astype(int).tolist()
            cuts = [(a + b, b - a) for a, b in zip(levels[:-1], levels[1:], strict=True)]
            if (t := separating_threshold(levels, [])) is not None and levels[0] > 0:
                cuts.append((t, levels[0]))
            if (t := separating_threshold([], levels)) is not None:
                cuts.append((t, 1000 - levels[-1]))
        for theta2, margin in cuts:
            mask = _as_int(2 * s.astype(np.int64) >= theta2)
            found.append(((cost(fn), -margin, attr, fn, theta2), mask, Atom(attr, fn, theta2)))
    out: dict[int, Rule] = {}
    for _, mask, atom in sorted(found, key=lambda x: x[0]):
        out.setdefault(mask, atom)
    if grammar.allow_not and grammar.shape != "dnf" and grammar.max_depth > 1:
        for mask, atom in list(out.items()):
            out.setdefault(full & ~mask, Not(atom))
    return out


class Synthesizer:
    """Searches one working set by rising size."""

    def __init__(self, rows: Working, grammar: Grammar, budget: Budget):
        self.rows, self.grammar, self.budget = rows, grammar, budget
        self.full = (1 << len(rows)) - 1
        self.target = _as_int(rows.labels.astype(bool))
        self.guards = {a: _as_int(s > 0) for (a, f), s in rows.scores.items() if f == NULL_GUARD} if grammar.allow_guard and grammar.shape != "dnf" else {}
        self.banks: dict[int, dict[int, Rule]] = {1: atom_masks(rows, grammar, budget)}
        if grammar.shape == "blockable":
            self.leads = {m: r for m, r in self.banks[1].items() if isinstance(r, Atom) and sim(r.fn).hashable}
        self.tables: dict[int, tuple[np.ndarray, np.ndarray, list[Rule]]] = {}
        self.over: set[int] = set()  # sizes whose formulas are more than their bank may hold
        self.failed: set[tuple[int, int, int, int, bool]] = set()

    def bank(self, size: int) -> dict[int, Rule]:
        """The shallowest formula for each mask of that size, of parts from smaller banks, up to the number that it may hold; `parts` goes on from there."""
        if size not in self.banks:
            out: dict[int, Rule] = {}
            for mask, rule in self._made(size):
                known = out.get(mask)
                if known is None and len(out) >= self.budget.max_bank:
                    self.over.add(size)
                    break
                if known is None or rule.depth() < known.depth():
                    out[mask] = rule
            self.banks[size] = out
        return self.banks[size]

    def _made(self, size: int) -> Iterator[tuple[int, Rule]]:
        """All formulas of that size, two parts or a guard's two branches, but for masks that a smaller bank holds in no deeper a formula; masks may come again."""
        least: dict[int, int] = {}
        for k in range(1, size):
            for mask, rule in self.bank(k).items():
                least[mask] = min(rule.depth(), least.get(mask, 99))
        dnf = self.grammar.shape == "dnf"
        deepest = self.grammar.max_depth - 1  # a part is never the whole formula

        def new(mask: int, x: int, y: int, depth: int) -> bool:
            return mask not in (x, y) and depth <= deepest and least.get(mask, 99) > depth

        for i in range(1, size // 2 + 1):
            for x, a in self.parts(i):
                if not self.budget.spend():
                    return
                for y, b in self.parts(size - i):
                    depth = 1 + max(a.depth(), b.depth())
                    if new(x & y, x, y, depth):
                        yield x & y, And((a, b))
                    if not dnf and new(x | y, x, y, depth):
                        yield x | y, Or((a, b))
        for attr, g in self.guards.items():
            for i in range(1, size - 1):
                for x, a in self.parts(i):
                    if not self.budget.spend():
                        return
                    for y, b in self.parts(size - 1 - i):
                        mask = (x & g) | (y & ~g & self.full)
                        if new(mask, x, y, 1 + max(a.depth(), b.depth())):
                            yield mask, Guard(attr, a, b)

    def _rest(self, size: int) -> Iterator[tuple[int, Rule]]:
        """What the bank of that size has no room for, made anew."""
        bank = self.bank(size)
        for n, (mask, rule) in enumerate(self._made(size)):
            if n % 64 == 0 and not self.budget.spend():
                return
            if mask not in bank or rule.depth() < bank[mask].depth():
                yield mask, rule

    def _table(self, size: int) -> tuple[np.ndarray, np.ndarray, list[Rule]]:
        """Masks, depths and formulas of a bank, whose masks fit a machine word."""
        if size not in self.tables:
            bank = self.bank(size)
            self.tables[size] = (np.fromiter(bank, np.uint64, len(bank)), np.fromiter((r.depth() for r in bank.values()), np.int64, len(bank)), list(bank.values()))
        return self.tables[size]

    def _firsts(self, size: int, target: int, negative: int, depth: int, may_join: bool) -> Iterator[tuple[int, Rule]]:
        """Formulas of that size and at most that depth which can be the first part: they hold wherever it is wanted and not
        wherever it isn't, or (``may_join``) hold nowhere where it isn't and somewhere where it is."""
        if len(self.rows) <= 64:
            masks, depths, rules = self._table(size)
            t, n = np.uint64(target), np.uint64(negative)
            fits = ((masks & t) == t) & ((~masks & n) != 0)
            if may_join:
                fits |= ((masks & n) == 0) & ((masks & t) != 0)
            for j in np.flatnonzero(fits & (depths <= depth)).tolist():
                yield int(masks[j]), rules[j]
            rest = self._rest(size) if size in self.over else ()
        else:
            rest = self.parts(size)
        for mask, rule in rest:
            if rule.depth() <= depth and ((mask & target == target and ~mask & negative) or (may_join and not mask & negative and mask & target)):
                yield mask, rule

    def parts(self, size: int) -> Iterator[tuple[int, Rule]]:
        """The bank of that size, and after it whatever it has no room for, made anew."""
        yield from self.bank(size).items()
        if size in self.over:
            yield from self._rest(size)

    def solve(self, size: int) -> Rule | None:
        """A formula of exactly ``size`` atoms that is right on all rows, or None."""
        if self.grammar.shape == "blockable":
            if size == 1:
                return next((r for m, r in self.leads.items() if m == self.target), None)
            for mask, lead in self.leads.items():
                if mask & self.target == self.target and (rest := self._solve(mask, self.target, size - 1, self.grammar.max_depth - 1, False)):
                    return self._fit(And((lead, rest)))
            return None
        return self._fit(self._solve(self.full, self.target, size, self.grammar.max_depth, False))

    def _fit(self, rule: Rule | None) -> Rule | None:
        return rule if rule is not None and self.grammar.accepts(_flat(rule)) else None

    def _fail(self, key: tuple[int, int, int, int, bool]) -> None:
        if len(self.failed) >= FAILED:
            self.failed.clear()
        self.failed.add(key)

    def _solve(self, care: int, target: int, size: int, depth: int, conjunct: bool) -> Rule | None:
        """A formula of ``size`` atoms that equals ``target`` on the rows of ``care``."""
        if depth < 1 or size < 1 or size > 2**depth - 1:
            return None
        target &= care
        key = (care, target, size, depth, conjunct)
        if key in self.failed or not self.budget.spend():
            return None
        if size == 1:
            if len(self.rows) <= 64:
                masks, depths, rules = self._table(1)
                found = np.flatnonzero(((masks & np.uint64(care)) == np.uint64(target)) & (depths <= depth))
                if len(found):
                    return rules[found[0]]
            else:
                for mask, rule in self.banks[1].items():
                    if mask & care == target and rule.depth() <= depth:
                        return rule
            self._fail(key)
            return None
        negative = care & ~target
        dnf = self.grammar.shape == "dnf"
        for i in range(1, size // 2 + 1):
            for mask, a in self._firsts(i, target, negative, depth - 1, not (dnf and conjunct)):
                if dnf and isinstance(a, Or):
                    continue
                if mask & target == target and ~mask & negative:  # a conjunction's first part keeps all that is wanted
                    if b := self._solve(care & mask, target, size - i, depth - 1, True):
                        return And((a, b))
                if not (dnf and conjunct) and not mask & negative and mask & target:  # a disjunction's lets nothing unwanted in
                    if b := self._solve(care & ~mask, target & ~mask, size - i, depth - 1, False):
                        return Or((a, b))
                if self.budget.stopped:
                    return None
            if self.budget.stopped:  # no failure is proven if the parts ended for it
                return None
        if size >= 3:
            for attr, g in self.guards.items():
                if not care & g or not care & ~g:
                    continue
                for i in range(1, size - 1):
                    a = self._solve(care & g, target & g, i, depth - 1, False)
                    if a and (b := self._solve(care & ~g, target & ~g, size - 1 - i, depth - 1, False)):
                        return Guard(attr, a, b)
        if not self.budget.stopped:
            self._fail(key)
        return None


def _flat(rule: Rule) -> Rule:
    """Nested conjunctions and disjunctions as one node each, which is how shapes are told."""
    if isinstance(rule, (And, Or)):
        out: list[Rule] = []
        for r in map(_flat, rule.rules):
            out += r.rules if type(r) is type(rule) else [r]
        return type(rule)(tuple(out))
    if isinstance(rule, Guard):
        return Guard(rule.attr, _flat(rule.then), _flat(rule.other))
    return Not(_flat(rule.rule)) if isinstance(rule, Not) else rule


def contradictory(rows: Working) -> bool:
    """Whether two rows of equal scores have different labels, so that no formula is right on both."""
    both = np.column_stack([*rows.scores.values()]) if rows.scores else np.zeros((len(rows), 0), np.int64)
    alike = lambda x: len(np.unique(x, axis=0)) if x.shape[1] else min(len(x), 1)
    return alike(np.column_stack([both, rows.labels.astype(both.dtype)])) > alike(both)


def synthesize(rows: Working, grammar: Grammar, budget: Budget | None = None, start: int = 1, grow: bool = True) -> tuple[Rule | None, int, Budget]:
    """The smallest formula that is right on all rows, its bound, and the budget spent.

    Bounds are tried from ``start`` up to the grammar's; without ``grow`` only the largest one is, in which a formula of any
    size up to it may be found first."""
    budget = budget or Budget()
    if contradictory(rows):
        return None, grammar.max_atoms, budget
    search = Synthesizer(rows, grammar, budget)
    sizes = range(max(1, start), grammar.max_atoms + 1)
    for size in sizes if grow else [*reversed(range(1, grammar.max_atoms + 1))]:
        if rule := search.solve(size):
            return _flat(rule), size, budget
        if budget.stopped:
            break
    return None, grammar.max_atoms, budget


def is_consistent(rule: Rule, rows: Working) -> bool:
    return bool((rule.mask(rows.scores) == rows.labels.astype(bool)).all()) if len(rows) else True
