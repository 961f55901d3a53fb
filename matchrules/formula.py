"""Boolean match formulas over thresholded scores: trees that compile to Spark columns, SQL text and numpy masks.

Scores are thousandths (0..1000). An atom's threshold is kept in half-thousandths, so midpoints between two scores are exact;
the test is ``2 * score >= theta2``. Scores are never null, so formulas stay two-valued.
"""

from __future__ import annotations

import json
from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F

NULL_GUARD = "no_nulls"
ScoreColumn = Callable[[str, str], Column]


def score_name(attr: str, fn: str) -> str:
    """Column of a score table that holds function ``fn`` on attribute ``attr``."""
    return f"s__{attr}__{fn}"


@dataclass(frozen=True)
class Rule:
    """Base of all formula nodes."""

    def parts(self) -> tuple[Rule, ...]:
        return ()

    def walk(self) -> Iterator[Rule]:
        yield self
        for p in self.parts():
            yield from p.walk()

    def atom_count(self) -> int:
        """Occurrences of atoms, guards included."""
        return sum(isinstance(x, (Atom, Guard)) for x in self.walk())

    def depth(self) -> int:
        return 1 + max((p.depth() for p in self.parts()), default=0)

    def score_keys(self) -> list[tuple[str, str]]:
        """The (attribute, function) scores that the formula reads, sorted."""
        keys = {(x.attr, x.fn) for x in self.walk() if isinstance(x, Atom)} | {(x.attr, NULL_GUARD) for x in self.walk() if isinstance(x, Guard)}
        return sorted(keys)

    def column(self, score: ScoreColumn | None = None) -> Column:
        """Spark condition; ``score`` maps (attribute, function) to a column, by default that of a score table."""
        return self._column(score or (lambda a, f: F.col(score_name(a, f))))

    def sql(self, score: Callable[[str, str], str] | None = None) -> str:
        """The same condition as SQL text that Spark and DuckDB both read."""
        return self._sql(score or score_name)

    def mask(self, scores: dict[tuple[str, str], np.ndarray]) -> np.ndarray:
        """Truth values over arrays of scores."""
        raise NotImplementedError

    def _column(self, score: ScoreColumn) -> Column:
        raise NotImplementedError

    def _sql(self, score: Callable[[str, str], str]) -> str:
        raise NotImplementedError

    def to_dict(self) -> dict:
        raise NotImplementedError

    def to_json(self) -> str:
        return json.dumps(self.to_dict(), sort_keys=True)

    def pretty(self) -> str:
        raise NotImplementedError


@dataclass(frozen=True)
class Const(Rule):
    """Always true or always false."""

    value: bool

    def _column(self, score: ScoreColumn) -> Column:
        return F.lit(self.value)

    def _sql(self, score: Callable[[str, str], str]) -> str:
        return "TRUE" if self.value else "FALSE"

    def mask(self, scores: dict[tuple[str, str], np.ndarray]) -> np.ndarray:
        n = len(next(iter(scores.values()))) if scores else 0
        return np.full(n, self.value)

    def to_dict(self) -> dict:
        return {"const": self.value}

    def pretty(self) -> str:
        return str(self.value).lower()


@dataclass(frozen=True)
class Atom(Rule):
    """True where function ``fn`` on attribute ``attr`` scores at least theta2 half-thousandths."""

    attr: str
    fn: str
    theta2: int

    def _column(self, score: ScoreColumn) -> Column:
        # a whole-number bound on the plain column, so that it can be pushed into the scan
        return score(self.attr, self.fn) >= F.lit(-(-self.theta2 // 2))

    def _sql(self, score: Callable[[str, str], str]) -> str:
        return f"({score(self.attr, self.fn)} >= {-(-self.theta2 // 2)})"

    def mask(self, scores: dict[tuple[str, str], np.ndarray]) -> np.ndarray:
        return 2 * scores[self.attr, self.fn].astype(np.int64) >= self.theta2

    def to_dict(self) -> dict:
        return {"atom": [self.attr, self.fn, self.theta2]}

    def pretty(self) -> str:
        shown = 1000 if self.fn in ("equal", NULL_GUARD) and self.theta2 > 0 else self.theta2 / 2
        return f"{self.fn}[{self.attr}] >= {shown / 1000:g}"


@dataclass(frozen=True)
class Not(Rule):
    rule: Rule

    def parts(self) -> tuple[Rule, ...]:
        return (self.rule,)

    def _column(self, score: ScoreColumn) -> Column:
        return ~self.rule._column(score)

    def _sql(self, score: Callable[[str, str], str]) -> str:
        return f"(NOT {self.rule._sql(score)})"

    def mask(self, scores: dict[tuple[str, str], np.ndarray]) -> np.ndarray:
        return ~self.rule.mask(scores)

    def to_dict(self) -> dict:
        return {"not": self.rule.to_dict()}

    def pretty(self) -> str:
        return f"not ({self.rule.pretty()})"


@dataclass(frozen=True)
class _Many(Rule):
    rules: tuple[Rule, ...]

    def parts(self) -> tuple[Rule, ...]:
        return self.rules


@dataclass(frozen=True)
class And(_Many):
    def _column(self, score: ScoreColumn) -> Column:
        out = self.rules[0]._column(score)
        for r in self.rules[1:]:
            out = out & r._column(score)
        return out

    def _sql(self, score: Callable[[str, str], str]) -> str:
        return "(" + " AND ".join(r._sql(score) for r in self.rules) + ")"

    def mask(self, scores: dict[tuple[str, str], np.ndarray]) -> np.ndarray:
        return np.logical_and.reduce([r.mask(scores) for r in self.rules])

    def to_dict(self) -> dict:
        return {"and": [r.to_dict() for r in self.rules]}

    def pretty(self) -> str:
        return " and ".join(f"({r.pretty()})" if isinstance(r, (Or, Guard)) else r.pretty() for r in self.rules)


@dataclass(frozen=True)
class Or(_Many):
    def _column(self, score: ScoreColumn) -> Column:
        out = self.rules[0]._column(score)
        for r in self.rules[1:]:
            out = out | r._column(score)
        return out

    def _sql(self, score: Callable[[str, str], str]) -> str:
        return "(" + " OR ".join(r._sql(score) for r in self.rules) + ")"

    def mask(self, scores: dict[tuple[str, str], np.ndarray]) -> np.ndarray:
        return np.logical_or.reduce([r.mask(scores) for r in self.rules])

    def to_dict(self) -> dict:
        return {"or": [r.to_dict() for r in self.rules]}

    def pretty(self) -> str:
        return " or ".join(f"({r.pretty()})" if isinstance(r, (And, Guard)) else r.pretty() for r in self.rules)


@dataclass(frozen=True)
class Guard(Rule):
    """``then`` where both values of ``attr`` are present, else ``other``; counts as one atom more than its branches."""

    attr: str
    then: Rule
    other: Rule

    def parts(self) -> tuple[Rule, ...]:
        return (self.then, self.other)

    def _column(self, score: ScoreColumn) -> Column:
        return F.when(score(self.attr, NULL_GUARD) >= 1, self.then._column(score)).otherwise(self.other._column(score))

    def _sql(self, score: Callable[[str, str], str]) -> str:
        return f"(CASE WHEN {score(self.attr, NULL_GUARD)} >= 1 THEN {self.then._sql(score)} ELSE {self.other._sql(score)} END)"

    def mask(self, scores: dict[tuple[str, str], np.ndarray]) -> np.ndarray:
        return np.where(scores[self.attr, NULL_GUARD] >= 1, self.then.mask(scores), self.other.mask(scores))

    def to_dict(self) -> dict:
        return {"guard": [self.attr, self.then.to_dict(), self.other.to_dict()]}

    def pretty(self) -> str:
        return f"if {self.attr} is present then ({self.then.pretty()}) else ({self.other.pretty()})"


@dataclass(frozen=True)
class Vote(_Many):
    """True where at least ``least`` of the rules are."""

    least: int

    def _column(self, score: ScoreColumn) -> Column:
        if self.least <= 0:
            return F.lit(True)
        total = F.lit(0)
        for r in self.rules:
            total = total + r._column(score).cast("int")
        return total >= self.least

    def _sql(self, score: Callable[[str, str], str]) -> str:
        if self.least <= 0:
            return "TRUE"
        return "(" + " + ".join(f"CAST({r._sql(score)} AS INT)" for r in self.rules) + f" >= {self.least})"

    def mask(self, scores: dict[tuple[str, str], np.ndarray]) -> np.ndarray:
        return np.sum([r.mask(scores) for r in self.rules], axis=0) >= self.least

    def to_dict(self) -> dict:
        return {"vote": [self.least, [r.to_dict() for r in self.rules]]}

    def pretty(self) -> str:
        return f"at least {self.least} of [" + "; ".join(r.pretty() for r in self.rules) + "]"


def from_dict(d: dict) -> Rule:
    ((kind, x),) = d.items()
    if kind == "const":
        return Const(x)
    if kind == "atom":
        return Atom(*x)
    if kind == "not":
        return Not(from_dict(x))
    if kind == "and":
        return And(tuple(map(from_dict, x)))
    if kind == "or":
        return Or(tuple(map(from_dict, x)))
    if kind == "guard":
        return Guard(x[0], from_dict(x[1]), from_dict(x[2]))
    return Vote(tuple(map(from_dict, x[1])), x[0])


def from_json(text: str) -> Rule:
    return from_dict(json.loads(text))


def is_conjunctive(rule: Rule) -> bool:
    """A conjunction of atoms on different attributes."""
    atoms = rule.rules if isinstance(rule, And) else (rule,)
    return all(isinstance(a, Atom) for a in atoms) and len({a.attr for a in atoms}) == len(atoms)


def is_dnf(rule: Rule, one_setting_per_attr: bool = False) -> bool:
    """A disjunction of conjunctive rules; strictly, with one function and threshold for each attribute everywhere."""
    ok = all(is_conjunctive(c) for c in (rule.rules if isinstance(rule, Or) else (rule,)))
    return ok and (not one_setting_per_attr or one_setting(rule))


def one_setting(rule: Rule) -> bool:
    atoms = {(a.attr, a.fn, a.theta2) for a in rule.walk() if isinstance(a, Atom)}
    return len({a for a, _, _ in atoms}) == len(atoms)


def _merge(kind: type[_Many], rules: list[Rule]) -> Rule:
    """Flatten, drop constants and repeats, merge thresholds of one score, absorb, and take out common parts."""
    other = Or if kind is And else And
    unit, zero = Const(kind is And), Const(kind is Or)
    flat: list[Rule] = []
    for r in rules:
        flat += r.rules if type(r) is kind else [r]
    best: dict[tuple[str, str], Atom] = {}
    out: list[Rule] = []
    for r in flat:
        if r == zero:
            return zero
        if r == unit or r in out:
            continue
        if isinstance(r, Atom):
            known = best.get((r.attr, r.fn))
            if known is not None:
                new = max(known, r, key=lambda a: a.theta2) if kind is And else min(known, r, key=lambda a: a.theta2)
                best[r.attr, r.fn] = new
                out[out.index(known)] = new
                continue
            best[r.attr, r.fn] = r
        out.append(r)
    out = [r for i, r in enumerate(out) if r not in out[:i]]
    if any(Not(r) in out for r in out):
        return zero
    out = [r for r in out if not (type(r) is other and any(p in out for p in r.rules))]  # absorption
    groups = [set(r.rules) if type(r) is other else {r} for r in out]
    if len(out) > 1 and (common := set.intersection(*groups)):
        shared = [p for p in (out[0].rules if type(out[0]) is other else (out[0],)) if p in common]
        rest = [[p for p in (r.rules if type(r) is other else (r,)) if p not in common] for r in out]
        inner = unit if any(not x for x in rest) else _merge(kind, [_merge(other, x) for x in rest])
        return _merge(other, [*shared, inner]) if inner != unit else _merge(other, shared)
    if not out:
        return unit
    return out[0] if len(out) == 1 else kind(tuple(out))


def simplify(rule: Rule) -> Rule:
    """An equivalent formula that is no larger: constants, double negation, repeats, absorption, factoring, guards."""
    if isinstance(rule, Atom):
        return Const(True) if rule.theta2 <= 0 else Const(False) if rule.theta2 > 2000 else rule
    if isinstance(rule, Not):
        inner = simplify(rule.rule)
        if isinstance(inner, Not):
            return inner.rule
        return Const(not inner.value) if isinstance(inner, Const) else Not(inner)
    if isinstance(rule, (And, Or)):
        return _merge(type(rule), [simplify(r) for r in rule.rules])
    if isinstance(rule, Guard):
        a, b = simplify(rule.then), simplify(rule.other)
        if a == b:
            return a
        for kind in (And, Or):
            x = a.rules if isinstance(a, kind) else (a,)
            y = b.rules if isinstance(b, kind) else (b,)
            if common := [p for p in x if p in y]:
                unit = Const(kind is And)
                rest = [_merge(kind, [p for p in z if p not in common]) if len(z) > len(common) else unit for z in (x, y)]
                return _merge(kind, [*common, simplify(Guard(rule.attr, *rest))])
        return Guard(rule.attr, a, b)
    if isinstance(rule, Vote):
        rules = tuple(simplify(r) for r in rule.rules)
        if rule.least <= 0:
            return Const(True)
        if rule.least > len(rules):
            return Const(False)
        if rule.least == 1:
            return _merge(Or, list(rules))
        if rule.least == len(rules):
            return _merge(And, list(rules))
        return Vote(rules, rule.least)
    return rule


def ordered(rule: Rule, cost: Callable[[str], float]) -> Rule:
    """The same formula with cheaper parts first in each conjunction and disjunction."""

    def price(r: Rule) -> float:
        return sum(cost(fn) for _, fn in r.score_keys())

    if isinstance(rule, (And, Or)):
        return type(rule)(tuple(sorted((ordered(r, cost) for r in rule.rules), key=price)))
    if isinstance(rule, Not):
        return Not(ordered(rule.rule, cost))
    if isinstance(rule, Guard):
        return Guard(rule.attr, ordered(rule.then, cost), ordered(rule.other, cost))
    if isinstance(rule, Vote):
        return Vote(tuple(ordered(r, cost) for r in rule.rules), rule.least)
    return rule
