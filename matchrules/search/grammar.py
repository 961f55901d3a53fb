"""Bounds of the search space, and the presets of the published experiments."""

from __future__ import annotations

import math
from dataclasses import dataclass, replace

from ..formula import And, Atom, Guard, Not, Rule, is_dnf, one_setting


@dataclass(frozen=True)
class Grammar:
    """What formulas may look like.

    ``shape`` is "any", "dnf" (disjunctions of conjunctions, without guards or negation) or "blockable" (a conjunction
    that starts with an atom of a hashable function)."""

    max_atoms: int = 8
    max_depth: int = 4
    allow_not: bool = True
    allow_guard: bool = True
    shape: str = "any"
    one_setting_per_attr: bool = False

    def accepts(self, rule: Rule) -> bool:
        kinds = {type(x) for x in rule.walk()}
        return (
            rule.atom_count() <= self.max_atoms
            and rule.depth() <= self.max_depth
            and (self.allow_not or Not not in kinds)
            and (self.allow_guard or Guard not in kinds)
            and (self.shape != "dnf" or is_dnf(rule))
            and (self.shape != "blockable" or blockable(rule))
            and (not self.one_setting_per_attr or one_setting(rule))
        )

    def with_atoms(self, n: int) -> Grammar:
        return replace(self, max_atoms=n)


def blockable(rule: Rule) -> bool:
    """A hashable atom, alone or as a positive part of the top conjunction."""
    from ..functions.registry import sim

    parts = rule.rules if isinstance(rule, And) else (rule,)
    return any(isinstance(p, Atom) and p.theta2 > 0 and sim(p.fn).hashable for p in parts)


def dnf_space_size(n: int) -> int:
    """How many disjunctive forms n attributes have: non-empty sets of subsets of them."""
    return 2 ** (2**n) - 1


def largest_size(depth: int) -> int:
    """Most atoms of a formula of that depth, guards counted."""
    return 2**depth - 1


@dataclass(frozen=True)
class Preset:
    """Published settings of a learner: bounds, restarts, steps, and how many of the best formulas are combined. Time alone bounds a step."""

    grammar: Grammar
    metric: str = "f"
    restarts: int = 5
    max_steps: int = 1000
    step_seconds: float = 900.0
    max_nodes: float = math.inf
    balanced: bool = True
    top_k: int = 0
    pick: int = 0


#: The settings of the three learners.
PRESETS = {
    "search": Preset(Grammar(8, 4)),
    "composed": Preset(Grammar(5, 4), top_k=10, pick=3),
    "voted": Preset(Grammar(8, 4), top_k=15, pick=5),
}


def preset(name: str) -> Preset:
    return PRESETS[name]
