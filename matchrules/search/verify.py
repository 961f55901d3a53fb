"""Verification: one aggregate over the score table checks several rules and draws a counter-example of each class for each."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..formula import Rule, score_name
from ..measures import Confusion
from ..scores import WEIGHT, confusion_columns, keys_of
from .exact import Working


@dataclass(frozen=True)
class Verdict:
    confusion: Confusion
    missed: int | None  # a hash-drawn positive that the rule rejects
    wrong: int | None  # a hash-drawn negative that it accepts


def _draw(seed: int, step: int, salt: int) -> F.Column:
    return F.xxhash64(F.col("pair_id").cast("long"), *[F.lit(x).cast("long") for x in (seed, step, salt)])


#: The constants of 64-bit xxHash.
_P1, _P2, _P3, _P4, _P5 = (np.uint64(x) for x in (0x9E3779B185EBCA87, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0x85EBCA77C2B2AE63, 0x27D4EB2F165667C5))


def draws(ids: np.ndarray, seed: int, step: int, salt: int) -> np.ndarray:
    """What ``_draw`` gives for the ids, as an array."""

    def turned(x: np.ndarray, bits: int) -> np.ndarray:
        return (x << np.uint64(bits)) | (x >> np.uint64(64 - bits))

    h = np.full(len(ids), 42, np.uint64)
    with np.errstate(over="ignore"):
        for part in (ids.astype(np.int64), *(np.full(len(ids), x, np.int64) for x in (seed, step, salt))):
            h = h + _P5 + np.uint64(8)
            h = turned(h ^ (turned(part.view(np.uint64) * _P2, 31) * _P1), 27) * _P1 + _P4
            h = (h ^ (h >> np.uint64(33))) * _P2
            h = (h ^ (h >> np.uint64(29))) * _P3
            h ^= h >> np.uint64(32)
    return h.view(np.int64)


def verify_many(rules: list[tuple[int, Rule]], scores: DataFrame, seed: int, step: int) -> list[Verdict]:
    """Verdicts of all rules, each with the number of its restart, by one scan of the columns they name."""
    columns = []
    for k, (restart, rule) in enumerate(rules):
        hit = rule.column()
        y = F.col("label")
        counts = [c.alias(f"{n}{k}") for c, n in zip(confusion_columns(hit), ("tp", "fp", "fn", "tn"), strict=True)]
        columns += [*counts, F.min_by(F.when(y & ~hit, F.col("pair_id")), F.when(y & ~hit, _draw(seed, step, restart))).alias(f"m{k}"), F.min_by(F.when(~y & hit, F.col("pair_id")), F.when(~y & hit, _draw(seed, step, restart))).alias(f"w{k}")]
    r = scores.agg(*columns).first()
    return [Verdict(Confusion(*(int(r[f"{n}{k}"]) for n in ("tp", "fp", "fn", "tn"))), r[f"m{k}"], r[f"w{k}"]) for k in range(len(rules))]


def first_ids(scores: DataFrame, seed: int, restarts: int) -> list[tuple[int | None, int | None]]:
    """A positive and a negative for each restart, drawn by hash, in one job."""
    y = F.col("label")
    columns = []
    for k in range(restarts):
        columns += [F.min_by(F.when(y, F.col("pair_id")), F.when(y, _draw(seed, -1, k))).alias(f"p{k}"), F.min_by(F.when(~y, F.col("pair_id")), F.when(~y, _draw(seed, -1, k))).alias(f"n{k}")]
    r = scores.agg(*columns).first()
    return [(r[f"p{k}"], r[f"n{k}"]) for k in range(restarts)]


def fetch(scores: DataFrame, ids: list[int]) -> dict[int, tuple[bool, dict[tuple[str, str], int]]]:
    """Label and scores of a few pairs by id: as many rows as there are live restarts."""
    keys = keys_of(scores)
    rows = scores.where(F.col("pair_id").isin(sorted(set(ids)))).select("pair_id", "label", *[score_name(a, f) for a, f in keys]).collect()
    return {r["pair_id"]: (bool(r["label"]), {k: int(r[score_name(*k)]) for k in keys}) for r in rows}


class Matrix:
    """The score table as arrays in one process: the same verdicts without a job for each step, for tables of a checked size.

    ``weights`` tell how many pairs a row of a table of counts stands for; without them it is one."""

    def __init__(self, ids: np.ndarray, labels: np.ndarray, scores: dict[tuple[str, str], np.ndarray], weights: np.ndarray | None = None):
        self.ids, self.labels, self.scores, self.weights = ids, labels.astype(bool), scores, weights

    def pairs(self, mask: np.ndarray) -> int:
        """Pairs that the rows of ``mask`` stand for."""
        return int(mask.sum() if self.weights is None else self.weights[mask].sum())

    def drawn(self, mask: np.ndarray, seed: int, step: int, salt: int) -> int | None:
        """The id of a row of ``mask`` drawn by hash, each pair as likely as any other: of waiting times with the weights as rates, the least."""
        rows = np.flatnonzero(mask)
        if not len(rows):
            return None
        d = draws(self.ids[rows], seed, step, salt)
        if self.weights is not None:
            share = (d.astype(np.float64) + 2.0**63 + 0.5) / 2.0**64
            d = -np.log1p(-np.minimum(share, 1 - 2.0**-53)) / self.weights[rows]
        return int(self.ids[rows[d.argmin()]])

    @staticmethod
    def size_of(scores: DataFrame) -> int:
        """Bytes that the arrays of ``scores`` would take."""
        return scores.count() * (9 + 2 * len(keys_of(scores)))

    @classmethod
    def of(cls, scores: DataFrame) -> Matrix:
        """Rows of a table of counts have their places in the order of labels and scores as ids."""
        keys = keys_of(scores)
        if WEIGHT in scores.columns:
            names = ["label", *[score_name(*k) for k in keys]]
            got = scores.groupBy(*names).agg(F.sum(WEIGHT).alias(WEIGHT)).toPandas().sort_values(names, ignore_index=True)
            return cls(np.arange(len(got)), got["label"].to_numpy(bool), {k: got[score_name(*k)].to_numpy(np.int16) for k in keys}, got[WEIGHT].to_numpy(np.int64))
        got = scores.select("pair_id", "label", *[score_name(*k) for k in keys]).toPandas()
        return cls(got["pair_id"].to_numpy(np.int64), got["label"].to_numpy(bool), {k: got[score_name(*k)].to_numpy(np.int16) for k in keys})

    def row(self, at: int) -> tuple[bool, dict[tuple[str, str], int]]:
        return bool(self.labels[at]), {k: int(s[at]) for k, s in self.scores.items()}

    def confusion(self, rule: Rule) -> tuple[Confusion, np.ndarray]:
        hit = rule.mask(self.scores) if len(self.ids) else np.zeros(0, bool)
        y = self.labels
        return Confusion(*map(self.pairs, (hit & y, hit & ~y, ~hit & y, ~hit & ~y))), hit


def working(rows: list[tuple[bool, dict[tuple[str, str], int]]]) -> Working:
    keys = rows[0][1].keys()
    return Working(np.array([y for y, _ in rows], bool), {k: np.array([r[k] for _, r in rows], np.int64) for k in keys})
