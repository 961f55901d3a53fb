"""Candidate plans for applying a rule: which atom to hash or join on, MinHash buckets, and a lossless prefix join.

A rule can be blocked on a part that it can't hold without: a positive atom of the top conjunction, or for a disjunction one
such part of every branch (the plans' candidates are then united). Otherwise only all pairs are safe.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from dataclasses import dataclass, replace

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..align import view_name
from ..formula import And, Atom, Or, Rule
from ..functions.native import let
from ..functions.registry import sim


#: Shared items up to which sets are multiplied as matrices, bytes of the right sets that each task may then have, and rows of a block.
DENSE_ITEMS, DENSE_BYTES, DENSE_ROWS = 4096, 64_000_000, 1024


@dataclass(frozen=True)
class Block:
    """One way to find candidates: equality, or set similarity on an attribute's view with a Jaccard of at least ``theta``
    (which the function's own threshold implies); in either case with equal values of the attributes ``keys``."""

    attr: str
    fn: str
    theta: float
    keys: tuple[str, ...] = ()

    @property
    def view(self) -> str:
        return "text" if self.fn == "equal" else sim(self.fn).views[0]


def _block(atom: Atom) -> Block | None:
    """The block of a hashable atom; scores are rounded, so the least value that can pass is half a thousandth lower."""
    bound = sim(atom.fn).jaccard_bound
    if atom.theta2 <= 0 or bound is None:
        return None
    least = bound((-(-atom.theta2 // 2) - 0.5) / 1000)
    return Block(atom.attr, atom.fn, least) if least > 0 else None


def plan(rule: Rule) -> list[Block] | None:
    """Blocks whose united candidates hold every pair that the rule accepts, or None.

    Equalities are joined on together. Where only a disjunction of equalities stands beside a set similarity, each of them is
    joined on together with the sets."""
    if isinstance(rule, Atom):
        return [b] if (b := _block(rule)) else None
    if isinstance(rule, And):
        options = [p for r in rule.rules if (p := plan(r))]
        exact = [p for p in options if all(b.fn == "equal" for b in p)]
        sets = sorted((p[0] for p in options if len(p) == 1 and p[0].fn != "equal"), key=lambda b: -b.theta)
        if single := [p[0] for p in exact if len(p) == 1]:
            attrs = list(dict.fromkeys(a for b in single for a in (b.attr, *b.keys)))
            return [Block(attrs[0], "equal", 1.0, tuple(attrs[1:]))]
        if exact and sets:
            return [replace(sets[0], keys=(b.attr, *b.keys)) for b in min(exact, key=len)]
        # equality is the most selective, then the highest threshold; fewer blocks first
        return min(options, key=lambda bs: (len(bs), any(b.fn != "equal" for b in bs), -min(b.theta for b in bs)), default=None)
    if isinstance(rule, Or):
        parts = [plan(r) for r in rule.rules]
        return None if any(p is None for p in parts) else list(dict.fromkeys(b for p in parts for b in p))
    return None


def choose_bands(theta: float, perms: int = 128, miss_weight: float = 0.8) -> tuple[int, int]:
    """Bands and rows (product at most ``perms``) with the least weighted area of missed and of false candidates around theta."""
    grid = (np.arange(200) + 0.5) / 200
    best = (math.inf, 1, 1)
    for rows in range(1, perms + 1):
        for bands in {perms // rows, max(1, perms // rows // 2)}:
            meet = 1 - (1 - grid**rows) ** bands
            cost = miss_weight * (1 - meet[grid >= theta]).sum() + (1 - miss_weight) * meet[grid < theta].sum()
            best = min(best, (float(cost), bands, rows))
    return best[1], best[2]


def signature(view: Column, perms: int) -> Column:
    """MinHash of an array of hashes: one minimum for each of ``perms`` seeds; null for an empty array."""

    def minima(v: Column) -> Column:
        return F.when(F.size(v) > 0, F.transform(F.sequence(F.lit(1), F.lit(perms)), lambda k: F.array_min(F.transform(v, lambda x: F.xxhash64(x, k)))))

    return let(view, minima)


def band_keys(sig: Column, bands: int, rows: int) -> Column:
    return let(sig, lambda s: F.transform(F.sequence(F.lit(0), F.lit(bands - 1)), lambda b: F.xxhash64(b, F.array_join(F.slice(s, b * rows + 1, rows).cast("array<string>"), ","))))


def _values(prepared: DataFrame, block: Block, side: str) -> DataFrame:
    """id, v and the key columns of the records that have a value; v tells the values (their sets) apart."""
    sets = F.col(view_name(block.attr, block.view))
    rows = prepared.where(sets.isNotNull())
    return rows.select(F.col("id").alias(f"{side}_id"), F.xxhash64(F.array_sort(sets)).alias(f"{side}_v"), *[F.col(k).alias(f"k{i}") for i, k in enumerate(block.keys)])


def _distinct(prepared: DataFrame, block: Block) -> DataFrame:
    """v and s (the set) once for each different value: what is alike is compared once, however many records share it."""
    sets = F.col(view_name(block.attr, block.view))
    return prepared.where(sets.isNotNull()).groupBy(F.xxhash64(F.array_sort(sets)).alias("v")).agg(F.first(sets).alias("s"))


def _records(met: DataFrame, left: DataFrame, right: DataFrame, block: Block, self_pairs: bool) -> DataFrame:
    """l_id, r_id of the records that hold the value pairs l_v, r_v and agree in the block's keys."""
    l, r = _values(left, block, "l"), _values(right, block, "r")
    found = l.join(met, "l_v").join(r, ["r_v", *[f"k{i}" for i in range(len(block.keys))]]).select("l_id", "r_id")
    return found.where("l_id < r_id") if self_pairs else found


def empty_pairs(l: DataFrame, r: DataFrame) -> DataFrame:
    """l_v, r_v of the empty sets, which are equal: at most one value on each side."""
    none = lambda d, side: d.where(F.size("s") == 0).select(F.col("v").alias(f"{side}_v"), F.lit(0).alias("k"))
    return none(l, "l").join(none(r, "r"), "k").select("l_v", "r_v")


def bucket_candidates(left: DataFrame, right: DataFrame, block: Block, perms: int = 128, self_pairs: bool = False) -> DataFrame:
    """l_id, r_id whose values share a band, each once: a pair counts only in the first band where its keys agree, so no distinct."""
    l, r = _distinct(left, block), _distinct(right, block)
    bands, rows = choose_bands(block.theta, perms)

    def spread(d: DataFrame, side: str) -> DataFrame:
        keyed = d.select(F.col("v").alias(f"{side}_v"), band_keys(signature(F.col("s"), bands * rows), bands, rows).alias(f"{side}_keys")).where(F.col(f"{side}_keys").isNotNull())
        return keyed.select("*", F.posexplode(f"{side}_keys").alias("band", "key"))

    met = spread(l, "l").join(spread(r, "r"), ["band", "key"])
    agree = F.array_position(F.zip_with("l_keys", "r_keys", lambda a, b: a == b), True) - 1
    return _records(met.where(agree == F.col("band")).select("l_v", "r_v").union(empty_pairs(l, r)), left, right, block, self_pairs)


def _dense_pairs(l: DataFrame, r: DataFrame, theta: float, items: np.ndarray) -> DataFrame | None:
    """As value_pairs, where both sides share few different ``items`` (sorted): what two sets share is a product of matrices, and no
    row is made for a shared item. Each task has all right sets; None if these take too many bytes."""
    n_r, held = r.agg(F.count("*"), F.sum(F.size("s"))).first()
    if 12 * n_r + 2 * (held or 0) > DENSE_BYTES:
        return None

    def packed(sets) -> tuple[np.ndarray, np.ndarray]:
        """How many of ``items`` each set has, and their places in ``items``, one set after the other."""
        cells = np.array([x for s in sets for x in s], np.int64)
        of = np.repeat(np.arange(len(sets)), [len(s) for s in sets])
        at = np.searchsorted(items, cells)
        kept = items[np.minimum(at, len(items) - 1)] == cells
        return np.bincount(of[kept], minlength=len(sets)), at[kept].astype(np.uint16)

    got = r.select("v", F.size("s").alias("n"), "s").toPandas()
    r_v, r_n, (r_counts, r_at) = got["v"].to_numpy(np.int64), got["n"].to_numpy(np.float64), packed(got["s"].tolist())
    del got
    starts = np.concatenate([[0], np.cumsum(r_counts)])
    shared = l.sparkSession.sparkContext.broadcast((r_v, r_n, starts, r_at))

    def incidence(counts: np.ndarray, at: np.ndarray) -> np.ndarray:
        out = np.zeros((len(counts), len(items)), np.float32)
        out[np.repeat(np.arange(len(counts)), counts), at] = 1
        return out

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        r_v, r_n, starts, r_at = shared.value
        for whole in batches:
            for i in range(0, len(whole), DENSE_ROWS):
                part = whole.iloc[i : i + DENSE_ROWS]
                l_v, l_n, left = part["v"].to_numpy(), part["n"].to_numpy(np.float64), incidence(*packed(part["s"].tolist()))
                for j in range(0, len(r_v), DENSE_ROWS):
                    k = min(j + DENSE_ROWS, len(r_v))
                    both = (left @ incidence(np.diff(starts[j : k + 1]), r_at[starts[j] : starts[k]]).T).astype(np.float64)
                    a, b = np.nonzero((both > 0) & (both >= theta * (l_n[:, None] + r_n[None, j:k] - both) - 1e-9))
                    yield pd.DataFrame({"l_v": l_v[a], "r_v": r_v[j:k][b]})

    return l.select("v", F.size("s").alias("n"), "s").repartition(4 * l.sparkSession.sparkContext.defaultParallelism).mapInPandas(run, "l_v long, r_v long")


def value_pairs(l: DataFrame, r: DataFrame, theta: float) -> DataFrame:
    """l_v, r_v of all pairs of sets (v, s) with a Jaccard of at least ``theta``: exact.

    Where the sides share few different items, most sets meet, and they are multiplied as matrices; else they are joined. Only items that both sides hold can be shared; a set with fewer of them than ``theta`` of its size has no partner. Items are
    ordered by how many sets hold them; two such sets share one in the rarest part of each and differ in size by no more than
    the threshold allows. What meets is compared in whole."""
    cells = lambda d: d.select("v", F.size("s").alias("n"), F.explode("s").alias("x"))
    counts = cells(l).groupBy("x").agg(F.count("*").alias("df_l")).join(cells(r).groupBy("x").agg(F.count("*").alias("df_r")), "x")
    counts = counts.select("x", (F.col("df_l") + F.col("df_r")).alias("df"))
    if dict(l.dtypes)["s"] == "array<bigint>":
        few = counts.select("x").limit(DENSE_ITEMS + 1).toPandas()["x"].to_numpy(np.int64)
        if 0 < len(few) <= DENSE_ITEMS and (found := _dense_pairs(l, r, theta, np.sort(few))) is not None:
            return found

    def prefixes(d: DataFrame, side: str) -> DataFrame:
        ranked = cells(d).join(counts, "x").groupBy("v", "n").agg(F.array_sort(F.collect_list(F.struct("df", "x"))).alias("e"))
        reach = F.size("e") - F.ceil(F.col("n") * theta - 1e-9).cast("int") + 1
        return ranked.where(reach > 0).select(F.col("v").alias(f"{side}_v"), F.col("n").alias(f"{side}_n"), F.explode(F.slice("e", 1, reach)).alias("e")).select(f"{side}_v", f"{side}_n", "e.x")

    near = F.least("l_n", "r_n") >= theta * F.greatest("l_n", "r_n") - 1e-9
    met = prefixes(l, "l").join(prefixes(r, "r"), "x").where(near).select("l_v", "r_v").distinct()
    whole = met.join(l.select(F.col("v").alias("l_v"), F.col("s").alias("l_s")), "l_v").join(r.select(F.col("v").alias("r_v"), F.col("s").alias("r_s")), "r_v")
    both = F.size(F.array_intersect("l_s", "r_s"))
    return whole.where(both >= theta * (F.size("l_s") + F.size("r_s") - both) - 1e-9).select("l_v", "r_v")


def prefix_candidates(left: DataFrame, right: DataFrame, block: Block, self_pairs: bool = False) -> DataFrame:
    """l_id, r_id of all pairs whose sets reach ``theta`` (and agree in the block's keys): lossless."""
    l, r = _distinct(left, block), _distinct(right, block)
    return _records(value_pairs(l, r, block.theta).union(empty_pairs(l, r)), left, right, block, self_pairs)


def equal_candidates(left: DataFrame, right: DataFrame, block: Block, self_pairs: bool = False) -> DataFrame:
    """l_id, r_id of equal values: an equi-join, which nulls never enter."""
    attrs = [block.attr, *block.keys]
    side = lambda d, name: d.select(F.col("id").alias(name), *[F.col(a).alias(f"k{i}") for i, a in enumerate(attrs)])
    found = side(left, "l_id").join(side(right, "r_id"), [f"k{i}" for i in range(len(attrs))]).select("l_id", "r_id")
    return found.where("l_id < r_id") if self_pairs else found
