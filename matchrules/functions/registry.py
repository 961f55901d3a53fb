"""The similarity functions by name: twenty-nine scores and the null guard, and what the engine needs to know of each."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column
from pyspark.sql import functions as F

from . import alignment
from .native import ALIGNMENT_SQL, NATIVE, VIEWS, Side

#: Price of a function that runs in Python, against the native ones' own.
UDF_COST = 40.0


@dataclass(frozen=True)
class Similarity:
    """``column`` scores two sides of views; ``sql`` is the DuckDB text, if there is one."""

    name: str
    views: tuple[str, ...]
    column: Callable[[Side, Side], Column]
    sql: Callable[[str, str], str] | None
    cost: float
    jaccard_bound: Callable[[float], float] | None
    native: bool

    @property
    def hashable(self) -> bool:
        return self.jaccard_bound is not None


_ALL = {n.name: Similarity(n.name, n.views, n.score, n.sql, n.cost, n.jaccard_bound, True) for n in NATIVE} | {
    name: Similarity(name, ("text",), (lambda left, right, n=name: alignment.column(n, left("text"), right("text"))), ALIGNMENT_SQL.get(name), UDF_COST, None, False) for name in alignment.KERNELS
}
GUARD = "no_nulls"
#: Native functions whose worth is high for their price; the default of learning.
FAST = ("equal", "levenshtein", "edit_distance", "jaccard_g2", "jaccard_g3", "jaccard_token", "overlap_token", "overlap_g2", "overlap_g3", "cosine_g2", "dice_g3")


def sim(name: str) -> Similarity:
    return _ALL[name]


def names(native_only: bool = False) -> list[str]:
    """All scoring functions, without the guard."""
    return [n for n, s in _ALL.items() if n != GUARD and (s.native or not native_only)]


def hashable() -> list[str]:
    """Functions that pairs can be hashed by: equal texts, and functions of sets whose values imply a Jaccard (by MinHash)."""
    return [n for n, s in _ALL.items() if s.hashable]


def cost(name: str) -> float:
    return _ALL[name].cost


def direct(name: str, left: Column, right: Column) -> Column:
    """The score of two text columns, views made on the spot."""
    return _ALL[name].column(lambda v: VIEWS[v](left), lambda v: VIEWS[v](right))


def cosine_vector(left: Column, right: Column) -> Column:
    """Cosine of two float arrays as thousandths of its positive part (an extra, outside the thirty)."""
    dot = lambda a, b: F.aggregate(F.zip_with(a, b, lambda x, y: x.cast("double") * y), F.lit(0.0), lambda s, x: s + F.coalesce(x, F.lit(0.0)))
    norm = F.sqrt(dot(left, left) * dot(right, right))
    value = F.when(norm > 0, F.greatest(dot(left, right) / norm, F.lit(0.0))).otherwise(0.0)
    return F.when(left.isNotNull() & right.isNotNull(), F.floor(F.least(value, F.lit(1.0)) * 1000 + 0.5)).otherwise(0).cast("short")


def json_field(name: str, left: Column, right: Column, path: str) -> Column:
    """A function on one field of two JSON texts."""
    return direct(name, F.get_json_object(left, path), F.get_json_object(right, path))


def year_gap(left: Column, right: Column, reach: int = 10) -> Column:
    """1 less a tenth for each year between two date texts."""
    gap = F.abs(F.year(F.to_date(left)) - F.year(F.to_date(right)))
    return F.coalesce(F.floor(F.greatest(1 - gap / reach, F.lit(0.0)) * 1000 + 0.5), F.lit(0)).cast("short")
