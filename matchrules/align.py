"""Records, aligned attributes and per-record views.

A prepared record table has ``id``, each attribute as text, and one column ``v__<attr>__<view>`` for each view that some
function needs, so that grams and words are made once per record and not once per pair.
"""

from __future__ import annotations

from collections.abc import Iterable
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .functions.native import VIEWS, Side
from .functions.registry import sim


@dataclass(frozen=True)
class Alignment:
    """Which column of the left relation goes with which of the right, under which name; given, never guessed."""

    names: tuple[str, ...]
    left: tuple[str, ...] | None = None
    right: tuple[str, ...] | None = None

    def project(self, df: DataFrame, side: str, key: str = "id") -> DataFrame:
        """id and the attributes as text under their common names."""
        columns = (self.left if side == "left" else self.right) or self.names
        if len(columns) != len(self.names) or len(set(self.names)) != len(self.names):
            raise ValueError("an alignment names each attribute once and gives it one column on each side")
        if missing := [c for c in (*columns, key) if c not in df.columns]:
            raise ValueError(f"no such columns: {missing}")
        return df.select(F.col(key).cast("long").alias("id"), *[F.col(c).cast("string").alias(n) for c, n in zip(columns, self.names, strict=True)])


def view_name(attr: str, view: str) -> str:
    return f"v__{attr}__{view}"


def needed_views(keys: Iterable[tuple[str, str]]) -> list[tuple[str, str]]:
    """(attribute, view) pairs that the given (attribute, function) scores read, beyond the text itself."""
    return sorted({(a, v) for a, f in keys for v in sim(f).views if v != "text"})


def prepare(records: DataFrame, keys: Iterable[tuple[str, str]], attrs: Iterable[str] = ()) -> DataFrame:
    """``records`` (id and attribute texts) with the views that ``keys`` need; only their attributes and ``attrs`` are kept."""
    keys = list(keys)
    used = sorted({a for a, _ in keys} | set(attrs))
    return records.select("id", *used, *[VIEWS[v](F.col(a)).alias(view_name(a, v)) for a, v in needed_views(keys)])


def struct_side(name: str, attr: str) -> Side:
    """A side whose views are fields of the struct column ``name``."""
    return lambda view: F.col(f"{name}.{attr}" if view == "text" else f"{name}.{view_name(attr, view)}")


def as_struct(prepared: DataFrame, name: str, key: str) -> DataFrame:
    """Columns ``key`` (the id) and ``name`` (everything else as a struct)."""
    return prepared.select(F.col("id").alias(key), F.struct(*[c for c in prepared.columns if c != "id"]).alias(name))


def pair_score(attr: str, fn: str) -> Column:
    """The score of ``fn`` on ``attr`` for rows with the structs ``l`` and ``r``."""
    return sim(fn).column(struct_side("l", attr), struct_side("r", attr))
