"""The score table: every chosen function on every attribute of every labelled pair, once, as flat short columns.

Flat columns let Parquet read only those that a rule names. Native functions stay in one generated stage; each Python
function is one Arrow pass over two text columns.
"""

from __future__ import annotations

from collections.abc import Callable, Iterable

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .align import pair_score, prepare
from .formula import score_name
from .functions.registry import FAST, GUARD
from .pairs import attach


#: Of a table of counts, the column that tells how many pairs a row stands for.
WEIGHT = "n_pairs"


def counter(scores: DataFrame) -> Callable[[Column], Column]:
    """Counts the pairs of ``scores`` that a condition holds for."""
    if WEIGHT not in scores.columns:
        return F.count_if
    return lambda held: F.coalesce(F.sum(F.when(held, F.col(WEIGHT))), F.lit(0).cast("long"))


def score_keys(attrs: Iterable[str], functions: Iterable[str] = FAST, guard: bool = True) -> list[tuple[str, str]]:
    return [(a, f) for a in attrs for f in (*functions, *([GUARD] if guard else []))]


def score_pairs(pairs: DataFrame, left: DataFrame, right: DataFrame, functions: Iterable[str] = FAST) -> DataFrame:
    """pair_id, label and fold (where there) and one score column for each attribute and function, guards included."""
    attrs = [c for c in left.columns if c != "id"]
    return score_columns(pairs, left, right, score_keys(attrs, functions))


def score_columns(pairs: DataFrame, left: DataFrame, right: DataFrame, keys: list[tuple[str, str]]) -> DataFrame:
    rows = attach(pairs, prepare(left, keys), prepare(right, keys))
    kept = [c for c in ("pair_id", "l_id", "r_id", "label", "fold") if c in pairs.columns]
    return rows.select(*kept, *[pair_score(a, f).alias(score_name(a, f)) for a, f in keys])


def keys_of(scores: DataFrame) -> list[tuple[str, str]]:
    """The (attribute, function) pairs of a score table's columns."""
    return [tuple(c.split("__", 2)[1:]) for c in scores.columns if c.startswith("s__")]


def confusion_columns(hit: F.Column, count: Callable[[Column], Column] = F.count_if) -> list[F.Column]:
    y = F.col("label")
    return [count(hit & y).alias("tp"), count(hit & ~y).alias("fp"), count(~hit & y).alias("fn"), count(~hit & ~y).alias("tn")]


def single_atom_curve(scores: DataFrame, attr: str, fn: str) -> DataFrame:
    """cut (thousandths), tp, fp, fn, tn and f for each observed cut of one score: at most 1001 rows after one aggregate."""
    at, count = score_name(attr, fn), counter(scores)
    groups = scores.groupBy(F.col(at).cast("int").alias("cut")).agg(count(F.col("label")).alias("pos"), count(~F.col("label")).alias("neg"))
    above, every = Window.orderBy(F.desc("cut")).rowsBetween(Window.unboundedPreceding, 0), Window.partitionBy()
    rows = groups.select("cut", F.sum("pos").over(above).alias("tp"), F.sum("neg").over(above).alias("fp"), F.sum("pos").over(every).alias("p"), F.sum("neg").over(every).alias("n"))
    f = 2 * F.col("tp") / (F.col("tp") + F.col("fp") + F.col("p"))
    return rows.select("cut", "tp", "fp", (F.col("p") - F.col("tp")).alias("fn"), (F.col("n") - F.col("fp")).alias("tn"), F.coalesce(f, F.lit(0.0)).alias("f"))


def best_single_atoms(scores: DataFrame) -> DataFrame:
    """attr, fn, cut, tp, fp, f: the best cut of each score (of equals the highest), by one aggregate over all scores."""
    keys = [k for k in keys_of(scores) if k[1] != GUARD]
    cells = F.explode(F.array(*[F.struct(F.lit(a).alias("attr"), F.lit(f).alias("fn"), F.col(score_name(a, f)).cast("int").alias("cut")) for a, f in keys])).alias("c")
    count = counter(scores)
    kept = [c for c in ("label", WEIGHT) if c in scores.columns]
    groups = scores.select(*kept, cells).groupBy("c.attr", "c.fn", "c.cut").agg(count(F.col("label")).alias("pos"), count(~F.col("label")).alias("neg"))
    above = Window.partitionBy("attr", "fn").orderBy(F.desc("cut")).rowsBetween(Window.unboundedPreceding, 0)
    every = Window.partitionBy("attr", "fn")
    rows = groups.select("attr", "fn", "cut", F.sum("pos").over(above).alias("tp"), F.sum("neg").over(above).alias("fp"), F.sum("pos").over(every).alias("p"))
    rows = rows.withColumn("f", 2 * F.col("tp") / (F.col("tp") + F.col("fp") + F.col("p")))
    first = Window.partitionBy("attr", "fn").orderBy(F.desc("f"), F.desc("cut"))
    return rows.withColumn("n", F.row_number().over(first)).where("n = 1").select("attr", "fn", "cut", "tp", "fp", "f")


def threshold_bounds(scores: DataFrame) -> DataFrame:
    """attr, fn, lower (largest score of a negative), upper (smallest of a positive), theta2 (null where none separates)."""
    keys = [k for k in keys_of(scores) if k[1] != GUARD]
    cells = F.explode(F.array(*[F.struct(F.lit(a).alias("attr"), F.lit(f).alias("fn"), F.col(score_name(a, f)).cast("int").alias("s")) for a, f in keys])).alias("c")
    rows = scores.select("label", cells).groupBy("c.attr", "c.fn").agg(F.coalesce(F.max(F.when(~F.col("label"), F.col("c.s"))), F.lit(0)).alias("lower"), F.coalesce(F.min(F.when(F.col("label"), F.col("c.s"))), F.lit(1000)).alias("upper"))
    return rows.select("attr", "fn", "lower", "upper", F.when(F.col("lower") < F.col("upper"), F.col("lower") + F.col("upper")).alias("theta2"))
