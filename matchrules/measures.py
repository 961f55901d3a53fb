"""Accuracy, size and reporting measures."""

from __future__ import annotations

import math
from dataclasses import dataclass

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .formula import Rule
from .scores import WEIGHT, confusion_columns, counter


@dataclass(frozen=True)
class Confusion:
    tp: int
    fp: int
    fn: int
    tn: int

    @property
    def precision(self) -> float:
        return self.tp / (self.tp + self.fp) if self.tp + self.fp else 0.0

    @property
    def recall(self) -> float:
        return self.tp / (self.tp + self.fn) if self.tp + self.fn else 0.0

    @property
    def f(self) -> float:
        return 2 * self.tp / (2 * self.tp + self.fp + self.fn) if self.tp else 0.0

    def metric(self, name: str) -> float:
        return {"f": self.f, "precision": self.precision, "recall": self.recall}[name]


def confusion(rule: Rule, scores: DataFrame) -> Confusion:
    """Counts of one rule over a score table: one scan of the rule's own columns."""
    return Confusion(*map(int, scores.agg(*confusion_columns(rule.column(), counter(scores))).first()))


def confusions(rules: dict[str, Rule], scores: DataFrame, by: tuple[str, ...] = ()) -> DataFrame:
    """method, (``by``), tp, fp, fn, tn for several rules in one scan."""
    hits = F.explode(F.array(*[F.struct(F.lit(n).alias("method"), r.column().alias("hit")) for n, r in rules.items()])).alias("h")
    kept = [*by, "label", *([WEIGHT] if WEIGHT in scores.columns else [])]
    rows = scores.select(*kept, hits).select(*kept, "h.*")
    return rows.groupBy("method", *by).agg(*confusion_columns(F.col("hit"), counter(rows)))


def with_metrics(counts: DataFrame) -> DataFrame:
    """tp, fp, fn, tn with precision, recall and f (0 where undefined)."""
    tp, fp, fn = F.col("tp"), F.col("fp"), F.col("fn")
    zero = lambda top, bottom: F.coalesce(F.try_divide(top, bottom), F.lit(0.0))
    return counts.select("*", zero(tp, tp + fp).alias("precision"), zero(tp, tp + fn).alias("recall"), zero(2 * tp, 2 * tp + fp + fn).alias("f"))


def by_fold(results: DataFrame) -> DataFrame:
    """workload, method, mean_f, mean_atoms over folds."""
    return results.groupBy("workload", "method").agg(F.avg("f").alias("mean_f"), F.avg("atoms").alias("mean_atoms"), F.count("*").alias("folds"))


def cube_report(results: DataFrame) -> DataFrame:
    """Mean f and atoms for every combination of workload, method and fold, totals included (null: all)."""
    return results.cube("workload", "method", "fold").agg(F.avg("f").alias("mean_f"), F.avg("atoms").alias("mean_atoms"), F.count("*").alias("n"), F.grouping_id().alias("level"))


def rollup_report(results: DataFrame) -> DataFrame:
    return results.rollup("workload", "method").agg(F.avg("f").alias("mean_f"), F.count("*").alias("n"))


def student_t(df: int, level: float = 0.99) -> float:
    """Two-sided quantile of Student's t by bisection on its distribution function."""

    def tail(t: float) -> float:  # P(|T| > t) by Simpson's rule on the density
        n = 2000
        c = math.exp(math.lgamma((df + 1) / 2) - math.lgamma(df / 2)) / math.sqrt(df * math.pi)
        y = [c * (1 + (t * i / n) ** 2 / df) ** (-(df + 1) / 2) for i in range(n + 1)]
        inside = t / n / 3 * (y[0] + y[-1] + 4 * sum(y[1:-1:2]) + 2 * sum(y[2:-1:2]))
        return 1 - 2 * inside

    lo, hi = 0.0, 700.0
    for _ in range(80):
        mid = (lo + hi) / 2
        lo, hi = (mid, hi) if tail(mid) > 1 - level else (lo, mid)
    return (lo + hi) / 2


def interval(runs: DataFrame, value: str, by: tuple[str, ...], level: float = 0.99) -> DataFrame:
    """Mean and half-width of its confidence interval over runs, by group."""
    rows = runs.groupBy(*by).agg(F.avg(value).alias("mean"), F.stddev_samp(value).alias("sd"), F.count("*").alias("n"))
    sizes = [r["n"] for r in rows.select("n").distinct().collect()]  # one row for each number of runs
    t = F.lit(0.0)
    for n in sizes:
        t = F.when(F.col("n") == n, student_t(n - 1, level) if n > 1 else 0.0).otherwise(t)
    return rows.select(*by, "mean", (t * F.coalesce("sd", F.lit(0.0)) / F.sqrt("n")).alias("half_width"), "n")


def rank_rules(rules: DataFrame, k: int) -> DataFrame:
    """The k best of RULES by f, then fewer atoms, then earlier."""
    return rules.withColumn("rank", F.row_number().over(Window.orderBy(F.desc("f"), "atoms", "rule_id"))).where(F.col("rank") <= k)


def trace(rules: DataFrame) -> DataFrame:
    """restart, step, f, best_f so far, and whether the atom bound never fell."""
    so_far = Window.partitionBy("restart").orderBy("step").rowsBetween(Window.unboundedPreceding, 0)
    each = Window.partitionBy("restart").orderBy("step")
    return rules.select("restart", "step", "f", F.max("f").over(so_far).alias("best_f"), (F.coalesce(F.lag("bound").over(each), F.lit(0)) <= F.col("bound")).alias("bound_grows"))


#: Answers of the published preference study (ours, trees, none), and the expert's hours for a template.
PREFERENCE = (145, 50, 21)
EXPERT_HOURS = 2


def preference_share() -> tuple[float, ...]:
    return tuple(100 * x / sum(PREFERENCE) for x in PREFERENCE)
