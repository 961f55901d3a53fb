"""Folds and training shares: by arithmetic on keys, so that any engine can redo them, or by hash."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def assign(pairs: DataFrame, k: int = 5, how: str = "arithmetic", seed: int = 0, shift: int = 0) -> DataFrame:
    """``pairs`` with ``fold``; ``shift`` is what right keys were raised by."""
    if how == "hash":
        fold = F.pmod(F.xxhash64("pair_id", F.lit(seed)), F.lit(k))
    else:
        fold = F.pmod(F.floor(F.col("l_id") / 10) + 3 * F.floor((F.col("r_id") - shift) / 10), F.lit(k))
    return pairs.withColumn("fold", fold.cast("int"))


def share(pairs: DataFrame, percent: float, run: int) -> tuple[DataFrame, DataFrame]:
    """A random training share of ``percent`` and the rest; another one for each ``run``."""
    draw = F.pmod(F.xxhash64("pair_id", F.lit(run)), F.lit(1_000_000))
    cut = int(percent * 10_000)
    return pairs.where(draw < cut), pairs.where(draw >= cut)
