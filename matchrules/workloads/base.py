"""Workloads: two record relations and labelled pairs, built by the same arithmetic in Spark and in SQL text for DuckDB."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession

from ..align import Alignment


@dataclass(frozen=True)
class Workload:
    """``pairs`` has pair_id, l_id, r_id, label and fold; ``left`` and ``right`` have id and the attributes as text."""

    name: str
    pairs: DataFrame
    left: DataFrame
    right: DataFrame
    alignment: Alignment
    template: tuple[tuple[str, ...], ...]
    sql: str = ""  # DuckDB: a WITH list that defines l, r (id, attributes) and p (the pairs)

    @property
    def attrs(self) -> tuple[str, ...]:
        return self.alignment.names


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def run_sql(spark: SparkSession, text: str, **tables: DataFrame) -> DataFrame:
    """Spark SQL over frames given by name; braces in the text mark them."""
    return spark.sql(text, **tables)


Builder = Callable[[SparkSession, str], Workload]
