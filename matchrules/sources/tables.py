"""Reading relations and labelled pairs, and keeping scores, rules, models and streams."""

from __future__ import annotations

from pyspark.ml.util import MLWriter
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..formula import Rule, from_json
from ..pairs import pair_id
from ..search.loop import RULES_SCHEMA, LearnResult


def read_relation(spark: SparkSession, path: str, columns: list[str] | None = None, fmt: str = "parquet", schema: str | None = None, **options: object) -> DataFrame:
    """A relation of parquet, orc, csv or json files; text formats need a schema, so that nothing is inferred by a scan."""
    if fmt in ("csv", "json") and schema is None:
        raise ValueError(f"{fmt} needs a schema")
    reader = spark.read.format(fmt).options(**options)
    rows = (reader.schema(schema) if schema else reader).load(path)
    return rows.select(*columns) if columns else rows


def read_pairs(spark: SparkSession, path: str) -> DataFrame:
    """Labelled pairs (l_id, r_id, label) with their pair_id; rows without a label are left out."""
    rows = spark.read.parquet(path).where(F.col("label").isNotNull())
    return rows.select(pair_id(), "l_id", "r_id", F.col("label").cast("boolean").alias("label"), *[c for c in ("fold",) if c in rows.columns])


def write_scores(scores: DataFrame, path: str) -> None:
    """The score table as Parquet by fold, so that a fold's readers skip the others."""
    scores.write.mode("overwrite").partitionBy("fold").parquet(path)


def read_scores(spark: SparkSession, path: str, folds: list[int] | None = None) -> DataFrame:
    rows = spark.read.parquet(path)
    return rows.where(F.col("fold").isin(folds)) if folds is not None else rows


def rules_frame(spark: SparkSession, result: LearnResult) -> DataFrame:
    return spark.createDataFrame(result.rows(), RULES_SCHEMA)


def write_rules(spark: SparkSession, result: LearnResult, path: str) -> None:
    rules_frame(spark, result).write.mode("overwrite").parquet(path)


def read_rules(spark: SparkSession, path: str, k: int = 10) -> list[Rule]:
    """The k best kept rules."""
    return [from_json(r["json"]) for r in spark.read.parquet(path).orderBy(F.desc("f"), "atoms", "rule_id").limit(k).select("json").collect()]


def write_model(model: object, path: str) -> None:
    writer: MLWriter = model.write()
    writer.overwrite().save(path)


def stream_relation(spark: SparkSession, path: str, schema: str, max_files: int = 1) -> DataFrame:
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", max_files).parquet(path)
