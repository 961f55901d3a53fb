"""The corpus pipeline: toxicity, quality, near-duplicates, source mixing, packing.

STAGES lists (name, function); each function takes (spark, docs, sf_dir) and returns a DataFrame, which is written as
Parquet and read again as the next stage's docs. All but the last return the columns of documents."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from matchrules.llm import mixing, neardup, packing, quality, toxicity
from matchrules.llm.common import free_name, staged, table

#: The packing search and the learned stages have no SQL form; tests hold the stages against brute force.
ORACLE_SQL = None


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the toxicity classifier, learned from the stage's own labelled input, doesn't reject."""
    model = toxicity.train_toxicity(docs, table(spark, sf_dir, "labels"))
    score = free_name(docs, "toxic_score")
    return toxicity.score_toxicity(docs, model, tuple(docs.columns), score).where(F.col(score) < toxicity.CUT).drop(score)


def drop_poor(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the quality classifier, learned from the stage's own labelled input, doesn't reject."""
    model = quality.train_quality(docs, table(spark, sf_dir, "labels"))
    score = free_name(docs, "quality_score")
    return quality.score_quality(docs, model, tuple(docs.columns), score).where(F.col(score) >= quality.CUT).drop(score)


def drop_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The first document of each class of near-duplicates."""
    return neardup.first_rows(docs)


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The mix as rows: a document stands once for each time the mix takes it, in whole; the one at a source's cut counts."""
    return mixing.mixed_rows(docs)


def pack_documents(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return packing.pack(docs)


STAGES = [("toxicity", drop_toxic), ("quality", drop_poor), ("near_duplicates", drop_near_duplicates), ("mixing", mix_sources), ("packing", pack_documents)]


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = staged(stage(spark, docs, sf_dir), f"pipeline-{name}")
    return STAGES[-1][1](spark, docs, sf_dir)
