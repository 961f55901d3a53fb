"""Session, staging and sampling helpers shared by the training-data operators."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

TABLES = ("documents", "embeddings", "pages", "benchmark", "labels", "conversations")


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """Read one input table through Spark (any file system Spark can reach)."""
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def free_name(df: DataFrame, name: str) -> str:
    """``name``, lengthened until no column of ``df`` is called so (column names are compared without case)."""
    taken = {c.lower() for c in df.columns}
    while name.lower() in taken:
        name += "_"
    return name


def shared_root(spark: SparkSession) -> str:
    """The shared folder named by the session; only in local mode, and where none is set, a folder of our own."""
    root = spark.sparkContext.getConf().get("spark.checkpoint.dir") or spark.conf.get("spark.checkpoint.dir", None)
    if not root:
        root = spark.sparkContext.getCheckpointDir()
    if not root:
        if not spark.sparkContext.master.startswith("local"):
            raise RuntimeError("name a folder that all executors share in spark.checkpoint.dir")
        root = tempfile.mkdtemp(prefix="llm-stage-")
        spark.sparkContext.setCheckpointDir(root)
    return root


def staged(df: DataFrame, name: str) -> DataFrame:
    """Write ``df`` once to the shared folder and read it back: cuts lineage and survives lost executors."""
    spark = df.sparkSession
    path = f"{shared_root(spark)}/staged/{spark.sparkContext.applicationId}/{name}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def remainder(modulus: int, key: str = "doc_id") -> Column:
    """crc32 of the id's decimal text, modulo ``modulus`` (null ids count as the empty text)."""
    return F.crc32(F.coalesce(F.col(key).cast("string"), F.lit(""))) % modulus


def hash_share(key: str, rows: int, total: int, salt: int) -> Column:
    """True for about ``rows`` of ``total`` keys, chosen by hash, alike in every run."""
    scale = 1 << 30
    cut = scale if total <= rows else int(scale * rows / max(total, 1))
    return F.pmod(F.xxhash64(F.col(key), F.lit(salt)), F.lit(scale)) < F.lit(cut)


def documents_view(docs: DataFrame) -> DataFrame:
    """doc_id and text of ``docs``; a null text is kept null."""
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
