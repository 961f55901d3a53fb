"""Mixing sources to target weights, with DataFrame operations only.

Each document gets a key from a hash of its id; within a source, documents stand in key order. A source's target comes
from its weight, is capped at a multiple of the source's own size, and the excess goes to the others by weight. Whole
epochs are repeated where the target exceeds the source, and the last epoch is cut at the exact budget by a prefix sum
in two steps: sums of hashed key ranges first, rows within a range second, so that a source of any size is spread over
many tasks.

Defined cases: null text has size 0 and is never taken; a null source is a source of its own and stands last; null ids
share the key of the empty text; repeated rows are mixed once each; an empty table gives no rows; other columns, whatever
their names, are carried along untouched. Targets are made from one row for each source, in one task.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

WEIGHTS = (5, 2, 1)
ROWS_PER_RANGE = 2000
#: Fixed value: what counts as a word.
WORD = r"[^\x20\x09-\x0D]+"


def size_of(text: Column) -> Column:
    return F.coalesce(F.regexp_count(text, F.lit(WORD)).cast("long"), F.lit(0).cast("long"))


def source_targets(sizes: DataFrame, weights: tuple[int, ...] = WEIGHTS, share: float = 1.5, most: int = 2) -> DataFrame:
    """source, source_size and target of each source, from one row per source.

    With sources in the order of the ratio of cap to weight, the common level is the first at which what the capped ones
    leave over, divided by the remaining weight, stays below the next ratio."""
    by_name = Window.orderBy(F.col("source").isNull(), F.col("source"))
    place = F.pmod(F.row_number().over(by_name) - 1, F.lit(len(weights)))
    weight = F.element_at(F.array(*[F.lit(w) for w in weights]), (place + 1).cast("int")).cast("double")
    rows = sizes.withColumn("w", weight).withColumn("cap", (F.col("source_size") * most).cast("double")).withColumn("ratio", F.col("cap") / F.col("w"))
    by_ratio = Window.orderBy("ratio", F.col("source").isNull(), "source").rowsBetween(Window.unboundedPreceding, -1)
    everything = Window.partitionBy()
    rows = rows.select(
        "*", F.coalesce(F.sum("cap").over(by_ratio), F.lit(0.0)).alias("capped"), F.coalesce(F.sum("w").over(by_ratio), F.lit(0.0)).alias("gone"),
        (F.sum("source_size").over(everything) * share).alias("total"), F.sum("w").over(everything).alias("all_w"),
    )
    rows = rows.withColumn("level", (F.col("total") - F.col("capped")) / (F.col("all_w") - F.col("gone")))
    level = F.min(F.when(F.col("level") <= F.col("ratio"), F.struct("ratio", "level"))).over(everything)["level"]
    rows = rows.withColumn("common", level)
    return rows.select("source", "source_size", F.when(F.col("common").isNull() | (F.col("ratio") <= F.col("common")), F.col("cap")).otherwise(F.col("common") * F.col("w")).alias("target"))


def _starts(ranges: DataFrame, digits: int) -> DataFrame:
    """``ranges`` (name, rng, range_size) with the sum of the source's earlier ranges.

    Ranges are summed by the first half of their digits, then within it, so that no window sees more than about the square
    root of a source's ranges."""
    half = F.substring("rng", 1, (digits + 1) // 2)
    earlier = lambda column, by: F.coalesce(F.sum(column).over(by.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    blocks = ranges.groupBy("name", half.alias("block")).agg(F.sum("range_size").alias("block_size"))
    blocks = blocks.select("name", "block", earlier("block_size", Window.partitionBy("name").orderBy("block")).alias("block_start"))
    inner = ranges.select("name", "rng", half.alias("block"), earlier("range_size", Window.partitionBy("name", half).orderBy("rng")).alias("inner_start"))
    return inner.join(blocks, ["name", "block"]).select("name", "rng", (F.col("block_start") + F.col("inner_start")).alias("range_start"))


def _taken(docs: DataFrame, keep: list[str], weights: tuple[int, ...], share: float, most: int, rows_per_range: int) -> DataFrame:
    """row (columns ``keep`` of ``docs`` as a struct, so that no name can clash), size, source_size, target and taken."""
    digits = max(1, math.ceil(math.log(max(docs.count() / rows_per_range, 1), 16)))
    source = F.col("source").cast("string")
    sized = docs.select(
        F.struct(*[F.col(f"`{c}`") for c in keep]).alias("row"), source.alias("source"), F.coalesce(F.concat(F.lit("="), source), F.lit("")).alias("name"),  # no null in a key
        size_of(F.col("text").cast("string")).alias("size"), F.md5(F.coalesce(F.col("doc_id").cast("string"), F.lit(""))).alias("key"), F.coalesce(F.col("doc_id").cast("long"), F.lit(-1).cast("long")).alias("tie"),
    ).withColumn("rng", F.substring("key", 1, digits))
    ranges = sized.groupBy("name", "rng").agg(F.sum("size").alias("range_size"), F.first("source").alias("source"))
    targets = source_targets(ranges.groupBy("name").agg(F.first("source").alias("source"), F.sum("range_size").alias("source_size")).select("source", "source_size"), weights, share, most)
    targets = targets.select(F.coalesce(F.concat(F.lit("="), F.col("source")), F.lit("")).alias("name"), "source_size", "target")
    starts = _starts(ranges, digits).join(targets, "name")
    inside = Window.partitionBy("name", "rng").orderBy("key", "tie", "size").rowsBetween(Window.unboundedPreceding, -1)
    rows = sized.withColumn("inner_start", F.coalesce(F.sum("size").over(inside), F.lit(0))).join(starts, ["name", "rng"])
    epochs = F.floor(F.col("target") / F.greatest(F.col("source_size"), F.lit(1)))
    rest = F.floor(F.col("target") - epochs * F.col("source_size"))
    cut = F.least(F.col("size"), F.greatest(F.lit(0), rest - F.col("range_start") - F.col("inner_start")))
    return rows.select("row", "size", "source_size", "target", (epochs * F.col("size") + cut).cast("long").alias("taken"))


def mix(docs: DataFrame, keep: tuple[str, ...] = ("doc_id",), weights: tuple[int, ...] = WEIGHTS, share: float = 1.5, most: int = 2, rows_per_range: int = ROWS_PER_RANGE) -> DataFrame:
    """Columns ``keep``, size, source_size, target and taken for every row of ``docs``.

    The number of key ranges follows the number of rows: each holds about ``rows_per_range`` of them at most."""
    taken = _taken(docs, list(keep), weights, share, most, rows_per_range)
    return taken.select(*[F.col(f"row.`{c}`").alias(c) for c in keep], "size", "source_size", "target", "taken")


def mixed_rows(docs: DataFrame, weights: tuple[int, ...] = WEIGHTS, share: float = 1.5, most: int = 2, rows_per_range: int = ROWS_PER_RANGE) -> DataFrame:
    """The mix as whole rows of ``docs``, whatever its columns are called: a row stands once for each time the mix takes it, in
    whole; the one at a source's cut counts."""
    times = F.ceil(F.col("taken") / F.greatest(F.col("size"), F.lit(1))).cast("int")
    taken = _taken(docs, docs.columns, weights, share, most, rows_per_range).select("row", times.alias("times")).where("times > 0")
    return taken.select("row", F.explode(F.sequence(F.lit(1), F.col("times"))).alias("turn")).select("row.*")


ORACLE_SQL = r"""
WITH d AS (SELECT doc_id, source, md5(coalesce(CAST(doc_id AS VARCHAR), '')) AS k, coalesce(doc_id, -1) AS tie,
    CAST(coalesce(len(regexp_extract_all(text, '[^\x20\x09-\x0D]+')), 0) AS BIGINT) AS size FROM documents),
s AS (SELECT source, CAST(sum(size) AS BIGINT) AS source_size FROM d GROUP BY source),
w AS (SELECT source, source_size, CASE (row_number() OVER (ORDER BY source IS NULL, encode(source)) - 1) % 3 WHEN 0 THEN 5.0::DOUBLE WHEN 1 THEN 2.0::DOUBLE ELSE 1.0::DOUBLE END AS w FROM s),
r AS (SELECT *, CAST(source_size * 2 AS DOUBLE) AS cap, CAST(source_size * 2 AS DOUBLE) / w AS ratio FROM w),
l AS (SELECT *, (1.5::DOUBLE * CAST(sum(source_size) OVER () AS DOUBLE) - coalesce(sum(cap) OVER o, 0)) / (sum(w) OVER () - coalesce(sum(w) OVER o, 0)) AS level
      FROM r WINDOW o AS (ORDER BY ratio, source IS NULL, encode(source) ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING)),
c AS (SELECT arg_min(level, ratio) AS common FROM l WHERE level <= ratio),
t AS (SELECT source, source_size, CASE WHEN common IS NULL OR ratio <= common THEN cap ELSE common * w END AS target FROM l, c),
p AS (SELECT d.*, t.source_size, t.target, floor(t.target / greatest(t.source_size, 1)) AS epochs,
      coalesce(sum(size) OVER (PARTITION BY d.source ORDER BY k, tie, size ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS before
      FROM d JOIN t ON d.source IS NOT DISTINCT FROM t.source)
SELECT doc_id, size, source_size, target,
  CAST(epochs * size + least(size, greatest(0, floor(target - epochs * source_size) - before)) AS BIGINT) AS taken FROM p
"""
