"""Exact top-k inner products over an impact-ordered, score-at-a-time index.

Rows are dealt into blocks. In a block each dimension's postings are grouped into segments of equal quantised impact
(absolute integer value divided by a step). Segments are processed for a block of queries from the largest impact down;
after each level the score still missing is bounded, and once the bound proves that only few rows can be among the best,
exactly those are scored again with whole integers. Otherwise all levels are processed first; results are always exact.

Defined cases: vectors that are null, empty or hold null or non-finite components take no part; shorter vectors count as
padded with zeros; rows that share the query's id are the query's own; equal rows of a query are one query, those of a
candidate are as many hits; ties go to the smaller id; fewer candidates than k
give all; a null id takes no part; empty tables give no rows.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

#: Rows and queries of a group, and queries that are scored at once. Each row is sent once for every BLOCK_QUERIES queries and
#: each query once for every BLOCK_ROWS rows, so large groups send less; the scores of a chunk bound a task's memory.
BLOCK_ROWS, BLOCK_QUERIES, CHUNK = 4096, 8192, 512
LEVELS = 32


def integer_vectors(vectors: DataFrame, scale: int = 256) -> DataFrame:
    """vec_id and array<long> of floor(scale * component) for the vectors that take part."""
    c = F.col("embedding")
    fine = F.forall(c, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) != float("inf")))
    return vectors.where(F.col("vec_id").isNotNull() & c.isNotNull() & (F.size(c) > 0) & fine).select(
        F.col("vec_id").cast("long").alias("vec_id"), F.transform(c, lambda x: F.floor(x.cast("double") * scale)).alias("v")
    )


def matrix(rows: pd.Series, width: int) -> np.ndarray:
    out = np.zeros((len(rows), width), np.int64)
    for i, v in enumerate(rows):
        out[i, : len(v)] = v
    return out


class ImpactIndex:
    """Postings of a block by level of quantised impact, largest first."""

    def __init__(self, x: np.ndarray, levels: int = LEVELS):
        self.x = x
        top = int(np.abs(x).max(initial=0))
        self.step = max(1, -(-top // levels))
        level = np.abs(x) // self.step
        self.top = int(level.max(initial=0))
        self.segments: dict[int, list[tuple[int, np.ndarray, np.ndarray]]] = {}
        for d in range(x.shape[1]):
            order = np.argsort(-level[:, d], kind="stable")
            cuts = np.flatnonzero(np.diff(level[order, d])) + 1
            for rows in np.split(order, cuts):
                v = int(level[rows[0], d])
                impact = np.sign(x[rows, d]) * (v * self.step + (self.step - 1) / 2)
                self.segments.setdefault(v, []).append((d, rows, impact))

    def top_k(self, queries: np.ndarray, ids: np.ndarray, query_ids: np.ndarray, k: int) -> list[tuple[int, int, int]]:
        """(query id, row id, exact score) of the k best of this block for each query."""
        weights = queries.astype(float)
        mass = np.abs(weights).sum(1)
        own = ids[:, None] == query_ids[None, :]
        scores = np.zeros((len(self.x), len(queries)))
        possible = None
        for v in range(self.top, -1, -1):
            for d, rows, impact in self.segments.get(v, ()):
                scores[rows] += impact[:, None] * weights[:, d]
            missing = mass * max((self.step - 1) / 2, v * self.step - 1)
            if v <= self.top // 4 or v == 0:
                possible = self._possible(scores, missing, k, own)
                if v == 0 or possible.sum() <= 4 * (k + 1) * len(queries):
                    break
        out = []
        for j in range(len(queries)):
            rows = np.flatnonzero(possible[:, j])
            exact = self.x[rows] @ queries[j]
            best = np.lexsort((ids[rows], -exact))[:k]
            out += [(int(query_ids[j]), int(ids[rows[b]]), int(exact[b])) for b in best]
        return out

    @staticmethod
    def _possible(scores: np.ndarray, missing: np.ndarray, k: int, own: np.ndarray) -> np.ndarray:
        """Rows, without the query's own, whose upper bound reaches the k-th largest lower bound of such rows."""
        n = len(scores)
        if n <= k:
            return ~own
        kth = np.partition(np.where(own, -np.inf, scores), n - k, axis=0)[n - k]
        return (scores + missing >= kth - missing - 1e-6) & ~own


def top_k(vectors: DataFrame, k: int = 5, every: int = 50, block_rows: int = BLOCK_ROWS, block_queries: int = BLOCK_QUERIES) -> DataFrame:
    """query_id, rank, vec_id and score: the k best other rows for each row whose id is divisible by ``every``.

    Each pair of a row block and a query block is one group, of bounded size on both sides; a group's index is built once for
    all its queries."""
    ready = integer_vectors(vectors)
    # equal rows of a query are one query, so that each hit is found once
    wanted = ready.where(F.col("vec_id") % every == 0).distinct()
    total, asked, width = ready.agg(F.count("*"), F.count_if(F.col("vec_id") % every == 0), F.coalesce(F.max(F.size("v")), F.lit(1))).first()
    blocks, query_blocks = max(1, -(-total // block_rows)), max(1, -(-asked // block_queries))
    deal = F.xxhash64("vec_id", "v")
    rows = ready.withColumn("rb", F.pmod(deal, F.lit(blocks)).cast("int")).withColumn("qb", F.explode(F.sequence(F.lit(0), F.lit(query_blocks - 1))))
    queries = wanted.withColumn("qb", F.pmod(deal, F.lit(query_blocks)).cast("int")).withColumn("rb", F.explode(F.sequence(F.lit(0), F.lit(blocks - 1))))

    def search(left: pd.DataFrame, right: pd.DataFrame) -> pd.DataFrame:
        found = []
        if len(left) and len(right):
            ids, query_ids = left["vec_id"].to_numpy(np.int64), right["vec_id"].to_numpy(np.int64)
            index, asked_for = ImpactIndex(matrix(left["v"], width)), matrix(right["v"], width)
            for at in range(0, len(right), CHUNK):
                found += index.top_k(asked_for[at : at + CHUNK], ids, query_ids[at : at + CHUNK], k)
        return pd.DataFrame(found, columns=["query_id", "vec_id", "score"]).astype("int64")

    found = rows.groupBy("rb", "qb").cogroup(queries.groupBy("rb", "qb")).applyInPandas(search, "query_id long, vec_id long, score long")
    best = Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")
    return found.withColumn("rank", F.row_number().over(best)).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")


ORACLE_SQL = """
WITH v AS (SELECT vec_id, list_transform(embedding, lambda x: CAST(floor(256 * CAST(x AS DOUBLE)) AS BIGINT)) AS v FROM embeddings
           WHERE embedding IS NOT NULL AND len(embedding) > 0 AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0),
s AS (SELECT q.vec_id AS query_id, c.vec_id, CAST(list_sum(list_transform(list_zip(q.v, c.v), lambda p: p[1] * p[2])) AS BIGINT) AS score
      FROM v q JOIN v c ON q.vec_id <> c.vec_id WHERE q.vec_id % 50 = 0)
SELECT query_id, CAST(row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) AS INTEGER) AS rank, vec_id, score
FROM s QUALIFY row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) <= 5
"""
