"""Passages that stand whole in documents: a lossless equi-join on least character grams, checked by contains().

Of each run of SPAN characters the GRAM-character piece of least hash is its key. A passage is joined on the key of its first
run; a document holds the keys of its runs at every place, so it holds that one too wherever the passage stands, whatever
characters begin it or stand before it. Passages shorter than a run have no key and are compared with all documents.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

GRAM, SPAN = 8, 24
_MULTIPLIER = np.uint64(0x9E3779B97F4A7C15)


def run_keys(text: str | None) -> np.ndarray:
    """The key of the run at each place of ``text``; none for a text shorter than a run."""
    if text is None or len(text) < SPAN:
        return np.zeros(0, np.int64)
    codes = np.frombuffer(text.encode("utf-32-le", "surrogatepass"), np.uint32).astype(np.uint64) + np.uint64(1)
    with np.errstate(over="ignore"):
        grams = np.zeros(len(codes) - GRAM + 1, np.uint64)
        for k in range(GRAM):
            grams = grams * _MULTIPLIER + codes[k : k + len(grams)]
        grams = (grams ^ (grams >> np.uint64(32))) * np.uint64(0xD6E8FEB86659FD93)
        grams ^= grams >> np.uint64(29)
    width, low = SPAN - GRAM + 1, grams
    step = 1
    while step < width:  # the least of the next `step` grams, whose reach doubles up to `width`
        ahead = min(step, width - step)
        low = np.minimum(low[:-ahead], low[ahead:])
        step += ahead
    return low.view(np.int64)


def _keyed(rows: DataFrame, first: bool) -> DataFrame:
    """``rows`` with the array ``keys`` of each text's distinct run keys, or of its first one only."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in batches:
            yield pdf.assign(keys=[(run_keys(t)[:1] if first else np.unique(run_keys(t))).tolist() for t in pdf["text"]])

    types = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in rows.schema.fields)
    return rows.mapInPandas(run, f"{types}, keys array<long>")


def contained(items: DataFrame, docs: DataFrame) -> DataFrame:
    """item_id, doc_id for each row of ``items`` (item_id, text) whose text is not empty and stands in that of a row of ``docs`` (doc_id, text)."""
    items = items.where(F.length("text") > 0).select("item_id", F.col("text").alias("passage"))
    docs = docs.where(F.col("text").isNotNull()).select("doc_id", "text")
    long_ = F.length("passage") >= SPAN
    starts = _keyed(items.where(long_).select("item_id", F.col("passage").alias("text")), True).select("item_id", F.col("text").alias("passage"), F.col("keys")[0].alias("key"))
    places = _keyed(docs, False).select("doc_id", "text", F.explode("keys").alias("key"))
    holds = F.contains("text", "passage")
    # a row of docs holds a key once and a passage has one, so each pair of rows meets at most once
    found = places.join(starts, "key").where(holds).select("item_id", "doc_id")
    return found.union(docs.join(items.where(~long_), holds).select("item_id", "doc_id"))
