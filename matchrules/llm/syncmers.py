"""Document fingerprints from closed syncmers.

A window of K characters is an anchor when the smallest hash of its inner S-character substrings stands at its first or
last place: the choice depends on the window alone, so equal passages have equal anchors wherever they stand. A
fingerprint keeps all anchors with their places, so it grows with its text, and two fingerprints are likened by the anchors
they share in one order: the longest chain whose places rise in both, the n-th of equal anchors meeting the n-th.

Defined cases: null text is the empty text, whose fingerprint is empty; texts of less than K characters have one anchor,
the whole text; the likeness of two empty fingerprints is 1, of an empty one and another 0; documents of equal id stand
in the order of their texts' hashes; the next of the last document is the first, which for a lone document is itself; equal
rows that follow each other are fingerprinted once.
"""

from __future__ import annotations

import hashlib
from bisect import bisect_left
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.ml.feature import Bucketizer
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .textstats import code_points

K, S = 24, 8
ROWS_PER_RANGE = 500
#: Most ranges that the rows are dealt into, which bounds what the driver holds.
MOST_RANGES = 100_000
#: Rows are handed on in frames of about so many characters of fingerprints; none is cut.
OUT_CHARS = 32_000_000
_MULTIPLIER = 0x9E3779B97F4A7C15


def _mix(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(32))) * np.uint64(0xD6E8FEB86659FD93)
    return x ^ (x >> np.uint64(29))


def _powers() -> tuple[np.uint64, np.uint64, np.uint64, np.uint64]:
    p = [_MULTIPLIER]
    for _ in range(3):
        p.append(p[-1] * p[-1] % 2**64)
    return tuple(np.uint64(x) for x in p)  # type: ignore[return-value]


def anchors(text: str) -> tuple[np.ndarray, np.ndarray]:
    """Hashes and places (in code points) of the closed syncmers of the whole text."""
    n = len(text)
    if not n:
        return np.zeros(0, np.uint64), np.zeros(0, np.int64)
    if n < K:
        raw = hashlib.blake2b(text.encode("utf-8", "surrogatepass"), digest_size=8).digest()
        return np.frombuffer(raw, np.uint64), np.zeros(1, np.int64)
    p1, p2, p4, p8 = _powers()
    with np.errstate(over="ignore"):
        c = code_points(text).astype(np.uint64) + np.uint64(1)
        h = c[:-1] * p1 + c[1:]
        h = h[:-2] * p2 + h[2:]
        eight = h[:-4] * p4 + h[4:]
        sixteen = eight[:-8] * p8 + eight[8:]
        whole = sixteen[:-8] * p8 + eight[16:]
        inner = _mix(eight)
    width = K - S + 1  # inner substrings of a window: 17
    low = inner
    for step in (1, 2, 4, 8):
        low = np.minimum(low[:-step], low[step:])
    low = np.minimum(low[:-1], low[1:])
    assert width == 17 and len(low) == len(whole)
    at = np.flatnonzero((inner[: len(low)] == low) | (inner[width - 1 :] == low))
    return _mix(whole[at]), at


def fingerprint(text: str) -> tuple[np.ndarray, np.ndarray]:
    """All anchors (64 bits) with their places, by place."""
    return anchors(text)


def text_form(print_: tuple[np.ndarray, np.ndarray]) -> str:
    """Eight hexadecimal digits of the hash and six of the place (its last 24 bits) for each anchor."""
    raw = np.zeros((len(print_[0]), 7), np.uint8)
    raw[:, :4] = (print_[0] >> np.uint64(32)).astype(">u4").view(np.uint8).reshape(-1, 4)
    raw[:, 4:] = print_[1].astype(">u4").view(np.uint8).reshape(-1, 4)[:, 1:]
    return raw.tobytes().hex()


def _occurrences(hashes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Distinct keys of (hash, how many equal ones stand before), and the index of each in ``hashes``."""
    order = np.argsort(hashes, kind="stable")
    h = hashes[order]
    new = np.concatenate([[True], h[1:] != h[:-1]])
    if new.all():
        return h, order
    start = np.flatnonzero(new)
    nth = np.arange(len(h)) - np.repeat(start, np.diff(np.append(start, len(h))))
    with np.errstate(over="ignore"):
        return _mix(h + nth.astype(np.uint64) * np.uint64(_MULTIPLIER)) * (nth > 0) + h * (nth == 0), order


def likeness(a: tuple[np.ndarray, np.ndarray], b: tuple[np.ndarray, np.ndarray]) -> float:
    """Share of common anchors in one order: 2 common / sum of sizes."""
    if not len(a[0]) or not len(b[0]):
        return float(len(a[0]) == len(b[0]))
    (ka, ia), (kb, ib) = _occurrences(a[0]), _occurrences(b[0])
    _, i, j = np.intersect1d(ka, kb, return_indices=True)
    places = b[1][ib[j]][np.argsort(a[1][ia[i]], kind="stable")]
    if (places[1:] > places[:-1]).all():
        common = len(places)
    else:
        tails: list[int] = []
        for place in places.tolist():
            if not tails or place > tails[-1]:
                tails.append(place)
            else:
                tails[bisect_left(tails, place)] = place
        common = len(tails)
    return 2 * common / (len(a[0]) + len(b[0]))


def edited(text: str, following: str) -> str:
    """``text`` with its last half replaced by as many first code points of ``following`` (or all of them)."""
    cut = len(text) // 2
    return text[: len(text) - cut] + following[:cut]


def _order_key() -> Column:
    """A number that rises with (id, hash of the text), nulls first: rows of one id are spread over it by their texts."""
    share = F.xxhash64("text").cast("double") / 2.0**64 + 0.5
    return F.coalesce(F.col("doc_id").cast("double") + share, (share - 2) * 1e300)


def neighbours(docs: DataFrame, rows_per_range: int = ROWS_PER_RANGE, most: int = MOST_RANGES) -> DataFrame:
    """doc_id, text, rng, tail, in ranges of rising ids; each range ends with a copy (tail) of the row that follows it.

    Spark deals the order keys (without texts) into ranges; the least key of each is all that reaches the driver, so at most
    ``most`` numbers whatever the input. With more rows the ranges grow, and their rows are streamed."""
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"))
    rows = rows.withColumn("at", _order_key())
    parts = min(max(1, rows.count() // rows_per_range), most)
    dealt = rows.select("at").repartitionByRange(parts, "at").groupBy(F.spark_partition_id()).agg(F.min("at").alias("first"))
    firsts = sorted(r["first"] for r in dealt.collect())
    if len(firsts) > 1:
        splits = [float("-inf"), *firsts[1:], float("inf")]
        rows = Bucketizer(splits=splits, inputCol="at", outputCol="rng_d").transform(rows).withColumn("rng", F.col("rng_d").cast("int"))
    else:
        rows = rows.withColumn("rng", F.lit(0))
    copies = [(at, (k - 1) % len(firsts)) for k, at in enumerate(firsts)]  # the first row of all follows the last range
    copy_to = docs.sparkSession.createDataFrame(copies or [(0.0, 0)], "first double, to int")  # one row for each range
    tails = rows.join(F.broadcast(copy_to), F.col("at") == F.col("first")).select("doc_id", "text", F.col("to").alias("rng"), F.lit(True).alias("tail"))
    both = rows.select("doc_id", "text", "rng", F.lit(False).alias("tail")).unionByName(tails)
    return both.repartition("rng").sortWithinPartitions("rng", "tail", F.col("doc_id").asc_nulls_first(), F.xxhash64("text"), "text")


SCHEMA = "doc_id long, n_chars long, edited_sha256 string, fingerprint string, edited_fingerprint string, near_edited double, near_next double"


def _compare(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
    held: tuple | None = None  # id, text, range and fingerprint of the row that waits for its next
    names = [c.split()[0] for c in SCHEMA.split(", ")]
    for pdf in batches:
        out, written = [], 0
        for doc_id, text, rng, tail in zip(pdf["doc_id"], pdf["text"], pdf["rng"], pdf["tail"], strict=True):
            if held is None and tail:
                continue  # a later one of several rows that share a range's first id
            own = held[3] if held is not None and held[1] == text else fingerprint(text)
            if held is not None:
                changed = edited(held[1], text)
                raw = changed.encode("utf-8", "surrogatepass")
                mark = own if changed == text else fingerprint(changed)
                if written > OUT_CHARS:
                    yield pd.DataFrame(out, columns=names)
                    out, written = [], 0
                out.append((held[0], len(held[1]), hashlib.sha256(raw).hexdigest(), text_form(held[3]), text_form(mark), likeness(held[3], mark), likeness(held[3], own)))
                written += len(out[-1][3]) + len(out[-1][4])
            held = None if tail else (doc_id, text, rng, own)
        yield pd.DataFrame(out, columns=names)


def fingerprints(docs: DataFrame, rows_per_range: int = ROWS_PER_RANGE) -> DataFrame:
    """SCHEMA for every row of ``docs``."""
    rows = neighbours(docs, rows_per_range).withColumn("doc_id", F.col("doc_id").cast("string"))  # pandas has no long with nulls
    made = rows.mapInPandas(_compare, SCHEMA.replace("doc_id long", "doc_id string"))
    return made.withColumn("doc_id", F.col("doc_id").cast("long"))
