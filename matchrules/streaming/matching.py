"""Matching and measuring on streams: against an indexed relation, between two streams, and running counts."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming import StatefulProcessor, StatefulProcessorHandle, StreamingQuery

from ..align import as_struct, pair_score, prepare
from ..formula import Rule, ordered, simplify
from ..functions.registry import cost
from ..plans import blocking


def match_against(stream: DataFrame, indexed: DataFrame, rule: Rule, perms: int = 64) -> DataFrame:
    """l_id, r_id of stream records that match static ones, by a stream-static join on band keys (or equal keys)."""
    rule = ordered(simplify(rule), cost)
    blocks = blocking.plan(rule)
    if not blocks or len(blocks) > 1:
        raise ValueError("a stream is matched on one hashable part of the rule")
    b = blocks[0]
    keys = [*rule.score_keys(), (b.attr, b.fn)]
    l, r = prepare(stream, keys), prepare(indexed, keys)
    bands, rows = blocking.choose_bands(b.theta, perms)

    def keyed(d: DataFrame, side: str) -> DataFrame:
        made = F.array(F.xxhash64(b.attr)) if b.fn == "equal" else blocking.band_keys(blocking.signature(F.col(f"v__{b.attr}__{b.view}"), bands * rows), bands, rows)
        rest = F.struct(*[c for c in d.columns if c != "id"]).alias(side)
        return d.where(F.col(b.attr).isNotNull()).select(F.col("id").alias(f"{side}_id"), rest, made.alias(f"{side}_keys")).select("*", F.posexplode(f"{side}_keys").alias("band", "key"))

    met = keyed(l, "l").join(keyed(r, "r"), ["band", "key"])
    agree = F.array_position(F.zip_with("l_keys", "r_keys", lambda x, y: x == y), True) - 1
    return met.where(agree == F.col("band")).where(rule.column(pair_score)).select("l_id", "r_id")


def match_streams(a: DataFrame, b: DataFrame, on: str, within: str = "1 minute", watermark: str = "10 minutes") -> DataFrame:
    """l_id, r_id, ts of events of two streams (id, ts, key) with equal key, the second at most ``within`` after the first."""
    l = a.withWatermark("ts", watermark).select(F.col("id").alias("l_id"), F.col(on).alias("l_key"), F.col("ts").alias("l_ts"))
    r = b.withWatermark("ts", watermark).select(F.col("id").alias("r_id"), F.col(on).alias("r_key"), F.col("ts").alias("r_ts"))
    when = F.expr(f"l_key = r_key AND r_ts >= l_ts AND r_ts <= l_ts + INTERVAL {within} AND l_id <> r_id")
    return l.join(r, when).select("l_id", "r_id", F.col("r_ts").alias("ts"))


def windowed_counts(matches: DataFrame, kind: str = "tumbling", size: str = "10 minutes", slide: str = "5 minutes", gap: str = "5 minutes", watermark: str = "10 minutes") -> DataFrame:
    """start, end, matches: counts in tumbling, sliding or session windows."""
    rows = matches.withWatermark("ts", watermark)
    cut = {"tumbling": lambda: F.window("ts", size), "sliding": lambda: F.window("ts", size, slide), "session": lambda: F.session_window("ts", gap)}[kind]()
    return rows.groupBy(cut.alias("w")).agg(F.count("*").alias("matches")).select("w.start", "w.end", "matches")


def first_matches(matches: DataFrame, watermark: str = "10 minutes") -> DataFrame:
    """Each pair once, late repeats dropped while the watermark holds them."""
    return matches.withWatermark("ts", watermark).dropDuplicatesWithinWatermark(["l_id", "r_id"])


class _Running(StatefulProcessor):
    """Adds each batch's counts of a rule to those before."""

    def init(self, handle: StatefulProcessorHandle) -> None:
        self._counts = handle.getValueState("counts", "tp long, fp long, fn long, tn long")

    def handleInputRows(self, key: tuple, rows: Iterator[pd.DataFrame], timer_values: object) -> Iterator[pd.DataFrame]:
        tp, fp, fn, tn = (self._counts.get() if self._counts.exists() else (0, 0, 0, 0))
        for pdf in rows:
            hit, y = pdf["hit"].astype(bool), pdf["label"].astype(bool)
            tp, fp, fn, tn = tp + int((hit & y).sum()), fp + int((hit & ~y).sum()), fn + int((~hit & y).sum()), tn + int((~hit & ~y).sum())
        self._counts.update((tp, fp, fn, tn))
        f = 2 * tp / (2 * tp + fp + fn) if tp else 0.0
        yield pd.DataFrame({"rule": [key[0]], "tp": [tp], "fp": [fp], "fn": [fn], "tn": [tn], "f": [f]})

    def close(self) -> None:
        pass


def running_confusion(outcomes: DataFrame) -> DataFrame:
    """rule, tp, fp, fn, tn, f so far, for a stream of (rule, hit, label); a falling f shows drift."""
    return outcomes.groupBy("rule").transformWithStateInPandas(_Running(), "rule string, tp long, fp long, fn long, tn long, f double", "Update", "None")


def verify_batches(stream: DataFrame, rules: dict[str, Rule], sink: Callable[[DataFrame, int], None]) -> StreamingQuery:
    """Counts of several rules on each batch of a stream of scored examples, handed to ``sink``."""
    from ..measures import confusions

    return stream.writeStream.foreachBatch(lambda batch, n: sink(confusions(rules, batch).withColumn("batch", F.lit(n)), n)).start()


def index_of(relation: DataFrame, rule: Rule) -> DataFrame:
    """The static side's views as structs, for callers that keep an index."""
    return as_struct(prepare(relation, rule.score_keys()), "r", "r_id")
