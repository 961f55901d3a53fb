"""Applying a rule to whole relations: on all pairs, by equal keys, in buckets, by a lossless join, or in a length range."""

from __future__ import annotations

import math

from pyspark import StorageLevel
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..align import as_struct, pair_score, prepare
from ..formula import Rule, ordered, simplify
from ..functions.registry import cost, sim
from ..plans import blocking
from ..plans.blocking import Block

#: The right relation (its texts and prepared sets) is broadcast in an all-pairs match only if it takes no more bytes than this.
BROADCAST_BYTES = 64_000_000
#: Candidates that one task tries a rule on, where they lie in fewer tasks than there are cores for them.
TASK_PAIRS = 500


def _ready(rule: Rule) -> Rule:
    return ordered(simplify(rule), cost)


def _sides(left: DataFrame, right: DataFrame, rule: Rule, blocks: list[Block] = []) -> tuple[DataFrame, DataFrame]:  # noqa: B006
    keys = [*rule.score_keys(), *[(b.attr, b.fn) for b in blocks]]
    return prepare(left, keys), prepare(right, keys)


def _holds(rule: Rule) -> F.Column:
    return rule.column(pair_score)


def staged_filter(rows: DataFrame, rule: Rule) -> DataFrame:
    """``rows`` (structs l and r) that satisfy the rule; parts that need Python run only on what native parts let through."""
    from ..formula import And

    parts = list(rule.rules) if isinstance(rule, And) else [rule]
    native = [p for p in parts if all(sim(f).native for _, f in p.score_keys())]
    for p in native:
        rows = rows.where(_holds(p))
    for p in parts:
        if p not in native:
            rows = rows.where(_holds(p))
    return rows


def _bytes(prepared: DataFrame) -> int:
    """About how many bytes the rows take: texts and array items by length, 64 for each row and 16 for each value."""
    size = F.lit(64)
    for f in prepared.schema.fields:
        c, kind = F.col(f.name), f.dataType.simpleString()
        held = F.octet_length(c) if kind == "string" else 8 * F.size(c) if kind == "array<bigint>" else F.octet_length(F.array_join(c, ",")) if kind == "array<string>" else F.lit(8)
        size = size + 16 + F.coalesce(F.greatest(held, F.lit(0)), F.lit(0))
    return int(prepared.agg(F.sum(size.cast("long"))).first()[0] or 0)


def match_all(left: DataFrame, right: DataFrame, rule: Rule, self_pairs: bool = False) -> DataFrame:
    """l_id, r_id of all pairs that the rule accepts, by comparing all pairs: the baseline, quadratic by its nature."""
    rule = _ready(rule)
    l, r = _sides(left, right, rule)
    small = _bytes(r) <= BROADCAST_BYTES
    l, r = as_struct(l, "l", "l_id"), as_struct(r, "r", "r_id")
    if small:
        r = F.broadcast(r)
    rows = l.join(r, F.col("l_id") < F.col("r_id")) if self_pairs else l.crossJoin(r)
    return staged_filter(rows, rule).select("l_id", "r_id")


def match_candidates(candidates: DataFrame, left: DataFrame, right: DataFrame, rule: Rule, copied: bool = False) -> DataFrame:
    """The candidates that the rule accepts; ``left`` and ``right`` are prepared for it, and ``copied`` to where these lie if asked for."""
    l, r = as_struct(left, "l", "l_id"), as_struct(right, "r", "r_id")
    rows = candidates.join(F.broadcast(l) if copied else l, "l_id").join(F.broadcast(r) if copied else r, "r_id")
    return staged_filter(rows, rule).select("l_id", "r_id")


def _by_blocks(left: DataFrame, right: DataFrame, rule: Rule, how: str, perms: int, self_pairs: bool) -> tuple[DataFrame, DataFrame, DataFrame]:
    blocks = blocking.plan(rule)
    if not blocks:
        raise ValueError("no part of the rule can be hashed; use match_all, or learn with a blockable grammar")
    l, r = _sides(left, right, rule, blocks)
    found = []
    for b in blocks:
        if b.fn == "equal":
            found.append(blocking.equal_candidates(l, r, b, self_pairs))
        elif how == "prefix":
            found.append(blocking.prefix_candidates(l, r, b, self_pairs))
        else:
            found.append(blocking.bucket_candidates(l, r, b, perms, self_pairs))
    out = found[0]
    for f in found[1:]:
        out = out.unionByName(f)
    return (out.distinct() if len(found) > 1 else out), l, r


def candidates(left: DataFrame, right: DataFrame, rule: Rule, how: str = "buckets", perms: int = 128, self_pairs: bool = False) -> DataFrame:
    """The pairs that a blocked match compares."""
    return _by_blocks(left, right, _ready(rule), how, perms, self_pairs)[0]


def _blocked(left: DataFrame, right: DataFrame, rule: Rule, how: str, perms: int, self_pairs: bool) -> DataFrame:
    rule = _ready(rule)
    found, l, r = _by_blocks(left, right, rule, how, perms, self_pairs)
    return match_candidates(found, l, r, rule)


def _values(records: DataFrame, rule: Rule) -> DataFrame:
    """Once for each different set of values that the rule reads: these, id (the least of the records that have them) and n (how many have)."""
    return records.groupBy(*sorted({a for a, _ in rule.score_keys()})).agg(F.min("id").alias("id"), F.count("*").alias("n"))


def _holders(records: DataFrame, values: DataFrame, rule: Rule, side: str) -> DataFrame:
    """``<side>_id`` of the values that each record has, and its own id."""
    attrs = sorted({a for a, _ in rule.score_keys()})
    v = values.select(F.col("id").alias(f"{side}_id"), *[F.col(a).alias(f"v_{a}") for a in attrs])
    same = [F.col(a).eqNullSafe(F.col(f"v_{a}")) for a in attrs]
    return records.select(F.col("id").alias(f"{side}_own"), *attrs).join(v, same).select(f"{side}_id", f"{side}_own")


def _by_values(left: DataFrame, right: DataFrame, rule: Rule, how: str, perms: int, self_pairs: bool) -> DataFrame:
    """What records share is matched once: the rule is tried on different values, and the pairs of these become pairs of records."""
    rule = _ready(rule)
    if self_pairs or not rule.score_keys() or left.isStreaming or right.isStreaming:
        return _blocked(left, right, rule, how, perms, self_pairs)
    l, r = _values(left, rule), _values(right, rule)
    met = _blocked(l.drop("n"), r.drop("n"), rule, how, perms, False)
    holders = [_holders(d, v, rule, side).hint("merge") for d, v, side in ((left, l, "l"), (right, r, "r"))]  # as many as records: not through the driver
    return met.join(holders[0], "l_id").join(holders[1], "r_id").select(F.col("l_own").alias("l_id"), F.col("r_own").alias("r_id"))


def match_bucketed(left: DataFrame, right: DataFrame, rule: Rule, perms: int = 128, self_pairs: bool = False) -> DataFrame:
    """l_id, r_id of accepted pairs within MinHash buckets (equal keys are joined exactly); may miss pairs near the threshold."""
    return _by_values(left, right, rule, "buckets", perms, self_pairs)


def match_lossless(left: DataFrame, right: DataFrame, rule: Rule, self_pairs: bool = False) -> DataFrame:
    """As match_bucketed, by a prefix-filtered set join that misses nothing."""
    return _by_values(left, right, rule, "prefix", 0, self_pairs)


def bucket_recall(left: DataFrame, right: DataFrame, rule: Rule, perms: int = 128) -> DataFrame:
    """both, only_a, only_b and recall as compare_matches gives them of match_lossless and match_bucketed, counted without their
    pairs of records: pairs of different values are compared, each for as many pairs of records as have them."""
    rule = _ready(rule)
    l, r = _values(left, rule), _values(right, rule)
    ways = [_blocked(l.drop("n"), r.drop("n"), rule, how, perms, False).withColumn(side, F.lit(True)) for side, how in (("a", "prefix"), ("b", "buckets"))]
    met = ways[0].join(ways[1], ["l_id", "r_id"], "full_outer")
    counted = met.join(l.select(F.col("id").alias("l_id"), F.col("n").alias("l_n")), "l_id").join(r.select(F.col("id").alias("r_id"), F.col("n").alias("r_n")), "r_id")
    n = F.col("l_n") * F.col("r_n")
    total = lambda held: F.coalesce(F.sum(F.when(held, n)), F.lit(0))
    c = counted.agg(total(F.col("a") & F.col("b")).alias("both"), total(F.col("a") & F.col("b").isNull()).alias("only_a"), total(F.col("b") & F.col("a").isNull()).alias("only_b"))
    return _with_recall(c)


def way_counts(left: DataFrame, right: DataFrame, rule: Rule, how: str, perms: int = 128) -> tuple[int, int]:
    """Pairs of records that a blocked match compares, and that it accepts, counted without making them: pairs of different values
    are compared, each for as many pairs of records as have them."""
    rule = _ready(rule)
    attrs = sorted({a for a, _ in rule.score_keys()})
    key = F.xxhash64(F.to_json(F.struct(*attrs))).alias("id")  # ids need not tell records apart
    l, r = (d.where("id IS NOT NULL").groupBy(*attrs).agg(F.count("*").alias("n")).select(key, *attrs, "n") for d in (left, right))
    found, l_ready, r_ready = _by_blocks(l.drop("n"), r.drop("n"), rule, how, perms, False)
    found = found.persist(StorageLevel.DISK_ONLY)
    held = [d.select(F.col("id").alias(f"{s}_id"), F.col("n").alias(f"{s}_n")) for d, s in ((l, "l"), (r, "r"))]

    def total(pairs: DataFrame) -> int:
        return int(pairs.join(held[0], "l_id").join(held[1], "r_id").agg(F.sum(F.col("l_n") * F.col("r_n"))).first()[0] or 0)

    # a few candidates of long texts take one task hours: they are dealt out by number, not by bytes
    tasks = min(math.ceil(found.count() / TASK_PAIRS), 8 * left.sparkSession.sparkContext.defaultParallelism)
    dealt = found.repartition(tasks) if tasks > found.rdd.getNumPartitions() else found
    out = total(found), total(match_candidates(dealt, l_ready, r_ready, rule, copied=_bytes(l_ready) + _bytes(r_ready) <= BROADCAST_BYTES))
    found.unpersist()
    return out


def match_equi(left: DataFrame, right: DataFrame, rule: Rule, self_pairs: bool = False) -> DataFrame:
    """Accepted pairs of a rule that needs some attribute to be equal: an equi-join and a filter."""
    rule = _ready(rule)
    blocks = blocking.plan(rule) or []
    if not blocks or any(b.fn != "equal" for b in blocks):
        raise ValueError("the rule holds without equal values")
    return match_bucketed(left, right, rule, self_pairs=self_pairs)


def match_range(left: DataFrame, right: DataFrame, rule: Rule, attr: str, reach: int) -> DataFrame:
    """Accepted pairs whose values of ``attr`` differ in length by at most ``reach``: cells of that width, each with its neighbours."""
    rule = _ready(rule)
    l, r = prepare(left, rule.score_keys(), [attr]), prepare(right, rule.score_keys(), [attr])
    size = F.length(attr)
    cell = F.floor(size / (reach + 1)).cast("int")
    a = l.where(F.col(attr).isNotNull()).select(F.col("id").alias("l_id"), size.alias("l_n"), F.explode(F.array(cell - 1, cell, cell + 1)).alias("cell"))
    b = r.where(F.col(attr).isNotNull()).select(F.col("id").alias("r_id"), size.alias("r_n"), cell.alias("cell"))
    return match_candidates(a.join(b, "cell").where(F.abs(F.col("l_n") - F.col("r_n")) <= reach).select("l_id", "r_id"), l, r, rule)


def best_per_record(matches: DataFrame, score: str = "score") -> DataFrame:
    """For each left record its match of highest score, ties to the smaller right id."""
    first = Window.partitionBy("l_id").orderBy(F.desc(score), "r_id")
    return matches.withColumn("place", F.row_number().over(first)).where("place = 1").drop("place")


def top_candidates(left: DataFrame, matches: DataFrame, k: int = 3) -> DataFrame:
    """Each left record with its k best matches, joined laterally."""
    m = matches.alias("m")
    return left.select(F.col("id").alias("q_id")).alias("q").lateralJoin(m.where(F.col("m.l_id") == F.col("q.q_id").outer()).orderBy(F.desc("score"), "r_id").limit(k)).select("l_id", "r_id", "score")


def compare_matches(a: DataFrame, b: DataFrame) -> DataFrame:
    """both, only_a, only_b, and the share of a's matches that b keeps."""
    x, y = a.select("l_id", "r_id", F.lit(True).alias("a")), b.select("l_id", "r_id", F.lit(True).alias("b"))
    c = x.join(y, ["l_id", "r_id"], "full_outer").agg(
        F.count_if(F.col("a") & F.col("b")).alias("both"), F.count_if(F.col("a") & F.col("b").isNull()).alias("only_a"), F.count_if(F.col("b") & F.col("a").isNull()).alias("only_b")
    )
    return _with_recall(c)


def _with_recall(c: DataFrame) -> DataFrame:
    return c.select("*", F.coalesce(F.try_divide(F.col("both"), F.col("both") + F.col("only_a")), F.lit(1.0)).alias("recall"))


def common_matches(a: DataFrame, b: DataFrame) -> DataFrame:
    return a.select("l_id", "r_id").intersect(b.select("l_id", "r_id"))


def extra_matches(a: DataFrame, b: DataFrame) -> DataFrame:
    return a.select("l_id", "r_id").exceptAll(b.select("l_id", "r_id"))


def unmatched(left: DataFrame, matches: DataFrame) -> DataFrame:
    return left.join(matches.select(F.col("l_id").alias("id")), "id", "left_anti")


def matched(left: DataFrame, matches: DataFrame) -> DataFrame:
    return left.join(matches.select(F.col("l_id").alias("id")), "id", "left_semi")


def counterexamples(scores: DataFrame, rule: Rule) -> DataFrame:
    """pair_id and label of all examples that the rule gets wrong."""
    return scores.where(rule.column() != F.col("label")).select("pair_id", "label")


def match_near_in_time(left: DataFrame, right: DataFrame, on: str, ts: str, seconds: int) -> DataFrame:
    """l_id, r_id of rows equal in ``on`` and at most ``seconds`` apart: cells of time, each with its neighbours."""
    cell = F.floor(F.unix_timestamp(ts) / seconds).cast("long")
    a = left.select(F.col("id").alias("l_id"), F.col(on).alias("k"), F.col(ts).alias("l_ts"), F.explode(F.array(cell - 1, cell, cell + 1)).alias("cell"))
    b = right.select(F.col("id").alias("r_id"), F.col(on).alias("k"), F.col(ts).alias("r_ts"), cell.alias("cell"))
    gap = F.abs(F.timestamp_diff("MICROSECOND", F.col("l_ts"), F.col("r_ts"))) / 1_000_000
    return a.join(b, ["k", "cell"]).where((F.col("l_id") < F.col("r_id")) & (gap <= seconds)).select("l_id", "r_id")
