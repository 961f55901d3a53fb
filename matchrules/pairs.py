"""Labelled and candidate pairs: PAIRS has pair_id, l_id, r_id, label, and fold once assigned."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .functions.native import VIEWS
from .functions.registry import sim
from .plans.blocking import empty_pairs, value_pairs

WIDE = 4_000_000_000
#: Right records of one cell of a cross product, about.
CELL = 1024


def pair_id(left: str = "l_id", right: str = "r_id") -> F.Column:
    return (F.col(left) * WIDE + F.col(right)).alias("pair_id")


def cross(left: DataFrame, right: DataFrame, self_pairs: bool = False) -> DataFrame:
    """l_id, r_id of all pairs, or of all unordered pairs of one relation; quadratic by its nature, for small relations."""
    l, r = left.select(F.col("id").alias("l_id")), right.select(F.col("id").alias("r_id"))
    both = l.join(r, F.col("l_id") < F.col("r_id")) if self_pairs else l.crossJoin(r)
    return both.select(pair_id(), "l_id", "r_id")


def label_pairs(candidates: DataFrame, positives: DataFrame) -> DataFrame:
    """Candidates and positives together; a candidate that is a positive counts once, as one."""
    pos = positives.select("l_id", "r_id").distinct()
    neg = candidates.select("l_id", "r_id").distinct().join(pos, ["l_id", "r_id"], "left_anti")
    both = pos.withColumn("label", F.lit(True)).unionByName(neg.withColumn("label", F.lit(False)))
    return both.select(pair_id(), "l_id", "r_id", "label")


def residue_pairs(left: DataFrame, right: DataFrame, a: int, b: int, modulus: int, shift: int = 0) -> DataFrame:
    """l_id, r_id of the pairs with (a l + b r) divisible by ``modulus``, joined on the residue; r counts less ``shift``."""
    l = left.select(F.col("id").alias("l_id")).withColumn("k", F.pmod(F.col("l_id") * a, F.lit(modulus)))
    r = right.select(F.col("id").alias("r_id")).withColumn("k", F.pmod(-(F.col("r_id") - shift) * b, F.lit(modulus)))
    return l.join(r, "k").select("l_id", "r_id")


def make_negatives(left: DataFrame, right: DataFrame, positives: DataFrame, max_tri_jaccard: int = 1000, keep: float = 1.0, seed: int = 0, self_pairs: bool = False) -> DataFrame:
    """The cross product less the positives and less pairs whose records are too alike.

    A record's text is its attributes in order, joined by spaces; pairs whose trigram Jaccard is over ``max_tri_jaccard``
    thousandths are pruned, and of the rest a hash-chosen share ``keep`` stays. What is left out is found first, and each left
    record goes to each cell of right ones with what it must not meet there, so pairs that stay are neither compared nor moved."""
    attrs = [c for c in left.columns if c != "id"]
    l_sets, r_sets = (_set_ids(d, attrs) for d in (left, right))
    size = right.agg(F.greatest(F.ceil(F.count("*") / CELL), F.lit(1)).alias("cells"))
    of = lambda v: F.pmod(F.col(v), F.col("cells")).alias("cell")
    rights = r_sets.crossJoin(size).select(F.col("id").alias("r_id"), F.col("v").alias("r_v"), of("v"))
    lefts = l_sets.crossJoin(size).select(F.col("id").alias("l_id"), F.col("v").alias("l_v"), F.explode(F.sequence(F.lit(0).cast("long"), F.col("cells") - 1)).alias("cell"))
    own = positives.select("l_id", "r_id").join(rights, "r_id").groupBy("l_id", "cell").agg(F.collect_set("r_id").alias("own"))
    lefts = lefts.join(own, ["l_id", "cell"], "left")
    out = F.coalesce(F.array_contains("own", F.col("r_id")), F.lit(False))
    if max_tri_jaccard < 1000:
        alike = _alike(l_sets, r_sets, max_tri_jaccard).crossJoin(size).select("l_v", "r_v", of("r_v")).groupBy("l_v", "cell").agg(F.collect_list("r_v").alias("alike"))
        lefts = lefts.join(alike, ["l_v", "cell"], "left")
        out = out | F.coalesce(F.array_contains("alike", F.col("r_v")), F.lit(False))
    far = lefts.repartition(8 * left.sparkSession.sparkContext.defaultParallelism).join(rights, "cell").where(~out)
    if self_pairs:
        far = far.where("l_id < r_id")
    if keep < 1:
        far = far.where(F.pmod(F.xxhash64("l_id", "r_id", F.lit(seed)), F.lit(1 << 30)) < int(keep * (1 << 30)))
    return far.select(pair_id(), "l_id", "r_id", F.lit(False).alias("label"))


def _set_ids(records: DataFrame, attrs: list[str]) -> DataFrame:
    """id, g3 and v, which tells the sets of trigrams apart."""
    return _trigrams(records, attrs).select("id", "g3", F.xxhash64(F.array_sort("g3")).alias("v"))


def _alike(left: DataFrame, right: DataFrame, most: int) -> DataFrame:
    """l_v, r_v of the different sets of trigrams whose Jaccard is over ``most`` thousandths."""
    l, r = (d.groupBy("v").agg(F.first("g3").alias("s")) for d in (left, right))
    met = value_pairs(l, r, (most + 0.5) / 1000).union(empty_pairs(l, r))
    both = met.join(l.select(F.col("v").alias("l_v"), F.col("s").alias("l_g3")), "l_v").join(r.select(F.col("v").alias("r_v"), F.col("s").alias("r_g3")), "r_v")
    return both.where(_tri_score() > most).select("l_v", "r_v")


def _trigrams(records: DataFrame, attrs: list[str]) -> DataFrame:
    """id and g3: the trigrams of the attributes joined by spaces, made once a record."""
    return records.select("id", VIEWS["g3"](F.concat_ws(" ", *attrs)).alias("g3"))


def _tri_score() -> F.Column:
    return sim("jaccard_g3").column(lambda _: F.col("l_g3"), lambda _: F.col("r_g3"))


def tri_threshold(left: DataFrame, right: DataFrame, share: float, keep: float = 1.0, seed: int = 0) -> int:
    """The trigram similarity under which about ``share`` of all pairs (or of a hash-drawn share ``keep`` of them) lie: a choice
    of ``max_tri_jaccard`` by count."""
    attrs = [c for c in left.columns if c != "id"]
    l, r = (_trigrams(d, attrs).select(F.col("id").alias(f"{s}_id"), F.col("g3").alias(f"{s}_g3")) for d, s in ((left, "l"), (right, "r")))
    both = l.crossJoin(r).where(F.pmod(F.xxhash64("l_id", "r_id", F.lit(seed)), F.lit(1 << 30)) < int(keep * (1 << 30)))
    return int(both.select(F.percentile_approx(_tri_score(), F.lit(share), F.lit(1000))).first()[0] or 0)


def drawn_pairs(left: DataFrame, right: DataFrame, per_record: int, seed: int = 0) -> DataFrame:
    """l_id, r_id of about ``per_record`` hash-drawn partners of each left record: as many pairs as records, not their product.

    Right records are dealt into as many cells as there are of them, and each left record draws that many cells; so a record's
    partners differ in number, but on average there are ``per_record``."""
    cells = max(right.count(), 1)
    draws = F.explode(F.sequence(F.lit(1), F.lit(per_record))).alias("draw")
    l = left.select(F.col("id").alias("l_id"), draws).select("l_id", F.pmod(F.xxhash64("l_id", "draw", F.lit(seed)), F.lit(cells)).alias("cell"))
    r = right.select(F.col("id").alias("r_id"), F.pmod(F.xxhash64("id", F.lit(seed + 1)), F.lit(cells)).alias("cell"))
    return l.join(r, "cell").select("l_id", "r_id").distinct()


def attach(pairs: DataFrame, left: DataFrame, right: DataFrame) -> DataFrame:
    """``pairs`` with the prepared records of both sides as structs l and r."""
    from .align import as_struct

    return pairs.join(as_struct(left, "l", "l_id"), "l_id").join(as_struct(right, "r", "r_id"), "r_id")


def dataset_stats(pairs: DataFrame, left: DataFrame, right: DataFrame) -> DataFrame:
    """matches, pairs, attributes, and the mean over attributes of the pairs in which either side is null."""
    attrs = [c for c in left.columns if c != "id"]
    rows = attach(pairs, left, right)
    null = [F.count_if(F.col(f"l.{a}").isNull() | F.col(f"r.{a}").isNull()).alias(a) for a in attrs]
    counts = rows.agg(F.count_if("label").alias("matches"), F.count("*").alias("pairs"), *null)
    total = sum((F.col(a) for a in attrs), F.lit(0))
    return counts.select("matches", "pairs", F.lit(len(attrs)).alias("attributes"), (total / len(attrs)).alias("mean_nulls"))


def single_stats(gold: DataFrame, records: DataFrame) -> DataFrame:
    """dataset_stats of all unordered pairs of one relation with those of ``gold`` as matches, counted without making the pairs.

    Of n records with m of each id, n^2 less the sum of m^2, halved, are the pairs of different ids; the same over records that
    have an attribute gives the pairs in which neither side is null."""
    attrs = [c for c in records.columns if c != "id"]
    held = records.where("id IS NOT NULL").groupBy("id").agg(F.count("*").alias("m"), *[F.count(a).alias(a) for a in attrs])
    whole = lambda c: F.coalesce(F.sum(c), F.lit(0)).cast("decimal(38,0)")
    pairs_of = lambda c: ((whole(c) * whole(c) - whole(F.col(c) * F.col(c))) / 2).cast("long")
    counts = held.agg(pairs_of("m").alias("pairs"), *[pairs_of(a).alias(a) for a in attrs])
    ids = lambda s: held.select(F.col("id").alias(f"{s}_id"), F.col("m").alias(f"{s}_m"))
    met = gold.select("l_id", "r_id").distinct().join(ids("l"), "l_id").join(ids("r"), "r_id")
    matches = met.agg(F.coalesce(F.sum(F.col("l_m") * F.col("r_m")), F.lit(0)).alias("matches"))
    total = sum((F.col("pairs") - F.col(a) for a in attrs), F.lit(0))
    return matches.crossJoin(counts).select("matches", "pairs", F.lit(len(attrs)).alias("attributes"), (total / len(attrs)).alias("mean_nulls"))


def null_profile(pairs: DataFrame, left: DataFrame, right: DataFrame) -> DataFrame:
    """attr and the pairs in which either side of it is null."""
    attrs = [c for c in left.columns if c != "id"]
    rows = attach(pairs, left, right)
    counts = rows.agg(*[F.count_if(F.col(f"l.{a}").isNull() | F.col(f"r.{a}").isNull()).alias(a) for a in attrs])
    return counts.unpivot([], attrs, "attr", "nulls")
