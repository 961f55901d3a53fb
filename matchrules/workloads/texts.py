"""Workloads of one relation: documents by their lines, and web pages by title and address.

What counts as a match is the similarity of the whole text, found exactly by an inverted index of word shingles; the rules
never see that text. So their F measures agreement with whole-text similarity, not truth.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .. import folds, pairs
from ..align import Alignment
from .base import Workload, table

DOCUMENT_ATTRS = ("lang", "source", "n", "l1", "l2", "l3", "ll", "mail", "num")
PAGE_ATTRS = ("title", "host", "path", "tail")
DOCUMENT_TEMPLATE = (("l1", "lang"), ("ll", "n"))
PAGE_TEMPLATE = (("title", "host"), ("title", "path"))


def word_runs(text: Column, words: int) -> Column:
    """All runs of ``words`` words of the lower-cased text, in order."""
    split = F.filter(F.split(F.lower(text), r"\s+"), lambda w: w != "")
    run = split  # shifted copies are zipped, so that no word list is made anew for each place
    for k in range(1, words):
        run = F.zip_with(run, F.slice(split, k + 1, 1 << 30), lambda x, y: F.concat(x, F.lit(" "), y))
    return F.filter(run, lambda x: x.isNotNull())


def shingle_pairs(texts: DataFrame, like: float = 0.5, words: int = 3) -> DataFrame:
    """l_id < r_id of all pairs whose shingle sets have Jaccard ``like`` or more: an exact prefix-filtered set join.

    Shingles that one text alone has can't be shared, and a text with too few others has no partner; this leaves few texts.
    Shingles are ordered by how many texts hold them; two such sets share one within the rarest part of each, so only those
    are joined on. The overlap itself is counted on whole sets, which are made anew for the texts that meet."""

    def sets(of: DataFrame) -> DataFrame:
        shingled = of.select("id", F.array_distinct(F.transform(word_runs(F.col("text"), words), lambda x: F.xxhash64(x))).alias("s"))
        return shingled.where(F.size("s") > 0)

    cells = sets(texts).select("id", F.size("s").alias("n"), F.explode("s").alias("x"))
    counts = cells.groupBy("x").agg(F.count("*").alias("df")).where("df > 1")
    ranked = cells.join(counts, "x").groupBy("id", "n").agg(F.array_sort(F.collect_list(F.struct("df", "x"))).alias("e"))
    reach = F.size("e") - F.ceil(F.col("n") * like - 1e-9).cast("int") + 1
    prefix = ranked.where(reach > 0).select("id", "n", F.explode(F.slice("e", 1, reach)).alias("e")).select("id", "n", "e.x")
    a, b = prefix.select(F.col("id").alias("l_id"), F.col("n").alias("n_l"), "x"), prefix.select(F.col("id").alias("r_id"), F.col("n").alias("n_r"), "x")
    met = a.join(b, "x").where((F.col("l_id") < F.col("r_id")) & (F.least("n_l", "n_r") >= like * F.greatest("n_l", "n_r"))).select("l_id", "r_id").distinct()
    held = ranked.where(reach > 0).select("id")  # the only texts that can meet
    whole = sets(texts.join(held, "id", "left_semi"))
    full = met.join(whole.select(F.col("id").alias("l_id"), F.col("s").alias("sl")), "l_id").join(whole.select(F.col("id").alias("r_id"), F.col("s").alias("sr")), "r_id")
    both = F.size(F.array_intersect("sl", "sr"))
    return full.where(both >= like * (F.size("sl") + F.size("sr") - both)).select("l_id", "r_id")


def document_records(docs: DataFrame) -> DataFrame:
    lines = F.split("text", "\n")
    line = lambda i: F.nullif(F.get(lines, F.lit(i)), F.lit(""))
    last = F.when(F.size(lines) > 3, F.nullif(F.element_at(lines, -1), F.lit("")))
    found = lambda p: F.nullif(F.regexp_extract("text", p, 0), F.lit(""))
    return docs.where(F.col("text").isNotNull()).select(
        F.col("doc_id").alias("id"), "lang", "source", F.col("n_chars").cast("string").alias("n"), line(0).alias("l1"), line(1).alias("l2"), line(2).alias("l3"), last.alias("ll"),
        found("[A-Za-z0-9._]+@[A-Za-z0-9.]+").alias("mail"), found("[0-9]{3,}").alias("num"),
    )


def page_records(pages: DataFrame) -> DataFrame:
    """Title, host, path and the tail after ? or # of web pages."""
    none = lambda c: F.nullif(c, F.lit(""))
    return pages.where(F.col("html").isNotNull()).select(
        F.col("page_id").alias("id"), none(F.regexp_extract("html", "(?is)<title[^>]*>(.*?)</title>", 1)).alias("title"), none(F.regexp_extract("url", "^[a-z]+://([^/?#]+)", 1)).alias("host"),
        none(F.regexp_extract("url", "^[a-z]+://[^/?#]+([^?#]*)", 1)).alias("path"), none(F.regexp_extract("url", "[?#](.*)$", 1)).alias("tail"),
    )


def page_text(html: Column) -> Column:
    bare = F.regexp_replace(html, "(?is)<(script|style)[^>]*>.*?</\\1>", " ")
    return F.trim(F.regexp_replace(F.regexp_replace(bare, "<[^>]*>", " "), r"\s+", " "))


def _single(name: str, records: DataFrame, texts: DataFrame, modulus: int, attrs: tuple[str, ...], template: tuple[tuple[str, ...], ...]) -> Workload:
    gold = shingle_pairs(texts)
    if modulus > 1:
        others = pairs.residue_pairs(records, records, 31, 17, modulus).where("l_id < r_id")
    else:
        others = pairs.cross(records, records, self_pairs=True)
    return Workload(name, folds.assign(pairs.label_pairs(others, gold), 5, "hash"), records, records, Alignment(attrs), template)


def documents(spark: SparkSession, sf_dir: str) -> Workload:
    docs = table(spark, sf_dir, "documents")
    return _single("documents", document_records(docs), docs.select(F.col("doc_id").alias("id"), "text"), 3, DOCUMENT_ATTRS, DOCUMENT_TEMPLATE)


def pages(spark: SparkSession, sf_dir: str) -> Workload:
    rows = table(spark, sf_dir, "pages")
    return _single("pages", page_records(rows), rows.select(F.col("page_id").alias("id"), page_text(F.col("html")).alias("text")), 1, PAGE_ATTRS, PAGE_TEMPLATE)
