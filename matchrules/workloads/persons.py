"""A handful of invented persons, in the shape of the published worked examples, and rules by hand for them."""

from __future__ import annotations

from pyspark.sql import SparkSession

from ..align import Alignment
from ..formula import And, Atom, Guard, Or, Rule
from .base import Workload

ATTRS = ("name", "address", "email", "nation", "gender")
LEFT = (
    (1, "Marguerite Aldane-Voss", "12 Quay Lane", "m.aldane@post.example", "Norland", "F"),
    (2, "M. Aldane-Voss", "12 Quay Ln", "m.aldane@post.example", None, "F"),
    (3, "Stephen Harrow", "4 Mill Road", None, "Sudland", "M"),
    (4, "Tom Weller", "9 Elm Street", None, "Norland", "M"),
)
RIGHT = (
    (101, "Marguerite Aldane-Voss", "12 Quay Lane", "m.aldane@post.example", "Norland", "F"),
    (102, "T. Weller", "9 Elm St", None, "Norland", "M"),
    (103, "Stehpen Harrow", "4 Mill Rd", "harrow@post.example", "Sudland", None),
)
PAIRS = ((1, 101, True), (4, 102, True), (2, 101, True), (1, 102, False), (4, 101, False))


def build(spark: SparkSession, sf_dir: str = "") -> Workload:
    schema = "id long, " + ", ".join(f"{a} string" for a in ATTRS)
    left, right = spark.createDataFrame(LEFT, schema), spark.createDataFrame(RIGHT, schema)
    rows = [(a * 4_000_000_000 + b, a, b, y, 0) for a, b, y in PAIRS]
    pairs = spark.createDataFrame(rows, "pair_id long, l_id long, r_id long, label boolean, fold int")
    return Workload("persons", pairs, left, right, Alignment(ATTRS), (("name", "nation"),))


def hand_rules() -> dict[str, Rule]:
    """A conjunctive rule of low recall, the union of two, and one that branches on a present e-mail address."""
    name, address = Atom("name", "levenshtein", 1600), Atom("address", "jaccard_g2", 1600)
    nation, gender = Atom("nation", "equal", 1000), Atom("gender", "equal", 1000)
    first = And((name, address, nation, gender))
    second = And((Atom("name", "jaccard_g2", 800), Atom("email", "equal", 1000)))
    return {"conjunctive": first, "disjunctive": Or((first, second)), "guarded": Guard("email", second, And((Atom("name", "jaccard_g2", 800), address, nation)))}
