"""The SQL surface: rules and similarity functions by name, for use in Spark SQL."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import BooleanType

from .formula import Atom, Guard, from_json
from .functions import alignment


@F.udtf(returnType="place int, attr string, fn string, threshold double")
class ExplainRule:
    """One row for each atom (and guard) of a rule given as JSON."""

    def eval(self, text: str):
        place = 0
        for node in from_json(text).walk():
            if isinstance(node, Atom):
                yield place, node.attr, node.fn, node.theta2 / 2000
                place += 1
            elif isinstance(node, Guard):
                yield place, node.attr, "no_nulls", 1.0
                place += 1


def register(spark: SparkSession) -> list[str]:
    """Registers sim_<name> for the Python functions, match_rule(json, scores) and explain_rule(json); returns the names."""
    names = []
    for name in alignment.KERNELS:

        def run(a: pd.Series, b: pd.Series, n: str = name) -> pd.Series:
            return alignment.score(n, a, b)

        spark.udf.register(f"sim_{name}", _typed(run))
        names.append(f"sim_{name}")

    @F.pandas_udf(BooleanType())
    def match_rule(text: pd.Series, scores: pd.Series) -> pd.Series:
        out = np.zeros(len(text), bool)
        for t, at in text.groupby(text).indices.items():  # each rule is read once and worked out on all its rows
            rule = from_json(t)
            held = [dict(s) if s is not None else {} for s in scores.iloc[at]]
            got = {k: np.array([h.get("__".join(k), 0) or 0 for h in held]) for k in rule.score_keys()}
            out[at] = rule.mask(got) if got else rule.mask({("", ""): np.zeros(len(at))})
        return pd.Series(out)

    spark.udf.register("match_rule", match_rule)
    spark.udtf.register("explain_rule", ExplainRule)
    return [*names, "match_rule", "explain_rule"]


def _typed(run):
    @F.pandas_udf("short")
    def scored(a: pd.Series, b: pd.Series) -> pd.Series:
        return run(a, b)

    return scored
