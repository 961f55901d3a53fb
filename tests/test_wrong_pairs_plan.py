"""The joins of counterexamples_fixed send no table of records through the driver."""

import re

import __spark_entry__ as driver


def test_no_records_are_broadcast(spark, sf):
    df = driver.queries()["counterexamples_fixed"](spark, sf)
    plan = df._jdf.queryExecution().sparkPlan().toString()
    assert not re.findall(r"Broadcast\w*Join", plan) and "SortMergeJoin" in plan
