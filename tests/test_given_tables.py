"""Queries that worked on literals: they read a given table, and agree with their SQL on it."""

import duckdb
import pytest

import __spark_entry__ as driver
from matchrules.search.exact import separating_threshold
from matchrules.search.grammar import dnf_space_size


@pytest.mark.parametrize("name", ["worked_example", "space_and_thresholds"])
def test_literal_jobs_read_parts(spark, tmp_path, name):
    results = {}
    for sf, least in (("/root/testdata/sf0.001", 0), ("/root/testdata/sf0.01", 1)):
        con = duckdb.connect()
        con.sql(f"CREATE VIEW part AS SELECT * FROM '{sf}/part.parquet'")
        got = driver.queries()[name](spark, sf).toPandas()
        con.register("got", got)
        columns = ", ".join(got.columns)
        con.sql(f"CREATE TABLE want AS SELECT {columns} FROM ({driver.oracle_sql()[name]})")
        assert con.sql("SELECT count(*) FROM (SELECT * FROM got EXCEPT ALL SELECT * FROM want)").fetchall() == [(0,)]
        assert len(got) == con.sql("SELECT count(*) FROM want").fetchall()[0][0] > 1
        assert [str(t) for t in got.dtypes] == [str(t) for t in con.sql("SELECT * FROM want").df().dtypes] or got.isna().any().any()
        results[least] = con.sql("SELECT * FROM got ORDER BY ALL").fetchall()
    assert results[0] != results[1]


def test_fixed_edge_cases():
    cases = [([1000, 478], [], 478), ([0], [], None), ([], [300], 1300), ([], [1000], None), ([500], [500], None), ([600], [599], 1199)]
    assert [separating_threshold(a, b) for a, b, _ in cases] == [c for _, _, c in cases]
    assert [dnf_space_size(n) for n in range(1, 6)] == [3, 15, 255, 65535, 4294967295]
