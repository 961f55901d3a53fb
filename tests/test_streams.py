"""Streaming operators against their batch meaning."""

from datetime import datetime, timedelta

import pytest
from pyspark.sql import functions as F

from matchrules.formula import Atom
from matchrules.measures import confusions
from matchrules.pairs import drawn_pairs, tri_threshold
from matchrules.streaming import matching

EVENTS = [(i, f"u{i % 3}", f"2024-01-01 00:{i % 60:02d}:{(7 * i) % 60:02d}") for i in range(60)]


def run(spark, tmp_path, batches, schema, make, name, mode="append"):
    """Rows that a streaming query gives for files that come one by one."""
    for n, rows in enumerate(batches):
        spark.createDataFrame(rows, schema).coalesce(1).write.mode("append").json(str(tmp_path / "in" / f"{n}"))
    kinds = ", ".join(c for c in schema.split(", "))
    stream = spark.readStream.schema(kinds).option("maxFilesPerTrigger", 1).json(str(tmp_path / "in" / "*"))
    q = make(stream).writeStream.format("memory").queryName(name).outputMode(mode).option("checkpointLocation", str(tmp_path / "ck")).start()
    q.processAllAvailable()
    q.stop()
    return spark.table(name).collect()


def test_two_streams_meet_in_time(spark, tmp_path):
    schema = "id long, user string, ts timestamp"
    rows = [(i, u, datetime.fromisoformat(t)) for i, u, t in EVENTS]
    got = run(spark, tmp_path, [rows[:30], rows[30:]], schema, lambda s: matching.match_streams(s, s, "user", "2 minutes", "2 hours"), "met_streams")
    want = {(a, b) for a, u, s in rows for b, v, t in rows if u == v and a != b and s <= t <= s + timedelta(minutes=2)}
    assert {(r["l_id"], r["r_id"]) for r in got} == want and len(got) == len(want)


def test_repeats_are_dropped(spark, tmp_path):
    rows = [(i % 5, i % 2, datetime(2024, 1, 1) + timedelta(seconds=i)) for i in range(40)]
    got = run(spark, tmp_path, [rows[:20], rows[20:]], "l_id long, r_id long, ts timestamp", lambda s: matching.first_matches(s, "1 hour"), "first_of_each")
    assert sorted((r["l_id"], r["r_id"]) for r in got) == sorted({(a, b) for a, b, _ in rows})


@pytest.mark.parametrize("kind", ["tumbling", "sliding", "session"])
def test_windows(spark, kind):
    times = [0, 60, 400, 710, 1900, 2000, 5000]
    rows = spark.createDataFrame([(i, i, datetime(2024, 1, 1) + timedelta(seconds=s)) for i, s in enumerate(times)], "l_id long, r_id long, ts timestamp")
    found = matching.windowed_counts(rows, kind).select(F.unix_timestamp("start") - F.unix_timestamp(F.lit("2024-01-01 00:00:00")), F.unix_timestamp("end") - F.unix_timestamp(F.lit("2024-01-01 00:00:00")), "matches").collect()
    if kind == "session":
        want, start = [], 0
        for k, t in enumerate(times):
            if k + 1 == len(times) or times[k + 1] - t >= 300:
                want.append((times[start], t + 300, k + 1 - start))
                start = k + 1
    else:
        step = 600 if kind == "tumbling" else 300
        want = [(a, a + 600, n) for a in range(-600, 6000, step) if (n := sum(a <= t < a + 600 for t in times))]
    assert sorted(map(tuple, found)) == sorted(want)


def test_running_counts(spark, tmp_path):
    pytest.importorskip("google.protobuf")
    rows = [("a" if i % 3 else "b", i % 2 == 0, i % 5 < 2) for i in range(60)]
    key = "spark.sql.streaming.stateStore.providerClass"
    spark.conf.set(key, "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider")
    try:
        got = run(spark, tmp_path, [rows[:25], rows[25:]], "rule string, hit boolean, label boolean", matching.running_confusion, "running", "update")
    finally:
        spark.conf.unset(key)
    last = {r["rule"]: r for r in sorted(got, key=lambda r: r["tp"] + r["fp"] + r["fn"] + r["tn"])}
    for name in "ab":
        mine = [(h, y) for n, h, y in rows if n == name]
        assert tuple(last[name][c] for c in ("tp", "fp", "fn", "tn")) == tuple(mine.count(x) for x in ((True, True), (True, False), (False, True), (False, False)))


def test_batches_are_verified(spark, tmp_path):
    rows = [(i % 2 == 0, (37 * i) % 1001) for i in range(50)]
    spark.createDataFrame(rows, "label boolean, s__x__equal int").coalesce(1).write.json(str(tmp_path / "in"))
    stream = spark.readStream.schema("label boolean, s__x__equal int").json(str(tmp_path / "in"))
    rules, seen = {"low": Atom("x", "equal", 600), "high": Atom("x", "equal", 1600)}, []
    q = matching.verify_batches(stream, rules, lambda counts, n: seen.extend(r.asDict() | {"n": n} for r in counts.collect()))
    q.processAllAvailable()
    q.stop()
    want = {r["method"]: r.asDict() for r in confusions(rules, spark.createDataFrame(rows, "label boolean, s__x__equal int")).collect()}
    assert {s["method"]: {k: s[k] for k in ("method", "tp", "fp", "fn", "tn")} for s in seen} == want


def test_drawn_negatives_are_in_proportion(spark):
    left, right = spark.range(400), spark.range(1000, 1700)
    got = drawn_pairs(left, right, 5).collect()
    assert len({tuple(r) for r in got}) == len(got) and 1600 < len(got) < 2400
    assert sorted(map(tuple, drawn_pairs(left.repartition(3), right, 5).collect())) == sorted(map(tuple, got))


def test_threshold_of_trigrams(spark):
    rows = spark.createDataFrame([(i, w) for i, w in enumerate(["abcd", "abce", "xyz", "abcd xyz", "q"])], "id long, name string")
    assert 0 <= tri_threshold(rows, rows, 0.5) <= tri_threshold(rows, rows, 0.95) <= 1000
