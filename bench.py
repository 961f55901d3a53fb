"""Times the headline queries and prints one JSON line.

Reads $BENCH_SF_DIR (default /root/testdata/sf0.1) on local[$BENCH_CPUS]; the application queries follow the published sizes
(600 x 600 keys, three rules, all pairs and buckets)."""

from __future__ import annotations

import json
import os
import time

from pyspark.sql import SparkSession

from matchrules import experiments, queries
from matchrules.operators import apply

SF_DIR = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", str(os.cpu_count() or 8))


def main() -> None:
    spark = (
        SparkSession.builder.master(f"local[{CPUS}]").appName("bench").config("spark.sql.shuffle.partitions", str(2 * int(CPUS))).config("spark.driver.memory", "12g")
        .config("spark.ui.enabled", "false").config("spark.sql.session.timeZone", "UTC").config("spark.ui.showConsoleProgress", "false").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    times: dict[str, float] = {}
    notes: dict[str, float] = {}

    def timed(name: str, work) -> object:
        began = time.perf_counter()
        out = work()
        times[name] = round(time.perf_counter() - began, 3)
        return out

    noop = lambda df: df.write.format("noop").mode("overwrite").save()
    spark.range(1000).selectExpr("sum(id)").collect()  # start-up isn't part of any query
    for workload in ("documents", "parts"):
        for n in (600, 900):
            left, right = (x.persist() for x in experiments.apply_sides(spark, SF_DIR, workload, n))
            left.count(), right.count()
            for k, rule in enumerate(experiments.APPLY_RULES[workload], 1):
                every = timed(f"apply_{workload}_{n}_rule{k}_all", lambda r=rule: apply.match_all(left, right, r).count())
                kept = timed(f"apply_{workload}_{n}_rule{k}_buckets", lambda r=rule: apply.match_bucketed(left, right, r).count())
                notes[f"recall_{workload}_{n}_rule{k}"] = round(kept / every, 4) if every else 1.0
    # the whole relations, where all pairs would be far more
    rule = queries.ALL_PAIRS
    left, right = (x.persist() for x in queries._sides(spark, SF_DIR))
    for way, match in (("buckets", apply.match_bucketed), ("lossless", apply.match_lossless)):
        notes[f"matches_parts_whole_{way}"] = timed(f"apply_parts_whole_{way}", lambda m=match: m(left, right, rule).count())
    for name in ("pairs_part_stats", "rule_confusion_guarded", "fold_metrics", "match_lossless", "match_equi_key", "gold_documents", "events_near_in_time"):
        timed(name, lambda n=name: noop(queries.queries()[n](spark, SF_DIR)))
    small = os.path.join(os.path.dirname(SF_DIR.rstrip("/")), "sf0.01")  # learning runs at the published number of pairs
    timed("learn_search", lambda: noop(queries.learn_search(spark, small)))
    timed("baseline_trees", lambda: noop(queries.baseline_trees(spark, small)))
    print(json.dumps({"metric": "total seconds of the headline queries", "value": round(sum(times.values()), 3), "unit": "sec", "queries": times, "sf": SF_DIR.rstrip("/").rsplit("sf", 1)[-1], "notes": notes}))
    spark.stop()


if __name__ == "__main__":
    main()
