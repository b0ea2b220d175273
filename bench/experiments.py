"""The experiment workloads: share of hole values kept, directory cost and build time against bits and rows, false-positive rates.

    python bench/experiments.py [SF_DIR]

Prints one JSON line per measurement.  Times are wall clock around one action of each build stage with a noop sink.
"""

import json
import sys
import time
from pathlib import Path

sys.path.insert(0, str(Path(__file__).resolve().parent.parent))

from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from rangeskip import compaction, directory, gaps, queries, scan, signatures, subranges, workload
from rangeskip.cases import CASES, start

SF_DIR = sys.argv[1] if len(sys.argv) > 1 else "/root/testdata/sf0.1"


def say(**x) -> None:
    print(json.dumps(x), flush=True)


def timed(f):
    began = time.time()
    out = f()
    return round(time.time() - began, 2), out


def build_times(spark, case: str, rows=None, ks=(4,), budgets=(16, 64, 256, 1024, None), **tags) -> None:
    """Seconds of each stage of the two-phase build."""
    c = CASES[case]
    rows = c.rows(spark, SF_DIR) if rows is None else rows
    seconds_values, values = timed(lambda: scan.stored(gaps.value_sets(rows, c.part_column(), c.value_column())))
    low, high = gaps.universe_bounds(values)
    log = workload.log(spark.read.parquet(f"{SF_DIR}/events.parquet"), high + 1, "hot")
    steps = scan.stored(workload.popularity(log, low, high))
    for k in ks:
        seconds_map, sub = timed(lambda: scan.stored(subranges.largest_gap(gaps.with_mass(values, steps), k)))  # noqa: B023
        seconds_reduce, made = timed(lambda: scan.stored(directory.disjoint(directory.raw(sub), "elementary")))  # noqa: B023
        seconds_stats, st = timed(lambda: scan.stored(compaction.stats(made, gaps.with_mass(values, steps), steps).where(F.size("active") > 0)))  # noqa: B023
        for m in budgets:
            seconds_merge, final = timed(lambda: scan.stored(compaction.directory_of(compaction.ranges_of(compaction.greedy(st, m)))))  # noqa: B023
            n = final.count()
            seconds_encode, _ = timed(lambda: scan.stored(signatures.partitions(values, final, n)))  # noqa: B023
            say(what="build", case=case, k=k, m=m or 0, n_ranges=n, value_sets=seconds_values, subranges=seconds_map, disjoint=seconds_reduce, stats=seconds_stats, merge=seconds_merge, encode=seconds_encode, **tags)


def main() -> None:
    spark = SparkSession.builder.master("local[8]").config("spark.sql.shuffle.partitions", "8").config("spark.driver.memory", "8g").config("spark.sql.session.timeZone", "UTC").config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    start(spark, SF_DIR, "eventvalue", "hot").values.count()
    for case in ("eventvalue", "orderkey"):
        for r in queries.bits_sweep(case, spark, SF_DIR).collect():
            say(what="bits", case=case, **r.asDict())
    for name in ("rows_sweep", "rows_sweep_sparse"):
        for r in queries.QUERIES[name](spark, SF_DIR).collect():
            say(what=name, **r.asDict())
    build_times(spark, "eventvalue", ks=(2, 4, 8, 16), budgets=(16, 64, 256, 1024, None))
    for tenths in (2, 5, 10):
        build_times(spark, "eventvalue", CASES["eventvalue"].rows(spark, SF_DIR).where(F.col("event_id") % 10 < tenths), budgets=(64,), tenths=tenths)
    for r in queries.method_comparison(spark, SF_DIR).collect():
        say(what="methods", **r.asDict())
    for kind, name in (("hot", "false_positive_rate_eventvalue_hot"), ("shift", "predicate_shift")):
        say(what="stability", probe=kind, **queries.QUERIES[name](spark, SF_DIR).collect()[0].asDict())


if __name__ == "__main__":
    main()
