"""Headline queries, and time per update over windows and methods, at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line.

``updates`` has, for each method and window, updates (gaps) a second and the sensors that serves at four
reads a second each; ``reads_per_second`` is the whole way from reads to labels. Slow methods run on
fewer gaps, as many as make about ``WORK`` values to scan.
"""

from __future__ import annotations

import json
import os
import time

from pyspark.sql import functions as F

from gapline.operators import baselines, gaps, labels, metrics, split, synth
from gapline.plans import registry
from gapline.session import local_session

SF_DIR, CPUS = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1"), os.environ.get("BENCH_CPUS", "8")
HEADLINE = ("ladder_labels", "simple_labels", "rule_ladder_users", "bits_to_gaps", "static_split_type", "group_facts", "queue_hourly")
WINDOWS = (8, 16, 32, 64, 128, 256, 512, 1024)
LARGE, LARGE_ROWS = 10_000, 200_000
WORK = 8_000_000
READS = 4_000_000


def methods(w: int) -> dict:
    """Labellers at one window, and the most values an update scans."""
    by = {
        "simple": (lambda g: labels.simple(g, w), 0),
        "ladder": (lambda g: labels.ladder(g, w), 0),
        "mvcd_normal": (lambda g: baselines.mean_shift(g, w, 0.01, "normal"), 0),
    }
    if w <= 256:
        by["lloyd"] = (lambda g: baselines.lloyd(g, w), 8 * w)
    if w in (64, 256, 1024):
        by["clustream"] = (lambda g: baselines.clustream(g, w), 500)
        by["clustree"] = (lambda g: baselines.clustree(g, w), 500)
    return by


def reads(spark, n: int):
    """Set reads of 64 sensors on a grid of a quarter second: of every 20 reads a vehicle covers 4, and every 200 reads 60 are empty."""
    rows = spark.range(n).select(F.format_string("s%d", F.col("id") % 64).alias("sensor"), F.expr("id div 64").alias("at"))
    return rows.where("at % 20 < 4 and at % 200 < 140")


def main() -> None:
    spark = local_session(CPUS)
    registry.QUERIES["ladder_labels"](spark, SF_DIR).write.format("noop").mode("overwrite").save()  # compiles code and starts workers
    times, updates = {}, {}
    for name in HEADLINE:
        began = time.perf_counter()
        registry.QUERIES[name](spark, SF_DIR).write.format("noop").mode("overwrite").save()
        times[name] = round(time.perf_counter() - began, 3)
    for by, table in (("type", registry.by_type(spark, SF_DIR)), ("user", registry.user_gaps(spark, SF_DIR))):
        held = table.select("sensor", "pos", "gap").persist()
        n = held.count()
        for w in WINDOWS:
            for name, (run, scanned) in methods(w).items():
                if by == "user" and (name not in ("simple", "ladder") or w > 64):  # users have fewer gaps than that
                    continue
                most = n if not scanned else min(n, WORK // scanned)
                some = held.where(F.col("pos") <= most // 5) if most < n else held
                rows = n if most == n else some.count()
                got = metrics.throughput(run(some), rows)
                updates[f"{by}_{name}_w{w}"] = {"per_second": round(got["per_second"]), "sensors": round(got["sensors"])}
        held.unpersist()
    big = synth.synth(spark, LARGE_ROWS).select("sensor", "pos", "gap")
    for name, run in (("simple", lambda g: split.sliding_split(g, LARGE, "kernel", 25_000)), ("ladder", lambda g: labels.ladder(g, LARGE, chunk=25_000))):
        got = metrics.throughput(run(big), LARGE_ROWS)
        updates[f"synth_{name}_w{LARGE}"] = {"per_second": round(got["per_second"]), "sensors": round(got["sensors"])}
    ones = reads(spark, READS)
    way = labels.ladder(gaps.events_to_gaps(gaps.reads_to_events(ones), slice_us=1 << 17), 64)
    got = metrics.throughput(way, READS)
    out = {"metric": "headline_seconds", "value": round(sum(times.values()), 3), "unit": "sec", "queries": times, "updates": updates}
    out |= {"reads_per_second": round(got["per_second"]), "reads_sensors": round(got["sensors"]), "sf": os.path.basename(SF_DIR).removeprefix("sf")}
    print(json.dumps(out))


if __name__ == "__main__":
    main()
