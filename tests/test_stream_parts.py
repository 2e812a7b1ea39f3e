"""Streams that meet by parts of time, labels that go on over batches, results that lie outside the driver."""

import numpy as np
from pyspark.sql import functions as F

from gapline.operators import gaps, labels
from gapline.plans.use_case import folder
from gapline.streaming import live


def replayable(spark, path, at, kinds="ab", files=4):
    rows = [(i, int(t), kinds[i % len(kinds)]) for i, t in enumerate(at.tolist())]
    raw = spark.createDataFrame(rows, "event_id bigint, us bigint, event_type string")
    raw = raw.select("event_id", F.timestamp_micros("us").cast("timestamp_ntz").alias("ts"), F.lit(1).cast("bigint").alias("user_id"), "event_type", F.lit(0.0).alias("value"), F.lit("{}").alias("props"))
    for part in range(files):
        raw.where(f"event_id % {files} = {part}" if files == 1 else f"event_id div {len(rows) // files + 1} = {part}").coalesce(1).write.mode("append").parquet(path)
    return rows


def test_pairs_meet_once_by_parts_of_time(spark, tmp_path):
    span = 10 * 60_000_000
    at = np.sort(np.concatenate([np.random.default_rng(3).integers(0, 40 * span, 60), np.arange(0, 8 * span, span // 2)]))
    rows = replayable(spark, str(tmp_path / "in"), at + 10**15, files=1)  # an event at 1970 itself is late from the start
    e = live.stream_events(spark, str(tmp_path / "in"))
    a, b = (live.prepare(e.where(F.col("event_type") == t)) for t in "ab")
    met = live.together(a, b)
    got = sorted((r["a_seq"], r["b_seq"]) for r in live.replay(spark, met, "parts_pairs", folder(spark)).collect())
    want = sorted((i, j) for i, s, k in rows for j, t, m in rows if k == "a" and m == "b" and abs(s - t) <= span)
    assert got == want and len(got) > 40
    keys = met._jdf.queryExecution().analyzed().toString()
    assert "part" in keys  # not by the pair of sensors alone, whose events would all meet


def test_labels_go_on_over_batches_and_lie_in_files(spark, tmp_path):
    rnd = np.random.default_rng(9)
    at = np.cumsum(rnd.integers(0, 90, 200)) * 60_000_000
    rows = replayable(spark, str(tmp_path / "in"), at)
    stream = live.prepare(live.stream_events(spark, str(tmp_path / "in")), delay="0 seconds")
    e = spark.createDataFrame([(k, i, t, t) for i, t, k in rows], "sensor string, seq bigint, start_us bigint, finish_us bigint")
    names = ["sensor", "pos", "gap", "at_us", "label", "votes_s", "votes_n"]
    g = gaps.events_to_gaps(e, unit=1000)
    want = sorted(tuple(r) for r in labels.ladder(g, 8).join(g.select("sensor", "pos", "at_us"), ["sensor", "pos"]).select(names).collect())
    for k in (3, 100_000):
        got = live.replay(spark, live.labels(stream, 8, rows=k), f"parts_labels_{k}", folder(spark))
        assert sorted(tuple(r) for r in got.select(names).collect()) == want
        assert got.inputFiles()
