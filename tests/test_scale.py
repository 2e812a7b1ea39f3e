"""Kernels against each other, sliced series against plain ones, streams against batch, the tree's bounds."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from gapline.operators import baselines, gaps, groups, labels, rules, synth
from gapline.operators.kernels import pushed, rolled
from gapline.plans.use_case import folder
from gapline.streaming import live

STEP = 60_000_000


def timed(spark, spans):
    return spark.createDataFrame([("x", i, a * STEP, b * STEP) for i, (a, b) in enumerate(spans)], "sensor string, seq bigint, start_us bigint, finish_us bigint")


def test_matrices_equal_rings():
    rnd = np.random.default_rng(5)
    for _ in range(80):
        g = rnd.integers(-4, 9, rnd.integers(1, 40))
        size, first = int(rnd.integers(2, 20)), int(rnd.integers(0, len(g)))
        for a, b in zip(rolled(g, first, size), pushed(g, first, size), strict=True):
            assert a.tolist() == b.tolist()


@pytest.mark.parametrize("policy", ["clamp", "drop", "merge"])
def test_slices_give_the_same_gaps(spark, policy):
    rnd = np.random.default_rng(2)
    starts = np.cumsum(rnd.integers(0, 30, 60))
    e = timed(spark, [(int(a), int(a + rnd.integers(0, 80))) for a in starts])
    plain = gaps.events_to_gaps(e, policy).orderBy("pos").collect()
    for minutes in (7, 100, 10_000):
        assert gaps.events_to_gaps(e, policy, slice_us=minutes * STEP).orderBy("pos").collect() == plain


def test_slices_refuse_overlaps_and_empty_times(spark):
    with pytest.raises(Exception, match="overlap"):
        gaps.events_to_gaps(timed(spark, [(0, 500), (5, 6), (400, 401)]), slice_us=100 * STEP).collect()
    with pytest.raises(Exception, match="overlap"):
        gaps.events_to_gaps(timed(spark, [(0, 1)]).withColumn("start_us", F.lit(None).cast("bigint")), slice_us=STEP).collect()
    with pytest.raises(ValueError):
        gaps.events_to_gaps(timed(spark, [(0, 1)]), "none", slice_us=STEP)
    assert gaps.events_to_gaps(timed(spark, [(0, 1)]).where("false"), slice_us=STEP).count() == 0


def test_slices_give_the_same_groups_and_rules(spark):
    rnd = np.random.default_rng(3)
    e = timed(spark, [(int(a), int(a)) for a in np.cumsum(rnd.integers(1, 40, 80))])
    by = labels.simple(gaps.events_to_gaps(e), 8)
    want = groups.assign_groups(e, by).select("seq", "group_id").orderBy("seq").collect()
    assert groups.assign_groups(e, by, 90 * STEP).select("seq", "group_id").orderBy("seq").collect() == want
    g = gaps.events_to_gaps(e)
    ruled = lambda n: rules.apply_rules(g, [rules.Rule(F.col("gap") > 30 * STEP)], lambda k: labels.simple(k, 6), n).orderBy("pos").collect()
    assert ruled(5) == ruled(10**6)


def test_stream_labels_and_groups_equal_batch(spark, tmp_path):
    rnd = np.random.default_rng(4)
    at = np.cumsum(rnd.integers(1, 90, 120)) * 1000
    rows = [(i, int(t), "ab"[i % 2]) for i, t in enumerate(at.tolist())]
    raw = spark.createDataFrame(rows, "event_id bigint, ms bigint, event_type string")
    raw = raw.select("event_id", F.timestamp_millis("ms").cast("timestamp_ntz").alias("ts"), F.lit(1).cast("bigint").alias("user_id"), "event_type", F.lit(0.0).alias("value"), F.lit("{}").alias("props"))
    for part in range(4):
        raw.where(f"event_id div 30 = {part}").coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
    stream = lambda: live.prepare(live.stream_events(spark, str(tmp_path / "in")), delay="1 hour")
    batch = raw.select(F.col("event_type").alias("sensor"), F.col("event_id").alias("seq"), F.unix_micros(F.col("ts").cast("timestamp")).alias("start_us")).withColumn("finish_us", F.col("start_us"))
    want = labels.ladder(gaps.events_to_gaps(batch, unit=1000), 8)
    mark = int(at.max()) * 1000 - 3_600_000_000
    rows = lambda df, *names: sorted(tuple(r) for r in df.select(*names).collect())
    before = batch.where(F.col("start_us") <= mark)
    labelled = labels.ladder(gaps.events_to_gaps(before, unit=1000), 8)
    got = rows(live.replay(spark, live.labels(stream(), 8), "scale_labels", folder(spark)), "sensor", "pos", "gap", "label")
    assert got == rows(labelled, "sensor", "pos", "gap", "label") and len(got) > 20
    assert set(got) <= set(rows(want, "sensor", "pos", "gap", "label"))
    closed = groups.group_facts(groups.assign_groups(before, labelled)).where("not open")
    seen = live.replay(spark, live.groups(stream(), 8), "scale_groups", folder(spark))
    assert rows(seen, "sensor", "group_id", "size", "moving_us") == rows(closed, "sensor", "group_id", "size", "moving_us")


def test_state_folds_as_batch_does(spark):
    g = synth.synth(spark, 300)
    values = [r["gap"] for r in g.orderBy("pos").collect()]
    state, out, at = (None, 0, None), [], 0
    for gap in [0, *values]:
        at += gap
        state, row = live.step(state, at, 16, [16, 8, 4, 2], 1)
        if row:
            out.append(row[3])
    assert out == [r["label"] for r in labels.ladder(g, 16).orderBy("pos").collect()]


def test_tree_keeps_its_height_and_weight():
    tree, rnd = baselines.ClusterTree(50, height=4), np.random.default_rng(1)
    for i, x in enumerate(rnd.normal(0, 1, 3000), 1):
        tree.push(float(x), i)

    def levels(node):
        return 1 if node.rows is not None else 1 + max(levels(c) for c in node.child)

    assert levels(tree.root) <= 4
    kept = tree._aged(tree.pool[: tree.used])[:, 0].sum()
    assert kept == pytest.approx(1 / (1 - 2.0**-tree.decay), rel=0.2)
    for i in range(3001, 60_000, 1000):
        tree.push(5.0, i)
    assert not np.isnan(tree.bar("lloyd"))


def test_macro_steps_agree_on_parted_centres():
    c, w = np.array([1.0, 2.0, 10.0, 11.0]), np.array([5.0, 1.0, 2.0, 2.0])
    assert 2 < baselines.macro_bar(c, w, "lloyd") < 10 and 2 < baselines.macro_bar(c, w, "exact") < 10
