"""Micro-cluster methods at many horizons from one pass, macro steps many at a time, deferred labels by the kernel."""

import math

import numpy as np
import pytest
from pyspark.sql import functions as F

from gapline.functions.arrays import best_cut, label
from gapline.operators import baselines, labels, metrics, split, synth

rnd = np.random.default_rng(5)


@pytest.mark.parametrize("macro", ["lloyd", "exact"])
def test_macro_steps_of_rows(macro):
    width = 9
    c, w = np.sort(rnd.integers(0, 12, (200, width)).astype(float), axis=1), rnd.random((200, width)) * (rnd.random((200, width)) < 0.7)
    bars, steps = baselines.macro_rows(c, w, macro)
    for i in range(len(c)):
        keep = w[i] > 0
        assert (bars[i], steps[i]) == baselines.macro_step(c[i][keep], w[i][keep], macro) or not keep.any() and bars[i] == math.inf


@pytest.mark.parametrize("make", [lambda: baselines.MicroClusters(20, 7), lambda: baselines.ClusterTree(3), lambda: baselines.ClusterTree(50, 3)])
@pytest.mark.parametrize("most", [1, 40, 1 << 17])
def test_many_steps_at_a_time_are_single_steps(make, most):
    values, one = rnd.integers(0, 40, 300).astype(float).tolist(), make()
    want = []
    for now, g in enumerate(values, 1):
        one.push(g, now)
        want.append(one.step("lloyd"))
    bars, steps = baselines.stepped(make(), values, "lloyd", most)
    assert list(zip(bars.tolist(), steps.tolist(), strict=True)) == want


def test_line_of_a_tree_is_what_its_leaves_hold():
    tree = baselines.ClusterTree(40, height=4)
    for now, g in enumerate(rnd.integers(0, 30, 800).astype(float).tolist(), 1):
        tree.push(g, now)
        if now % 97 == 0:
            tree.tidy()
            f = tree._aged(tree.pool)
            f = f[f[:, 0] > tree.COUNTS]
            f = f[np.argsort(f[:, 1], kind="stable")]
            c, w = tree.weighed(tree.held()[:, None], np.array([now]))
            assert np.array_equal(c[0], f[:, 1]) and np.allclose(w[0], f[:, 0], rtol=1e-12)


def test_horizons_share_one_pass(spark):
    """One Python stage and one exchange of the gaps, however many models."""
    g = synth.synth(spark, 300).select("sensor", "pos", "gap")
    got = baselines.micro_clusters(g, baselines.micro_models((8, 64)))
    plan = got._jdf.queryExecution().executedPlan().toString()
    assert plan.count("FlatMapGroupsInArrow") == 1
    for h in (8, 64):
        for name, f in (("clustream", baselines.clustream), ("clustree", baselines.clustree)):
            mine = got.where((F.col("method") == name) & (F.col("h") == h)).select("sensor", "pos", "gap", "label")
            assert sorted(mine.collect()) == sorted(f(g, h).collect())


def test_labels_named_by_method_are_compared(spark):
    g = synth.synth(spark, 60)
    named = labels.constant(g).withColumn("method", F.lit("b"))
    rows = {r["method"]: (r["n"], r["accuracy"]) for r in metrics.compare({"a": labels.constant(g)}, g, [named]).collect()}
    assert rows["a"] == rows["b"] and rows["a"][0] == 60


@pytest.mark.parametrize("w,d", [(2, 1), (8, 0), (8, 5), (8, 7), (40, 5)])
@pytest.mark.parametrize("chunk", [3, 20, 20_000])
def test_deferred_labels_are_matrices(spark, w, d, chunk):
    rows = [(s, i + 1, int(x)) for s, n in (("a", 60), ("b", 1), ("c", 7)) for i, x in enumerate(rnd.integers(0, 9, n))]
    g = spark.createDataFrame(rows, "sensor string, pos bigint, gap bigint")
    want = split.window_arrays(g, w, d).select("sensor", "pos", "gap", label(F.col("gap"), best_cut(F.col("win"))["cut"]).alias("label"))
    got = labels.deferred(g, w, d, chunk)
    assert "lambda" not in got._jdf.queryExecution().executedPlan().toString()  # no fold over a window for each gap
    assert sorted(got.collect()) == sorted(want.collect())
