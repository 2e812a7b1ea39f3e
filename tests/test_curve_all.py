"""The curve over all methods."""

import math

import pytest
from pyspark.sql import functions as F

from gapline.operators import baselines
from gapline.plans import experiments


def test_micro_methods_of_the_curve_are_one_stage(spark):
    g = spark.createDataFrame([("a", i + 1, i * 37 % 11) for i in range(40)], "sensor string, pos bigint, gap bigint")
    got = experiments.all_labels(g)
    plan = got._jdf.queryExecution().executedPlan().toString()
    assert "FlatMapGroupsInPandas" not in plan
    micro = got.where(F.col("method").isin("clustream", "clustree")).groupBy("method", "w").count().collect()
    assert {(r["method"], r["w"], r["count"]) for r in micro} == {(m, h, 40) for m in ("clustream", "clustree") for h in experiments.WINDOWS}


@pytest.mark.parametrize("w", [1, 2, 9])
@pytest.mark.parametrize("big", [1, 1 << 45])
def test_change_test_scores_are_matrices(spark, w, big):
    """Scores against plain ones, equal for every chunk size, sums without bound, and no window frame that is summed anew for each gap."""
    rows = [(s, i + 1, (i * i * 37 % 23) * big) for s, n in (("a", 50), ("b", 1)) for i in range(n)]
    g = spark.createDataFrame(rows, "sensor string, pos bigint, gap bigint")
    want = []
    for s, pos, gap in rows:
        win = [v for k, at, v in rows if k == s and pos - w < at <= pos]
        n, x = len(win), sum(win)
        spread = float(n * sum(v * v for v in win) - x * x)
        z = float(n * gap - x) / n / math.sqrt(spread / (n * (n - 1))) if n > 1 and spread > 0 else None
        share = sum(v >= gap for v in win) / n if gap > float(x) / n else 1.0
        want.append((s, pos, gap, share, z, None if z is None else float(n * gap - x) / n / (math.sqrt(spread / (n * (n - 1))) / math.sqrt(n))))
    for chunk in (4, 20_000):
        got = baselines.shift_scores(g, w, chunk=chunk)
        assert "Window" not in got._jdf.queryExecution().executedPlan().toString()
        assert sorted(tuple(r) for r in got.collect()) == sorted(want)
