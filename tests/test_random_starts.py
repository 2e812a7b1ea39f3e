"""Random starts as matrices against Lloyd runs one by one."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from gapline.functions.arrays import best_cut
from gapline.operators import baselines


def plan(df):
    return df._jdf.queryExecution().executedPlan().toString()


def some_gaps(spark, scale):
    rnd = np.random.default_rng(6)
    rows = [("ab"[i % 2], i // 2 + 1, int(g) * scale) for i, g in enumerate(rnd.integers(-9, 60, 240))]
    return spark.createDataFrame(rows, "sensor string, pos bigint, gap bigint")


def seed_by_seed(gaps, w, seeds):
    """The plain way: every seed's Lloyd run by itself, in built-in functions."""
    worst = {}
    for k in range(seeds):
        rows = baselines.lloyd(gaps, w, "random", seed=k).withColumn("cut", best_cut(F.col("win"))["cut"])
        over = F.coalesce(F.size(F.filter("win", lambda g: g > F.col("bar"))), F.lit(0))
        rows = rows.select("sensor", "pos", F.when(F.col("bar").isNull(), 0).otherwise(over).alias("over"), baselines.sse(F.col("win"), F.col("bar")).alias("d"), baselines.sse(F.col("win"), F.col("cut")).alias("best"))
        for r in rows.collect():
            worst.setdefault((r["sensor"], r["pos"]), []).append((r["over"], r["d"], r["best"]))
    out = {}
    for (sensor, _), runs in worst.items():
        over, d, best = zip(*runs, strict=True)
        one = (max(over) != min(over), sum(x > b * (1 + baselines.SLACK) + baselines.SLACK for x, b in zip(d, best, strict=True)), (max(d) - min(d)) / max(best) if max(best) > 0 else 0.0)
        out.setdefault(sensor, []).append(one)
    return {s: (np.mean([u for u, _, _ in v]), sum(x for _, x, _ in v) / len(v) / seeds, max(p for _, _, p in v)) for s, v in out.items()}


@pytest.mark.parametrize("scale", [1, 10**10])
def test_random_starts_equal_runs_one_by_one(spark, scale):
    g = some_gaps(spark, scale)
    want = seed_by_seed(g, 12, 3)
    for chunk in (7, 1000):
        got = {r["sensor"]: (r["unequal"], r["worse"], r["most_spread"]) for r in baselines.init_sensitivity(g, 12, 3, chunk).collect()}
        assert got.keys() == want.keys()
        for s in want:
            assert got[s] == pytest.approx(want[s], abs=1e-4)
    assert "lambdafunction" not in plan(baselines.init_sensitivity(g, 12, 3))
