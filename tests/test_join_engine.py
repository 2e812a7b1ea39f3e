"""The join engine meets rows by place."""

import re

import numpy as np

from gapline.operators import split


def plan(df):
    return df._jdf.queryExecution().executedPlan().toString()


def some_gaps(spark, scale):
    rnd = np.random.default_rng(6)
    rows = [("ab"[i % 2], i // 2 + 1, int(g) * scale) for i, g in enumerate(rnd.integers(-9, 60, 240))]
    return spark.createDataFrame(rows, "sensor string, pos bigint, gap bigint")


def test_join_engine_meets_by_place(spark):
    g = some_gaps(spark, 1)
    for w in (2, 7):
        df = split.sliding_split(g, w, "join")
        assert sorted(df.collect()) == sorted(split.sliding_split(g, w, "array").collect())
        keys = re.search(r"(?:SortMergeJoin|HashJoin) \[([^\]]*)\]", plan(df)).group(1)
        assert len(keys.split(",")) > 1  # not by the sensor alone, whose rows would all meet
