"""Groups that meet by corridor against groups that meet by pair of sensors."""

import numpy as np

from gapline.operators import corridor


def test_groups_meet_by_corridor(spark):
    rnd = np.random.default_rng(8)
    rows = [(f"s{i % 7}", i, int(a), int(a + b), int(i % 3), bool(i % 5)) for i, (a, b) in enumerate(zip(rnd.integers(0, 300, 80), rnd.integers(0, 60, 80), strict=True))]
    g = spark.createDataFrame(rows, "sensor string, group_id bigint, first_start bigint, last_finish bigint, size bigint, flagged boolean")
    places = spark.createDataFrame([(f"s{i}", i % 2, i) for i in range(7)], "sensor string, corridor bigint, rank bigint")
    pairs = spark.createDataFrame([(f"s{i}", f"s{j}") for i in range(7) for j in range(i + 1, 7) if i % 2 == j % 2], "upstream string, downstream string")
    for slack, bucket in ((0, 30), (9, 10)):
        want = sorted(corridor.corridor_anomalies(g, pairs, slack, bucket).collect())
        got = corridor.shared_anomalies(g, places, slack, bucket)
        assert sorted(got.collect()) == want and len(want) > 50
