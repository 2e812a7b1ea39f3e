"""Matches further ahead than one slice of the default length."""

from gapline.operators.corridor import match_groups

DAY = 86_400_000_000


def test_lag_beyond_thirty_days(spark):
    up = spark.createDataFrame([(1, 5 * DAY, 3)], "group_id bigint, last_finish bigint, size bigint")
    down = spark.createDataFrame([(7, 75 * DAY, 2), (8, 94 * DAY, 2), (9, 96 * DAY, 2)], "group_id bigint, first_start bigint, size bigint")
    got = {r["group_id"]: (r["up_group"], r["travel_us"]) for r in match_groups(up, down, 90 * DAY).collect()}
    assert got == {7: (1, 70 * DAY), 8: (1, 89 * DAY), 9: (None, None)}
