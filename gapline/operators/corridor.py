"""Moving-time anomalies, anomalies that two sensors see at once, and matches of groups between sensors."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from gapline.operators.slices import quantiles, small
from gapline.session import written


def moving_time_anomalies(groups: DataFrame, method: str = "mad", z: float = 5.0, share: float = 0.99, limit_us: int = 0, max_size: int | None = None) -> DataFrame:
    """Adds flagged: unusually long groups of a sensor. mad: log time above median + z robust deviations; quantile: above that share; limit: above a fixed time."""
    x = groups.withColumn("x", F.log(F.col("moving_us") + 1))
    if method == "limit":
        out = x.withColumn("flagged", F.col("moving_us") > limit_us)
    elif method == "quantile":
        out = x.join(quantiles(x, "x", {"bar": share}), "sensor").withColumn("flagged", F.col("x") > F.col("bar")).drop("bar")
    else:
        far = x.join(quantiles(x, "x", {"mid": 0.5}), "sensor").withColumn("off", F.abs(F.col("x") - F.col("mid")))
        out = far.join(quantiles(far, "off", {"mad": 0.5}), "sensor").withColumn("flagged", F.col("x") > F.col("mid") + z * 1.4826 * F.col("mad")).drop("mid", "mad", "off")
    if max_size is not None:
        out = out.withColumn("flagged", F.col("flagged") & (F.col("size") <= max_size))
    return out.drop("x")


def corridor_anomalies(flagged: DataFrame, pairs: DataFrame, slack_us: int, bucket_us: int) -> DataFrame:
    """Flagged groups of an upstream and a downstream sensor that overlap in time, give or take ``slack_us``.

    Each group is put in every time bucket it touches, pairs meet by (pair, bucket), and a match counts
    in the first bucket both touch, so nothing is compared across buckets and nothing twice.
    """
    pairs = small(pairs)
    g = flagged.where("flagged").select("sensor", "group_id", "size", "first_start", "last_finish")
    spread = lambda a, b: F.explode(F.sequence(F.floor(a / F.lit(bucket_us)), F.floor(b / F.lit(bucket_us))))
    up = g.join(pairs, F.col("sensor") == F.col("upstream")).select("upstream", "downstream", *(F.col(c).alias(f"a_{c}") for c in ("group_id", "size", "first_start", "last_finish")))
    up = up.withColumn("bucket", spread(F.col("a_first_start") - slack_us, F.col("a_last_finish") + slack_us))
    down = g.join(pairs, F.col("sensor") == F.col("downstream")).select("upstream", "downstream", *(F.col(c).alias(f"b_{c}") for c in ("group_id", "size", "first_start", "last_finish")))
    down = down.withColumn("bucket", spread(F.col("b_first_start"), F.col("b_last_finish")))
    met = up.join(down, ["upstream", "downstream", "bucket"]).where((F.col("a_first_start") - slack_us <= F.col("b_last_finish")) & (F.col("b_first_start") <= F.col("a_last_finish") + slack_us))
    first = F.greatest(F.floor((F.col("a_first_start") - slack_us) / F.lit(bucket_us)), F.floor(F.col("b_first_start") / F.lit(bucket_us)))
    return met.where(F.col("bucket") == first).select("upstream", "downstream", "a_group_id", "b_group_id", "a_size", "b_size", "a_first_start", "b_first_start")


def shared_anomalies(flagged: DataFrame, places: DataFrame, slack_us: int, bucket_us: int) -> DataFrame:
    """What ``corridor_anomalies`` gives where all sensors of a corridor are paired, the one of lower rank upstream. places: sensor, corridor, rank.

    Groups meet by (corridor, bucket), so each is moved once a bucket and not once for every sensor it is paired with. They are
    written down first, as both sides are made of them.
    """
    g = written(flagged.where("flagged").join(small(places), "sensor").select("corridor", "rank", "sensor", "group_id", "size", "first_start", "last_finish"), "flagged")
    lo, hi = (lambda t: F.floor((F.col(t) - slack_us) / F.lit(bucket_us))), (lambda t: F.floor((F.col(t) + slack_us) / F.lit(bucket_us)))
    up = g.withColumns({"bucket": F.explode(F.sequence(lo("first_start"), hi("last_finish")))}).select("corridor", "bucket", *(F.col(c).alias(f"a_{c}") for c in g.columns[1:]))
    plain = lambda t: F.floor(F.col(t) / F.lit(bucket_us))
    down = g.withColumns({"bucket": F.explode(F.sequence(plain("first_start"), plain("last_finish")))}).select("corridor", "bucket", *(F.col(c).alias(f"b_{c}") for c in g.columns[1:]))
    near = (F.col("a_first_start") - slack_us <= F.col("b_last_finish")) & (F.col("b_first_start") <= F.col("a_last_finish") + slack_us)
    met = up.join(down, ["corridor", "bucket"]).where((F.col("a_rank") < F.col("b_rank")) & near & (F.col("bucket") == F.greatest(lo("a_first_start"), plain("b_first_start"))))
    return met.select(F.col("a_sensor").alias("upstream"), F.col("b_sensor").alias("downstream"), "a_group_id", "b_group_id", "a_size", "b_size", "a_first_start", "b_first_start")


def match_groups(up: DataFrame, down: DataFrame, max_lag_us: int) -> DataFrame:
    """For each downstream group the latest upstream group that finished no later, at most ``max_lag_us`` before: travel time. One sort, no join."""
    span = max(max_lag_us, 2592000000000)  # a slice is at least as long as the lag, so a match is in its own slice or the one before
    a = up.select(F.col("last_finish").alias("t"), F.lit(0).alias("side"), F.struct(F.col("group_id").alias("g"), F.col("last_finish").alias("f"), F.col("size").alias("n")).alias("up"), F.lit(None).cast("bigint").alias("group_id"), F.lit(None).cast("bigint").alias("size"), F.expr(f"last_finish div {span}").alias("slice"))
    b = down.select(F.col("first_start").alias("t"), F.lit(1).alias("side"), F.lit(None).cast("struct<g:bigint,f:bigint,n:bigint>").alias("up"), "group_id", "size", F.expr(f"first_start div {span}").alias("slice"))
    late = a.where(F.expr(f"(t + {max_lag_us}) div {span}") > F.col("slice")).withColumn("slice", F.col("slice") + 1)
    w = Window.partitionBy("slice").orderBy("t", "side", "up").rowsBetween(Window.unboundedPreceding, 0)
    seen = a.unionByName(late).unionByName(b).withColumn("last", F.last("up", True).over(w)).where("side = 1")
    near = F.col("t") - F.col("last.f") <= max_lag_us
    return seen.select("group_id", F.col("t").alias("first_start"), "size", F.when(near, F.col("last.g")).alias("up_group"), F.when(near, F.col("last.n")).alias("up_size"), F.when(near, F.col("t") - F.col("last.f")).alias("travel_us"))
