"""Groups of events, their facts, and queue measures built on them."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from gapline.operators.slices import DAY_US, running_sum


def assign_groups(events: DataFrame, labels: DataFrame, slice_us: int = DAY_US) -> DataFrame:
    """Adds group_id: the number of separators before an event. Events are numbered as their gaps are: gap pos ends at event pos.

    A sensor is dealt out by time slices of ``slice_us``.
    """
    part, order = F.floor(F.col("start_us") / F.lit(slice_us)), ["start_us", "seq"]
    numbered = running_sum(events, F.lit(1), "pos", order, part).withColumn("pos", F.col("pos") - 1)
    marked = numbered.join(labels.where("label = 'S'").select("sensor", "pos", F.lit(1).alias("s")), ["sensor", "pos"], "left")
    return running_sum(marked, F.coalesce("s", F.lit(0)), "group_id", order, part).drop("s")


def group_facts(grouped: DataFrame) -> DataFrame:
    """sensor, group_id, size, first_start, last_finish, moving_us, occupied_us, open. The last group of a sensor is open."""
    facts = grouped.groupBy("sensor", "group_id").agg(
        F.count(F.lit(1)).alias("size"), F.min("start_us").alias("first_start"), F.max("finish_us").alias("last_finish"), F.sum(F.col("finish_us") - F.col("start_us")).alias("occupied_us")
    )
    last = grouped.groupBy("sensor").agg(F.max("group_id").alias("last"))
    moving = (F.col("last_finish") - F.col("first_start")).alias("moving_us")
    return facts.join(last, "sensor").select("sensor", "group_id", "size", "first_start", "last_finish", moving, "occupied_us", (F.col("group_id") == F.col("last")).alias("open"))


def hour_parts(groups: DataFrame) -> DataFrame:
    """Adds day (number since 1970), hour and dow (1 is Sunday) of the group's start."""
    day = F.expr("first_start div 86400000000")
    return groups.withColumn("day", day).withColumn("hour", F.expr("(first_start div 3600000000) % 24")).withColumn("dow", F.expr("(first_start div 86400000000 + 4) % 7 + 1"))


def queue_series(groups: DataFrame, every_us: int = 3_600_000_000) -> DataFrame:
    """Mean and largest group per sensor and period."""
    period = F.expr(f"first_start div {every_us}").alias("period")
    return groups.groupBy("sensor", period).agg(F.count(F.lit(1)).alias("groups"), F.round(F.avg("size"), 6).alias("mean_size"), F.max("size").alias("max_size"), F.max("moving_us").alias("longest_us"))


def peaks(profile: DataFrame, by: list[str], at: str, value: str, radius: int = 1, top: int = 2) -> DataFrame:
    """The ``top`` local maxima of a profile: largest within ``radius`` places on each side, the first of equal ones."""
    w = Window.partitionBy(*by).orderBy(at)
    around = F.max(value).over(w.rowsBetween(-radius, radius))
    earlier = F.max(value).over(w.rowsBetween(-radius, -1))
    best = profile.withColumn("around", around).withColumn("earlier", earlier).where(f"{value} = around and (earlier is null or earlier < {value})")
    rank = F.row_number().over(Window.partitionBy(*by).orderBy(F.desc(value), at))
    return best.select(*by, at, value, rank.alias("rank")).where(F.col("rank") <= top)
