"""Reads to events, events to gaps."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from gapline.operators.slices import running_sums, sliced_gaps


def reads_to_events(bits: DataFrame, step: int = 1, bridge: int = 0, slice_reads: int = 1 << 17) -> DataFrame:
    """Maximal runs of set reads. bits: (sensor, at) of the set reads on a grid of ``step``; up to ``bridge`` missing grid points don't end a run.

    Rows are the ones only, so what is sorted follows the events and not the reads. A sensor is dealt out
    by slices of ``slice_reads`` grid points; the last read before a slice is carried over from slice to slice.
    """
    part = F.floor(F.col("at") / F.lit(step * slice_reads))
    rows = bits.withColumn("slice", part)
    ends = rows.groupBy("sensor", "slice").agg(F.max("at").alias("last"))
    ends = ends.select("sensor", "slice", F.lag("last").over(Window.partitionBy("sensor").orderBy("slice")).alias("ahead"))
    within = F.lag("at").over(Window.partitionBy("sensor", "slice").orderBy("at"))
    seen = rows.withColumn("before", within).join(ends, ["sensor", "slice"])
    new = F.coalesce((F.col("at") - F.coalesce("before", "ahead") > step * (1 + bridge)).cast("int"), F.lit(1))
    runs = running_sums(seen.select("sensor", "at", new.alias("new")), {"seq": F.col("new")}, ["at"], part)
    return runs.groupBy("sensor", "seq").agg(F.min("at").alias("start_us"), F.max("at").alias("finish_us"))


def merge_overlaps(events: DataFrame) -> DataFrame:
    """Overlapping events become one, from the first start to the last finish."""
    w = Window.partitionBy("sensor").orderBy("start_us", "seq")
    reach = F.max("finish_us").over(w.rowsBetween(Window.unboundedPreceding, -1))
    new = F.coalesce((F.col("start_us") > reach).cast("int"), F.lit(1))
    runs = events.withColumn("new", new).withColumn("run", F.sum("new").over(w.rowsBetween(Window.unboundedPreceding, 0)))
    return runs.groupBy("sensor", F.col("run").alias("seq")).agg(F.min("start_us").alias("start_us"), F.max("finish_us").alias("finish_us"))


def settle(events: DataFrame, overlap: str = "error") -> DataFrame:
    """Non-overlapping events. clamp: a finish after the next start becomes that start; drop: events that begin before an earlier finish go; merge; error."""
    w = Window.partitionBy("sensor").orderBy("start_us", "seq")
    if overlap == "merge":
        return merge_overlaps(events)
    if overlap == "clamp":
        return events.withColumn("finish_us", F.least("finish_us", F.coalesce(F.lead("start_us").over(w), F.col("finish_us"))))
    reach = F.max("finish_us").over(w.rowsBetween(Window.unboundedPreceding, -1))
    if overlap == "drop":
        return events.withColumn("reach", reach).where("reach is null or start_us >= reach").drop("reach")
    if overlap == "error":
        clash = (F.col("start_us") < reach) | F.col("start_us").isNull() | F.col("finish_us").isNull()
        return events.withColumn("start_us", F.when(clash, F.raise_error(F.lit("events overlap or have no time")).cast("bigint")).otherwise(F.col("start_us")))
    raise ValueError(f"no such overlap policy: {overlap}")


def events_to_gaps(events: DataFrame, overlap: str = "error", unit: int = 1, slice_us: int | None = None) -> DataFrame:
    """sensor, pos (from 1), prev_seq, next_seq, gap, at_us: next start minus this finish, in ``unit`` microseconds.

    With ``slice_us`` a sensor is dealt out by time slices of that length, so that no sensor is one task;
    without, one exchange by sensor serves every window, which suits many short sensors.
    """
    if slice_us:
        pairs = sliced_gaps(events, overlap, slice_us)
        return pairs if unit == 1 else pairs.withColumn("gap", F.expr(f"gap div {unit}"))
    w = Window.partitionBy("sensor").orderBy("start_us", "seq")
    e = settle(events, overlap)
    pairs = e.select(
        "sensor", (F.row_number().over(w) - 1).cast("bigint").alias("pos"), F.lag("seq").over(w).alias("prev_seq"), F.col("seq").alias("next_seq"),
        (F.col("start_us") - F.lag("finish_us").over(w)).alias("gap"), F.col("start_us").alias("at_us"),
    ).where("pos > 0")
    return pairs if unit == 1 else pairs.withColumn("gap", F.expr(f"gap div {unit}"))


def histogram(gaps: DataFrame, width: int) -> DataFrame:
    return gaps.groupBy("sensor", F.expr(f"gap div {width}").alias("bin")).agg(F.count(F.lit(1)).alias("n"))
