"""Running sums and neighbours of a sensor's rows without one task for the sensor.

A series is cut into slices by a rule on its order (a time span, a range of places). Windows run within
(sensor, slice); a table with one row for each slice carries over what lies before it. A row costs one
exchange by (sensor, slice), and the small table, which grows with the slices, is joined by the same key.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window, WindowSpec
from pyspark.sql import functions as F


#: Time of one slice of a sensor's events by default, and places of one slice of its gaps.
DAY_US, PLACES = 86_400_000_000, 65_536
#: Parts that double a value, for slices by value.
PARTS = 64


def value_part(value: str | Column) -> Column:
    """A whole number that never falls as the value grows; a part holds values that differ by about one per cent."""
    v = F.col(value) if isinstance(value, str) else value
    return (F.signum(v.cast("double")) * F.floor(F.log2(F.abs(v.cast("double")) + 1) * PARTS)).cast("bigint")


def running_sums(df: DataFrame, values: dict[str, Column], order: list[str], part: Column, by: str = "sensor", totals: bool = False) -> DataFrame:
    """Adds for each value the sum of a whole number over the rows of ``by`` up to and with each. ``part`` never falls along ``order``.

    totals: also adds the sums over all rows of ``by``, named with ``_all`` at the end.
    """
    names = list(values)
    rows = df.withColumns({"_part": part, **{f"_v_{n}": v.cast("bigint") for n, v in values.items()}})
    sums = rows.groupBy(by, "_part").agg(*(F.sum(f"_v_{n}").alias(f"_t_{n}") for n in names))
    along = Window.partitionBy(by).orderBy("_part")
    before, every = along.rowsBetween(Window.unboundedPreceding, -1), along.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    offsets = sums.select(by, "_part", *(F.coalesce(F.sum(f"_t_{n}").over(before), F.lit(0)).alias(f"_b_{n}") for n in names), *(F.sum(f"_t_{n}").over(every).alias(f"{n}_all") for n in names if totals))
    upto = Window.partitionBy(by, "_part").orderBy(*order).rowsBetween(Window.unboundedPreceding, 0)
    inner = rows.withColumns({n: F.sum(f"_v_{n}").over(upto) for n in names})
    met = inner.join(offsets, [by, "_part"]).withColumns({n: F.col(n) + F.col(f"_b_{n}") for n in names})
    return met.drop("_part", *(f"_v_{n}" for n in names), *(f"_b_{n}" for n in names))


def running_sum(df: DataFrame, value: Column, out: str, order: list[str], part: Column) -> DataFrame:
    """Adds ``out``: the sum of a whole number over the sensor's rows up to and with each. ``part`` never falls along ``order``."""
    return running_sums(df, {out: value}, order, part)


def halo(df: DataFrame, back: int, ahead: int = 0, chunk: int = PLACES) -> tuple[DataFrame, WindowSpec]:
    """Rows dealt out by ``chunk`` places of their sensor, with copies where frames of other chunks reach them, and the order within a chunk.

    A frame from ``back`` rows before to ``ahead`` rows after is whole on a chunk's own rows, where _own is true.
    """
    home = F.expr(f"(pos - 1) div {chunk}")
    first, last = F.expr(f"greatest(pos - 1 - {ahead}, 0) div {chunk}"), F.expr(f"(pos - 1 + {back}) div {chunk}")
    rows = df.withColumn("_chunk", F.explode(F.sequence(first, last))).withColumn("_own", home == F.col("_chunk"))
    return rows, Window.partitionBy("sensor", "_chunk").orderBy("pos")


def own(rows: DataFrame) -> DataFrame:
    """What ``halo`` was made of."""
    return rows.where("_own").drop("_own", "_chunk")


def small(df: DataFrame, rows: int = 100_000) -> DataFrame:
    """A table for the small side of a join: broadcast if it has at most ``rows`` rows, else left to the planner."""
    return F.broadcast(df) if df.limit(rows + 1).count() <= rows else df


def quantiles(df: DataFrame, value: str, shares: dict[str, float], by: str = "sensor") -> DataFrame:
    """by and, for each share, the quantile between neighbours, exact; whole numbers are counted and ranked by slices of value."""
    counts = df.where(F.col(value).isNotNull()).groupBy(by, value).agg(F.count(F.lit(1)).alias("k"))
    ranked = running_sums(counts, {"upto": F.col("k")}, [value], value_part(value), by, totals=True)
    out = []
    for name, share in shares.items():
        at = (F.col("upto_all") - 1) * F.lit(share)
        held = lambda place: F.max(F.when((F.col("upto") - F.col("k") <= place) & (place < F.col("upto")), F.col(value)))  # noqa: E731, B023
        low, high = held(F.floor(at)), held(F.ceil(at))
        out.append((low + (high - low) * F.max(at - F.floor(at))).alias(name))
    return ranked.groupBy(by).agg(*out)


def sliced_runs(events: DataFrame, slice_us: int) -> DataFrame:
    """Overlapping events as one, as ``gaps.merge_overlaps`` gives them, by time slices."""
    rows = events.select("sensor", "seq", "start_us", "finish_us", F.floor(F.col("start_us") / F.lit(slice_us)).alias("_slice"))
    far = rows.groupBy("sensor", "_slice").agg(F.max("finish_us").alias("far"))
    far = far.select("sensor", "_slice", F.max("far").over(Window.partitionBy("sensor").orderBy("_slice").rowsBetween(Window.unboundedPreceding, -1)).alias("_far"))
    inner = F.max("finish_us").over(Window.partitionBy("sensor", "_slice").orderBy("start_us", "seq").rowsBetween(Window.unboundedPreceding, -1))
    seen = rows.join(far, ["sensor", "_slice"]).withColumn("_reach", F.greatest(inner, F.col("_far")))
    new = F.coalesce((F.col("start_us") > F.col("_reach")).cast("int"), F.lit(1))
    runs = running_sums(seen.withColumn("_new", new), {"run": F.col("_new")}, ["start_us", "seq"], F.col("_slice"))
    return runs.groupBy("sensor", F.col("run").alias("seq")).agg(F.min("start_us").alias("start_us"), F.max("finish_us").alias("finish_us"))


def sliced_gaps(events: DataFrame, overlap: str, slice_us: int) -> DataFrame:
    """Gaps as ``gaps.events_to_gaps`` gives them, by time slices; overlap: error, clamp, drop or merge."""
    if overlap not in ("error", "clamp", "drop", "merge"):
        raise ValueError(f"no such overlap policy: {overlap}")
    if overlap == "merge":
        return sliced_gaps(sliced_runs(events, slice_us), "error", slice_us)
    key, order = ["sensor", "_slice"], ["start_us", "seq"]
    rows = events.select("sensor", "seq", "start_us", "finish_us", F.coalesce(F.floor(F.col("start_us") / F.lit(slice_us)), F.lit(-(1 << 62))).alias("_slice"))
    within, along = Window.partitionBy(*key).orderBy(*order), Window.partitionBy("sensor").orderBy("_slice")
    earlier = along.rowsBetween(Window.unboundedPreceding, -1)

    def edges(df: DataFrame) -> DataFrame:
        """What each slice needs of the others: count and last event before it, furthest finish before it, first start after it."""
        facts = df.groupBy(*key).agg(F.count(F.lit(1)).alias("k"), F.max("finish_us").alias("far"), F.min("start_us").alias("head"), F.max_by(F.struct("seq", "finish_us"), F.struct(*order)).alias("tail"))
        return facts.select(*key, F.coalesce(F.sum("k").over(earlier), F.lit(0)).alias("_before"), F.max("far").over(earlier).alias("_far"), F.lead("head").over(along).alias("_next"), F.lag("tail").over(along).alias("_tail"))

    if overlap == "clamp":
        after = rows.withColumn("_lead", F.lead("start_us").over(within)).join(edges(rows).select(*key, "_next"), key)
        rows = after.select(*key, "seq", "start_us", F.least("finish_us", F.coalesce("_lead", "_next", "finish_us")).alias("finish_us"))
    elif overlap == "drop":
        reach = F.greatest(F.max("finish_us").over(within.rowsBetween(Window.unboundedPreceding, -1)), F.col("_far"))
        seen = rows.join(edges(rows).select(*key, "_far"), key).withColumn("_reach", reach)
        rows = seen.where(~F.coalesce(F.col("start_us") < F.col("_reach"), F.lit(False))).select(*key, "seq", "start_us", "finish_us")
    last = F.struct(F.lag("seq").over(within).alias("seq"), F.lag("finish_us").over(within).alias("finish_us"))
    own = {"_n": F.row_number().over(within), "_last": last}
    if overlap == "error":
        own["_reach"] = F.max("finish_us").over(within.rowsBetween(Window.unboundedPreceding, -1))
    met = rows.withColumns(own).join(edges(rows).select(*key, "_before", "_tail", "_far"), key)
    pos, start = F.col("_before") + F.col("_n") - 1, F.col("start_us")
    if overlap == "error":
        clash = (start < F.greatest("_reach", "_far")) | start.isNull() | F.col("finish_us").isNull()
        pos = F.when(clash, F.raise_error(F.lit("events overlap or have no time")).cast("bigint")).otherwise(pos)
    prev = F.when(F.col("_n") == 1, F.col("_tail")).otherwise(F.col("_last"))
    out = met.withColumns({"_prev": prev, "pos": pos}).where("pos > 0")
    return out.select("sensor", "pos", F.col("_prev.seq").alias("prev_seq"), F.col("seq").alias("next_seq"), (start - F.col("_prev.finish_us")).alias("gap"), start.alias("at_us"))
