"""Exact one-dimensional two-cluster splits.

The best partition is a cut of the sorted gaps, so one ordered scan finds it. For a left side of m of n
gaps with sum x out of y the score (n x - m y)^2 / (m (n - m)) is n times what the cut takes from the
squares within the clusters; it is built from exact integers. The cut is the largest gap of the lower
cluster, null where all gaps are equal; the smallest of equal cuts is taken.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from gapline.functions.arrays import best_cut
from gapline.operators.slices import PLACES, halo, own, running_sums, value_part


def split_score(n: Column, m: Column, x: Column, y: Column) -> Column:
    """The score, its difference built from whole numbers of 38 digits, so that giant series don't overflow."""
    n, m, x, y = (c.cast("decimal(19,0)") for c in (n, m, x, y))
    d = (n * x - m * y).cast("double")
    return d * d / (m * (n - m)).cast("double")


def _chosen(rows: DataFrame, by: list[str]) -> DataFrame:
    """From (by, gap, m, n, x, y): the best cut of each."""
    scored = rows.where("m < n").withColumn("score", split_score(F.col("n"), F.col("m"), F.col("x"), F.col("y"))).where("score > 0")
    best = scored.groupBy(*by).agg(F.max_by(F.struct("gap", "m", "n", "x", "y", "score"), F.struct("score", -F.col("m"))).alias("b"))
    return best.select(
        *by, F.col("b.gap").alias("cut"), F.col("b.m").alias("m"), F.col("b.n").alias("n"), F.round("b.score", 3).alias("score"),
        F.round(F.col("b.x") / F.col("b.m"), 6).alias("mean_c"), F.round((F.col("b.y") - F.col("b.x")) / (F.col("b.n") - F.col("b.m")), 6).alias("mean_s"),
    )


def static_split(gaps: DataFrame, by: str = "sensor", compress: bool = True) -> DataFrame:
    """by, cut, m, n, score, mean_c, mean_s. compress: equal gaps are counted first, so the sort holds distinct values only.

    A series is dealt out by slices of value, with the sums before each slice carried over, so it isn't one task.
    """
    each = gaps.select(by, "gap", F.lit(1).cast("bigint").alias("k"))
    if compress:
        each = gaps.groupBy(by, "gap").agg(F.count(F.lit(1)).alias("k"))
    sums = running_sums(each, {"m": F.col("k"), "x": F.col("gap") * F.col("k")}, ["gap"], value_part("gap"), by, totals=True)
    return _chosen(sums.select(by, "gap", "m", "x", F.col("m_all").alias("n"), F.col("x_all").alias("y")), [by])


def static_split_global(gaps: DataFrame, parts: int | None = None) -> DataFrame:
    """One giant series: ranges of gaps are summed, running offsets of a row a range are joined back, the best of each range is reduced."""
    spark = gaps.sparkSession
    n = parts or int(spark.conf.get("spark.sql.shuffle.partitions"))
    counts = gaps.groupBy("gap").agg(F.count(F.lit(1)).alias("k"))
    cuts = counts.approxQuantile("gap", [i / n for i in range(1, n)], 0.01) if n > 1 else []
    part = sum((F.col("gap") > F.lit(c) for c in map(int, cuts)), F.lit(0)) if not cuts else sum(((F.col("gap") > F.lit(int(c))).cast("int") for c in cuts), F.lit(0))
    ranged = counts.withColumn("part", part)
    sums = ranged.groupBy("part").agg(F.sum("k").alias("pk"), F.sum(F.col("gap") * F.col("k")).alias("px"))
    before = Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)
    every = Window.orderBy("part").rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    offsets = sums.select("part", F.coalesce(F.sum("pk").over(before), F.lit(0)).alias("m0"), F.coalesce(F.sum("px").over(before), F.lit(0)).alias("x0"), F.sum("pk").over(every).alias("n"), F.sum("px").over(every).alias("y"))
    upto = Window.partitionBy("part").orderBy("gap").rowsBetween(Window.unboundedPreceding, 0)
    rows = ranged.join(F.broadcast(offsets), "part").select("gap", (F.col("m0") + F.sum("k").over(upto)).alias("m"), (F.col("x0") + F.sum(F.col("gap") * F.col("k")).over(upto)).alias("x"), "n", "y")
    return _chosen(rows.withColumn("series", F.lit("all")), ["series"])


def window_arrays(gaps: DataFrame, w: int, ahead: int = 0, chunk: int = PLACES) -> DataFrame:
    """Adds ``win``: the w latest gaps up to ``ahead`` places after each, oldest first. Long sensors are dealt out by chunks of places."""
    rows, order = halo(gaps, w - 1 - ahead, ahead, chunk)
    return own(rows.withColumn("win", F.collect_list("gap").over(order.rowsBetween(ahead - w + 1, ahead))))


def sliding_split(gaps: DataFrame, w: int, engine: str = "auto", chunk: int = 20_000) -> DataFrame:
    """sensor, pos, gap, cut, m, n, score of the window that ends at each gap.

    array: sorted array and a fold, inside the JVM. kernel: matrices of sorted windows, or a sorted ring,
    over time chunks. join: a self join over the last w places, for checks. auto: the kernel, which measured faster from windows of 8 on.
    """
    if engine == "array":
        cut = best_cut(F.col("win"))
        return window_arrays(gaps, w).withColumn("b", cut).select("sensor", "pos", "gap", "b.cut", "b.m", "b.n", "b.score")
    if engine in ("auto", "kernel"):
        from gapline.operators.kernels import sliding_kernel

        return sliding_kernel(gaps, [w], chunk).select("sensor", "pos", "gap", *(F.col(c)[0].alias(c) for c in ("cut", "m", "n", "score")))
    if engine == "join":
        # places are dealt out by w, so a window lies in its own part and the one before: a row meets 2 w others at most
        part = F.floor(F.col("pos") / F.lit(w))
        b = gaps.select(F.col("sensor").alias("s"), F.explode(F.array(part, part + 1)).alias("at"), F.col("pos").alias("p"), F.col("gap").alias("g"))
        a = gaps.select("sensor", "pos", "gap", part.alias("part"))
        met = a.join(b, (F.col("sensor") == F.col("s")) & (F.col("part") == F.col("at")) & F.col("p").between(F.col("pos") - w + 1, F.col("pos")))
        arrays = met.groupBy("sensor", "part", "pos", "gap").agg(F.collect_list("g").alias("win"))
        return arrays.withColumn("b", best_cut(F.col("win"))).select("sensor", "pos", "gap", "b.cut", "b.m", "b.n", "b.score")
    raise ValueError(f"no such engine: {engine}")


def whole(values: np.ndarray, n: int) -> np.ndarray:
    """The values as integers of 64 bits, or without bound where n sums of n of them could leave 64 bits."""
    most = max(abs(int(values.max(initial=0))), abs(int(values.min(initial=0))))
    return values if values.dtype.kind != "i" or most * n * n < 1 << 62 else values.astype(object)


def best_cut_of(values: np.ndarray) -> tuple[float | None, int, int, float]:
    """(cut, m, n, score) of sorted values."""
    n = len(values)
    if n < 2 or values[0] == values[-1]:
        return None, 0, n, 0.0
    x, m = np.cumsum(whole(values, n)), np.arange(1, n)
    d = (n * x[:-1] - m * x[-1:]).astype(np.float64)
    score = d * d / (m * (n - m))
    k = int(np.argmax(score))
    return values[k], k + 1, n, float(score[k])
