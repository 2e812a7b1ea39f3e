"""Labels of gaps: simple, by ladder vote, deferred, by every containing window, and static.

``tie`` settles an even vote: connector, separator, or the vote of the largest or smallest window.
``warmup``: truncate lets a window longer than the history vote with what there is; skip lets only the
longest do so.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from gapline.functions.arrays import best_cut, label, ladder_lengths, suffix
from gapline.operators.slices import halo, own
from gapline.operators.split import sliding_split, static_split, window_arrays


def simple(gaps: DataFrame, w: int, engine: str = "auto") -> DataFrame:
    """sensor, pos, gap, label: each gap by the window it is the latest of."""
    return sliding_split(gaps, w, engine).select("sensor", "pos", "gap", label(F.col("gap"), F.col("cut")).alias("label"))


def majority(votes: list[Column], tie: str = "connector") -> tuple[Column, Column, Column]:
    """(label, votes for S, votes) of labels, null where a window doesn't vote; the largest window comes first."""
    s = reduce(lambda a, b: a + b, [F.coalesce((v == "S").cast("int"), F.lit(0)) for v in votes])
    n = reduce(lambda a, b: a + b, [v.isNotNull().cast("int") for v in votes])
    even = {"connector": F.lit("C"), "separator": F.lit("S"), "largest": F.coalesce(*votes), "smallest": F.coalesce(*votes[::-1])}[tie]
    return F.when(2 * s > n, "S").when(2 * s < n, "C").otherwise(even), s, n


def ladder(gaps: DataFrame, w: int, min_window: int = 2, tie: str = "connector", warmup: str = "truncate", engine: str = "auto", chunk: int = 20_000) -> DataFrame:
    """sensor, pos, gap, label, votes_s, votes_n. One exchange serves all lengths. auto: the kernel, which measured faster from windows of 8 on."""
    lengths = ladder_lengths(w, min_window)
    if engine in ("auto", "kernel"):
        from gapline.operators.kernels import sliding_kernel

        cuts = sliding_kernel(gaps, lengths, chunk)
        votes = [label(F.col("gap"), F.col("cut")[i]) for i in range(len(lengths))]
        have = F.col("n")[0]
    else:
        cuts = window_arrays(gaps, w)
        cuts = cuts.withColumns({f"b{k}": best_cut(suffix(F.col("win"), k)) for k in lengths})
        votes = [label(F.col("gap"), F.col(f"b{k}.cut")) for k in lengths]
        have = F.size("win")
    if warmup == "skip":
        votes = [v if i == 0 else F.when(have >= k, v) for i, (k, v) in enumerate(zip(lengths, votes, strict=True))]
    out, s, n = majority(votes, tie)
    return cuts.select("sensor", "pos", "gap", out.alias("label"), s.alias("votes_s"), n.alias("votes_n"))


def votes(gaps: DataFrame, w: int, min_window: int = 2) -> DataFrame:
    """sensor, pos, len, cut, label: a row for each window that votes."""
    lengths = ladder_lengths(w, min_window)
    each = F.array(*(F.struct(F.lit(k).alias("len"), best_cut(suffix(F.col("win"), k))["cut"].alias("cut")) for k in lengths))
    rows = window_arrays(gaps, w).select("sensor", "pos", "gap", F.explode(each).alias("v"))
    return rows.select("sensor", "pos", "v.len", "v.cut", label(F.col("gap"), F.col("v.cut")).alias("label"))


def deferred(gaps: DataFrame, w: int, d: int, chunk: int = 20_000) -> DataFrame:
    """Each gap by the window that ends ``d`` gaps later."""
    if d >= w:
        return window_arrays(gaps, w, d).select("sensor", "pos", "gap", label(F.col("gap"), best_cut(F.col("win"))["cut"]).alias("label"))
    from gapline.operators.kernels import sliding_kernel

    return sliding_kernel(gaps.select("sensor", "pos", "gap"), [w], chunk, d).select("sensor", "pos", "gap", label(F.col("gap"), F.col("cut")[0]).alias("label"))


def containing(gaps: DataFrame, w: int) -> DataFrame:
    """Each gap by the vote of every window of w that holds it; an even vote is C."""
    s = F.size(F.filter(F.col("cuts"), lambda c: F.col("gap") > c))
    rows, order = halo(sliding_split(gaps, w).select("sensor", "pos", "gap", "cut"), 0, w - 1)
    rows = own(rows.withColumn("cuts", F.collect_list(F.coalesce("cut", F.lit(2**62))).over(order.rowsBetween(0, w - 1))))
    return rows.select("sensor", "pos", "gap", F.when(2 * s > F.size("cuts"), "S").otherwise("C").alias("label"))


def static(gaps: DataFrame, compress: bool = True) -> DataFrame:
    """Each gap by its sensor's split over all gaps."""
    cuts = static_split(gaps, compress=compress).select("sensor", "cut")
    return gaps.join(cuts, "sensor", "left").select("sensor", "pos", "gap", label(F.col("gap"), F.col("cut")).alias("label"))


def constant(gaps: DataFrame, value: str = "C") -> DataFrame:
    return gaps.select("sensor", "pos", "gap", F.lit(value).alias("label"))


def as_string(labels: DataFrame) -> DataFrame:
    """A sensor's labels as one string, in order."""
    marks = F.transform(F.array_sort(F.collect_list(F.struct("pos", "label"))), lambda x: x["label"])
    return labels.groupBy("sensor").agg(F.array_join(marks, "").alias("labels"))
