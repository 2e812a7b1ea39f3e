"""Accuracy and cost measures."""

from __future__ import annotations

import time
from collections.abc import Iterable
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def judged(pred: DataFrame, truth: DataFrame) -> DataFrame:
    return pred.select("sensor", "pos", "label").join(truth.select("sensor", "pos", "truth"), ["sensor", "pos"]).withColumn("ok", (F.col("label") == F.col("truth")).cast("int"))


def accuracy(pred: DataFrame, truth: DataFrame, by: list | None = None) -> DataFrame:
    """n and accuracy: right gaps over all gaps of the truth, per ``by``."""
    return judged(pred, truth).groupBy(*(by or [])).agg(F.count(F.lit(1)).alias("n"), F.round(F.avg("ok"), 6).alias("accuracy"))


def compare(methods: dict[str, DataFrame], truth: DataFrame, named: Iterable[DataFrame] = (), **within: Column) -> DataFrame:
    """method, n, accuracy, and accuracy within each named part of the truth's rows; the truth is met once by all methods. named: labels with their method."""
    each = [df.select(F.lit(name).alias("method"), "sensor", "pos", "label") for name, df in methods.items()]
    each = reduce(DataFrame.unionByName, each + [df.select("method", "sensor", "pos", "label") for df in named])
    met = each.join(truth.select("sensor", "pos", "truth", *(c.alias(name) for name, c in within.items())), ["sensor", "pos"])
    ok = (F.col("label") == F.col("truth")).cast("int")
    return met.groupBy("method").agg(F.count(F.lit(1)).alias("n"), F.round(F.avg(ok), 6).alias("accuracy"), *(F.round(F.avg(F.when(F.col(name), ok)), 6).alias(name) for name in within))


def stability(curve: DataFrame) -> DataFrame:
    """Spread of accuracy over windows, per method."""
    return curve.groupBy("method").agg(F.min("accuracy").alias("least"), F.max("accuracy").alias("most"), F.round(F.stddev_pop("accuracy"), 6).alias("deviation"))


def confusion(pred: DataFrame, truth: DataFrame) -> DataFrame:
    """A row a true label: how often each label was given."""
    return judged(pred, truth).groupBy("truth").pivot("label", ["C", "S"]).count().na.fill(0).withColumnsRenamed({"C": "as_c", "S": "as_s"})


def scores(pred: DataFrame, truth: DataFrame) -> DataFrame:
    """Precision and recall of separators, and balanced accuracy."""
    hit = lambda a, b: F.sum(((F.col("truth") == a) & (F.col("label") == b)).cast("int"))
    c = judged(pred, truth).agg(hit("S", "S").alias("ss"), hit("S", "C").alias("sc"), hit("C", "S").alias("cs"), hit("C", "C").alias("cc"))
    return c.select(F.round(F.col("ss") / (F.col("ss") + F.col("cs")), 6).alias("precision"), F.round(F.col("ss") / (F.col("ss") + F.col("sc")), 6).alias("recall"), F.round((F.col("ss") / (F.col("ss") + F.col("sc")) + F.col("cc") / (F.col("cc") + F.col("cs"))) / 2, 6).alias("balanced"))


def scan_cost(gaps: DataFrame, w: int, lengths: list[int]) -> DataFrame:
    """Values scanned for a gap, on average: by one window of w, and by all windows of a ladder."""
    ladder = sum((F.least("pos", F.lit(k)) for k in lengths), F.lit(0))
    return gaps.groupBy("sensor").agg(F.round(F.avg(F.least("pos", F.lit(w))), 6).alias("simple"), F.round(F.avg(ladder), 6).alias("ladder"))


def class_balance(truth: DataFrame) -> DataFrame:
    return truth.agg(F.count(F.lit(1)).alias("n"), F.sum((F.col("truth") == "S").cast("int")).alias("separators"), F.round(F.avg((F.col("truth") == "C").cast("int")), 6).alias("constant_accuracy"))


def sensor_summary(gaps: DataFrame) -> DataFrame:
    return gaps.groupBy("sensor").agg(F.count("gap").alias("n"), F.min("gap").alias("least"), F.max("gap").alias("most"), F.round(F.avg("gap"), 3).alias("mean"), F.round(F.stddev_samp("gap"), 2).alias("deviation"), F.round(F.percentile("gap", F.lit(0.5)), 3).alias("median"))


def throughput(df: DataFrame, rows: int) -> dict[str, float]:
    """Wall time of a whole plan into the noop sink, rows a second, and sensors served at 4 reads a second."""
    began = time.perf_counter()
    df.write.format("noop").mode("overwrite").save()
    s = time.perf_counter() - began
    return {"seconds": s, "per_second": rows / s, "sensors": rows / s / 4}
