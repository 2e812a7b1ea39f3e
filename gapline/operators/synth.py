"""Generated gaps with known labels, drawn by integers only, so any engine gets the same rows."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Fixed values of the minimal-standard generator.
MULTIPLIER, MODULUS = 48271, 2147483647
DRAWS, SKIP = 12, 3


def noise(row: Column) -> Column:
    """Twelve draws summed and centred: about normal with deviation 1, in units of 1/1000; the chain starts from the row number."""
    start = F.struct(((row * 7919 + 104729) % MODULUS).alias("x"), F.lit(0).cast("bigint").alias("s"))

    def step(s: Column, k: Column) -> Column:
        x = s["x"] * MULTIPLIER % MODULUS
        return F.struct(x.alias("x"), (s["s"] + F.when(k > SKIP, F.floor(x * 1000 / F.lit(MODULUS))).otherwise(0)).cast("bigint").alias("s"))

    return F.aggregate(F.sequence(F.lit(1), F.lit(DRAWS + SKIP)), start, step, lambda s: s["s"]) - 500 * DRAWS


def synth(spark: SparkSession, n: int = 30_000, size: int = 10) -> DataFrame:
    """sensor, pos, gap (ms), truth: every ``size``-th gap is S; means 10 and 20 s, in the middle third 15 and 25 s, deviation 2 s."""
    pos = F.col("id") + 1
    truth = F.when(pos % size == 0, "S").otherwise("C")
    phase = F.expr(f"id * 3 div {n}")
    mean = F.when(truth == "S", 20_000).otherwise(10_000) + F.when(phase == 1, 5_000).otherwise(0)
    rows = spark.range(n).select(F.lit("synth").alias("sensor"), pos.alias("pos"), (mean + 2 * noise(pos)).cast("bigint").alias("gap"), truth.alias("truth"), phase.cast("int").alias("phase"))
    return rows


SYNTH_SQL = f"""
chain AS (
  SELECT i AS pos, 0 AS k, (i * 7919 + 104729) % {MODULUS} AS x, 0::BIGINT AS s FROM range(1, {{n}} + 1) t(i)
  UNION ALL
  SELECT pos, k + 1, x * {MULTIPLIER} % {MODULUS}, s + CASE WHEN k + 1 > {SKIP} THEN CAST(floor(CAST(x * {MULTIPLIER} % {MODULUS} * 1000 AS DOUBLE) / {MODULUS}) AS BIGINT) ELSE 0 END FROM chain WHERE k < {DRAWS + SKIP}
), synth AS (
  SELECT 'synth' AS sensor, pos, CASE WHEN pos % 10 = 0 THEN 'S' ELSE 'C' END AS truth, CAST(((pos - 1) * 3) // {{n}} AS INTEGER) AS phase,
    CAST((CASE WHEN pos % 10 = 0 THEN 20000 ELSE 10000 END) + (CASE WHEN ((pos - 1) * 3) // {{n}} = 1 THEN 5000 ELSE 0 END) + 2 * (s - {500 * DRAWS}) AS BIGINT) AS gap
  FROM chain WHERE k = {DRAWS + SKIP}
)"""


def synth_day(spark: SparkSession, n: int = 12_305) -> DataFrame:
    """A day of one sensor: groups of about 6 events in three regimes by day, and sparse events with gaps above 30 s by night.

    The numbers of the regimes are ours; total and class shares follow the hand-labelled day (about one
    separator for five connectors).
    """
    pos = F.col("id") + 1
    night = F.expr(f"id * 20 div {n}") == 19
    shift = F.expr(f"id * 60 div {n} div 19").cast("int")
    truth = F.when(night | (pos % 8 == 0), "S").otherwise("C")
    mean = F.when(night, 90_000).when(truth == "S", 14_000 + 3_000 * shift).otherwise(2_000 + 700 * shift)
    gap = F.greatest(F.lit(100), mean + F.when(night, 12).when(truth == "S", 1).otherwise(F.lit(0.4)) * noise(pos))
    return spark.range(n).select(F.lit("day").alias("sensor"), pos.alias("pos"), F.floor(gap).cast("bigint").alias("gap"), truth.alias("truth"), night.alias("night"))
