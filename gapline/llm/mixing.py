"""Mixing sources to target weights [DataFrame functions only].

Words are counted per source, a share of all words is dealt out to the sources by weight, no source
above a multiple of its own size, and each document is then emitted floor(rate) times plus one more
time by a hash-seeded draw whose chance is the fraction.

Edge cases: a null or empty text has size 0 and takes no words (its draw still decides its copies);
null sources form one source, ranked last; rows that repeat a doc_id share one draw; a source without
words has target 0; an empty table gives an empty result. Reruns give the same copies.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import bounded, pick, stored

WEIGHTS = (5, 2, 1)
SHARE = 1.5
CAP = 2
SEED = "mix-1"
#: Sources up to this number are broadcast; beyond it the planner joins by shuffle.
SOURCES_BROADCAST = 200_000


def word_count(text: Column) -> Column:
    return F.coalesce(F.regexp_count(text, F.lit(r"[^\x20\x09-\x0D]+")), F.lit(0)).cast("long")


def draw(doc_id: Column, seed: str) -> Column:
    """A number in [0, 1) from the first 52 bits of a digest."""
    key = F.concat(F.lit(seed + ":"), F.coalesce(doc_id.cast("string"), F.lit("null")))
    return F.conv(F.substring(F.md5(key), 1, 13), 16, 10).cast("long") / F.lit(float(1 << 52))


def targets(sizes: DataFrame, weights=WEIGHTS, share: float = SHARE, cap: int = CAP) -> DataFrame:
    """source, source_size, target: dealt by weight, capped at ``cap`` times the source, the excess dealt again.

    Sources are filled in the order of cap per weight, so the capped ones are a prefix and one running
    sum finds the level of the rest. The window runs over one row per source.
    """
    per = sizes.groupBy("source").agg(F.sum("size").alias("source_size"))
    by_name = Window.orderBy(F.col("source").asc_nulls_last())
    turn = (F.row_number().over(by_name) - 1) % len(weights)
    weight = F.element_at(F.array(*(F.lit(w) for w in weights)), (turn + 1).cast("int"))
    per = per.withColumn("rank", F.row_number().over(by_name)).withColumn("weight", weight.cast("long"))
    fill = Window.orderBy(F.col("source_size") * float(cap) / F.col("weight"), "rank")
    every = Window.orderBy(F.lit(0)).rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    earlier = fill.rowsBetween(Window.unboundedPreceding, -1)
    per = per.select(
        "source", "source_size", "weight", F.row_number().over(fill).alias("turn"),
        (F.sum("source_size").over(every) * F.lit(share) - F.coalesce(F.sum(F.col("source_size") * cap).over(earlier), F.lit(0))).alias("left"),
        (F.sum("weight").over(every) - F.coalesce(F.sum("weight").over(earlier), F.lit(0))).alias("sharers"),
    )
    own_cap = (F.col("source_size") * cap).cast("double")
    free = F.when(own_cap > F.col("weight") * F.col("left") / F.col("sharers"), F.struct("turn", "left", "sharers"))
    per = per.withColumn("level", F.min(free).over(every))
    dealt = F.col("weight") * F.col("level.left") / F.col("level.sharers")
    return per.select("source", "source_size", F.when(F.col("level").isNull() | (own_cap <= dealt), own_cap).otherwise(dealt).alias("target"))


def copies(target: Column, source_size: Column, doc_id: Column, seed: str) -> Column:
    rate = F.when(source_size > 0, target / source_size).otherwise(F.lit(0.0))
    return (F.floor(rate) + (draw(doc_id, seed) < rate - F.floor(rate)).cast("long")).cast("long")


def mix_table(docs: DataFrame, weights=WEIGHTS, share: float = SHARE, cap: int = CAP, seed: str = SEED) -> DataFrame:
    """doc_id, size, source_size, target, copies, taken for every document."""
    sizes = stored(pick(docs, "doc_id", "source", "text").select("doc_id", "source", word_count(F.col("text")).alias("size")), "mix-sizes")
    plan = bounded(stored(targets(sizes, weights, share, cap).withColumnRenamed("source", "of"), "mix-plan"), SOURCES_BROADCAST)
    joined = sizes.join(plan, sizes["source"].eqNullSafe(plan["of"]))
    n = copies(F.col("target"), F.col("source_size"), F.col("doc_id"), seed)
    return joined.select("doc_id", "size", "source_size", "target", n.alias("copies"), (F.col("size") * n).alias("taken"))


def mixed(docs: DataFrame, weights=WEIGHTS, share: float = SHARE, cap: int = CAP, seed: str = SEED) -> DataFrame:
    """The mixture itself: every document as often as it is taken, with all its columns. Texts aren't shuffled."""
    at = docs.columns
    bare = docs.toDF(*(f"_{i}" for i in range(len(at))))
    col = {n: F.col(f"_{at.index(n)}") for n in ("doc_id", "source", "text")}
    sizes = bare.select(col["source"].alias("source"), word_count(col["text"]).alias("size"))
    plan = bounded(stored(targets(sizes, weights, share, cap).withColumnRenamed("source", "of"), "mix-plan"), SOURCES_BROADCAST)
    n = copies(F.col("target"), F.col("source_size"), col["doc_id"], seed)
    out = bare.join(plan, col["source"].eqNullSafe(F.col("of"))).withColumn("n", n.cast("int")).where("n > 0")
    out = out.withColumn("copy", F.explode(F.sequence(F.lit(1), F.col("n"))))
    return out.select(*(F.col(f"_{i}").alias(c) for i, c in enumerate(at)))


MIX_SQL = r"""
WITH sizes AS (
  SELECT doc_id, source, CAST(coalesce(len(regexp_extract_all(text, '[^\x20\x09-\x0D]+')), 0) AS BIGINT) AS size FROM documents
), per AS (
  SELECT source, CAST(sum(size) AS BIGINT) AS source_size, row_number() OVER (ORDER BY source NULLS LAST) AS rank FROM sizes GROUP BY source
), weighed AS (
  SELECT *, CASE (rank - 1) % 3 WHEN 0 THEN 5 WHEN 1 THEN 2 ELSE 1 END AS weight FROM per
), filled AS (
  SELECT *, row_number() OVER o AS turn,
    CAST(sum(source_size) OVER () AS DOUBLE) * 1.5::DOUBLE - coalesce(CAST(sum(source_size * 2) OVER (o ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS DOUBLE), 0) AS left_over,
    CAST(sum(weight) OVER () - coalesce(sum(weight) OVER (o ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS DOUBLE) AS sharers
  FROM weighed WINDOW o AS (ORDER BY source_size * 2.0::DOUBLE / weight, rank)
), level AS (
  SELECT left_over AS lo, sharers AS sh FROM filled WHERE CAST(source_size * 2 AS DOUBLE) > weight * left_over / sharers ORDER BY turn LIMIT 1
), plan AS (
  SELECT source, source_size, CASE WHEN lo IS NULL OR CAST(source_size * 2 AS DOUBLE) <= weight * lo / sh THEN CAST(source_size * 2 AS DOUBLE) ELSE weight * lo / sh END AS target
  FROM filled LEFT JOIN level ON true
), rated AS (
  SELECT s.doc_id, s.size, p.source_size, p.target, CASE WHEN p.source_size > 0 THEN p.target / p.source_size ELSE 0.0 END AS rate,
    CAST(('0x' || substr(md5('mix-1:' || coalesce(CAST(s.doc_id AS VARCHAR), 'null')), 1, 13)) AS BIGINT) / 4503599627370496.0::DOUBLE AS u
  FROM sizes s JOIN plan p ON s.source IS NOT DISTINCT FROM p.source
), taken AS (
  SELECT *, CAST(floor(rate) + CASE WHEN u < rate - floor(rate) THEN 1 ELSE 0 END AS BIGINT) AS copies FROM rated
)
SELECT doc_id, size, source_size, target, copies, size * copies AS taken FROM taken
"""


def op6_mixing(spark, sf_dir):
    return mix_table(spark.read.parquet(f"{sf_dir}/documents.parquet"))
