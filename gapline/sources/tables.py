"""Given tables as events and bit series of sensors. Times are whole microseconds, free of the session's zone."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from gapline.operators.slices import PLACES, running_sums
from gapline.session import written

EVENTS = T.StructType([T.StructField("event_id", T.LongType()), T.StructField("ts", T.TimestampNTZType()), T.StructField("user_id", T.LongType()), T.StructField("event_type", T.StringType()), T.StructField("value", T.DoubleType()), T.StructField("props", T.StringType())])


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def micros(ts: str) -> Column:
    """Microseconds since 1970 of a zone-free timestamp."""
    return F.expr(f"unix_date(cast({ts} as date)) * 86400000000L + (hour({ts}) * 3600L + minute({ts}) * 60L) * 1000000L + cast(extract(SECOND FROM {ts}) * 1000000 as bigint)")


def instant_events(spark: SparkSession, sf_dir: str, sensor: str = "event_type") -> DataFrame:
    """sensor, seq, start_us, finish_us; an event lasts no time. sensor: a column of ``events``, or ``all``."""
    key = F.lit("all") if sensor == "all" else F.col(sensor).cast("string")
    return table(spark, sf_dir, "events").select(key.alias("sensor"), F.col("event_id").alias("seq"), micros("ts").alias("start_us"), micros("ts").alias("finish_us"))


def lasting_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Events that last ``value`` seconds; they may overlap."""
    e = table(spark, sf_dir, "events").select(F.col("event_type").alias("sensor"), F.col("event_id").alias("seq"), micros("ts").alias("start_us"), "value")
    return e.select("sensor", "seq", "start_us", (F.col("start_us") + F.floor(F.col("value") * 1000) * 1000).alias("finish_us"))


def order_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    o = table(spark, sf_dir, "orders")
    return o.select(F.col("o_custkey").cast("string").alias("sensor"), F.col("o_orderkey").alias("seq"), micros("o_orderdate").alias("start_us"), micros("o_orderdate").alias("finish_us"))


def day_bits(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Days on which a supplier ships: sensor, at (day number). Days without are absent."""
    li = table(spark, sf_dir, "lineitem").select("l_suppkey", "l_shipdate")
    return li.select(F.col("l_suppkey").cast("string").alias("sensor"), F.expr("cast(unix_date(cast(l_shipdate as date)) as bigint)").alias("at")).distinct()


def bin_bits(spark: SparkSession, sf_dir: str, minutes: int = 15) -> DataFrame:
    """Bins of so many minutes with an event: sensor, at (bin number)."""
    e = table(spark, sf_dir, "events").select(F.col("event_type").alias("sensor"), F.floor(micros("ts") / F.lit(minutes * 60_000_000)).alias("at"))
    return e.distinct()


def judged_documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The texts with a label, source by source in order of doc_id: sensor, pos, gap (characters), truth, phase, since.

    A text of low quality is to stand out (S). phase: third of the source's texts; since: texts of that third before this one.
    """
    docs = table(spark, sf_dir, "documents").select(F.col("source").alias("sensor"), "doc_id", F.col("n_chars").cast("bigint").alias("gap")).where("sensor is not null and gap is not null")
    marks = table(spark, sf_dir, "labels").select("doc_id", F.when(F.col("quality") == 0, "S").otherwise("C").alias("truth"))
    rows = running_sums(docs.join(marks, "doc_id"), {"pos": F.lit(1)}, ["doc_id"], F.floor(F.col("doc_id") / F.lit(PLACES)), totals=True)
    third = F.expr("(pos - 1) * 3 div pos_all")
    return written(rows.select("sensor", "pos", "gap", "truth", third.cast("int").alias("phase"), F.expr("pos - 1 - ((pos - 1) * 3 div pos_all * pos_all + 2) div 3").alias("since")), "judged")


def read_text(spark: SparkSession, path: str, kind: str = "csv") -> DataFrame:
    """Events from CSV (with a header) or JSON lines, by a fixed schema."""
    reader = spark.read.schema(EVENTS)
    return reader.option("header", True).csv(path) if kind == "csv" else reader.json(path)


def write_labels(labels: DataFrame, path: str, day_of: str = "at_us", buckets: int = 64) -> None:
    """Labels as Parquet, partitioned by day and by a bucket of the sensor."""
    day = F.date_from_unix_date((F.col(day_of) / F.lit(86_400_000_000)).cast("int"))
    out = labels.withColumn("day", day).withColumn("bucket", F.pmod(F.xxhash64("sensor"), F.lit(buckets)).cast("int"))
    out.repartition("day", "bucket").sortWithinPartitions("sensor", "pos").write.mode("overwrite").partitionBy("day", "bucket").parquet(path)
