"""Helpers shared by the corpus operators."""

from __future__ import annotations

import tempfile
import uuid
from collections.abc import Iterator

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

_OWN_FOLDER: list[str] = []


def pick(df: DataFrame, *names: str) -> DataFrame:
    """Exactly these columns, by case-sensitive name, whatever else the table holds."""
    at = df.columns
    bare = df.toDF(*(f"_{i}" for i in range(len(at))))
    return bare.select(*(F.col(f"_{at.index(n)}").alias(n) for n in names))


def scratch(spark: SparkSession, tag: str) -> str:
    """A new path in the folder that driver and executors share; it goes when the application ends."""
    root = spark.conf.get("spark.checkpoint.dir", None)
    if not root:
        if not _OWN_FOLDER:
            _OWN_FOLDER.append("file://" + tempfile.mkdtemp(prefix="gapline-shared-"))
        root = _OWN_FOLDER[0]
    path = f"{root.rstrip('/')}/{tag}-{uuid.uuid4().hex}"
    at = spark._jvm.org.apache.hadoop.fs.Path(path)
    at.getFileSystem(spark._jsc.hadoopConfiguration()).deleteOnExit(at)
    return path


def stored(df: DataFrame, tag: str) -> DataFrame:
    """Write a table to the shared folder and read it again: lineage ends there, and lost executors cost nothing."""
    spark = df.sparkSession
    path = scratch(spark, tag)
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def bounded(df: DataFrame, rows: int) -> DataFrame:
    """A table for the small side of a join: broadcast if a count proves it small, else left to the planner.

    ``df`` should be stored, so that the count is read from footers.
    """
    return F.broadcast(df) if df.count() <= rows else df


def parts_for(df: DataFrame, mb: int) -> int:
    """How many partitions of about ``mb`` MB the plan's size statistics ask for; at least the session's shuffle setting."""
    spark = df.sparkSession
    least = int(spark.conf.get("spark.sql.shuffle.partitions"))
    size = int(str(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))
    return max(least, min(size // (mb << 20), 100_000))


def trim() -> None:
    """Give freed memory back to the system; workers outlive their tasks, and other stages need the room."""
    import contextlib
    import ctypes

    with contextlib.suppress(AttributeError, OSError):
        ctypes.CDLL(None).malloc_trim(0)


_RESIDENT: list = [None, None]


def resident(key, make):
    """What a worker process keeps from task to task: one heavy object at a time, so that stages don't pile up."""
    if _RESIDENT[0] != key:
        _RESIDENT[:] = [None, None]
        trim()
        _RESIDENT[:] = [key, make()]
    return _RESIDENT[1]


#: Rows whose texts a worker judges at a time.
SLICE = 256


def kept_rows(docs: DataFrame, keep_texts, rows: int = SLICE) -> DataFrame:
    """The rows whose text ``keep_texts`` keeps, with all their columns.

    Only texts go to the workers and only truth values come back; the rows wait in the executor, which
    can spill them.

    keep_texts: made on the driver; takes an Arrow column of at most ``rows`` texts on a worker, gives a list of truth values.
    """
    import pyarrow as pa

    at = docs.columns.index("text")
    bare = docs.toDF(*(f"_{i}" for i in range(len(docs.columns))))

    def verdicts(columns: Iterator[pa.Array]) -> Iterator[pa.Array]:
        for texts in columns:
            found: list[bool] = []
            for k in range(0, len(texts), rows):
                found += keep_texts(texts.slice(k, rows))
            yield pa.array(found, pa.bool_())
        trim()

    keeps = F.arrow_udf(verdicts, "boolean", F.ArrowUDFType.SCALAR_ITER)
    return bare.where(keeps(F.col(f"_{at}"))).toDF(*docs.columns)
