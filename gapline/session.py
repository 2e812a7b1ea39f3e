"""Session helpers: what a job needs from the session it is given, and nothing fixed at start."""

from __future__ import annotations

import os
import tempfile
import threading
import uuid
import zipfile
from pathlib import Path

from pyspark.sql import DataFrame, SparkSession

_SHIPPED: dict[str, str] = {}
_SHIPPING = threading.Lock()


def ship(spark: SparkSession) -> SparkSession:
    """Send this package to the executors once per application, as ``--py-files`` would."""
    context = spark.sparkContext
    with _SHIPPING:
        if context.applicationId not in _SHIPPED:
            root = Path(__file__).resolve().parent
            target = os.path.join(tempfile.mkdtemp(prefix="gapline-"), "gapline_package.zip")
            with zipfile.ZipFile(target, "w") as z:
                for p in sorted(root.rglob("*.py")):
                    z.write(p, f"{root.name}/{p.relative_to(root)}")
            context.addPyFile(target)
            _SHIPPED[context.applicationId] = target
    return spark


_OWN: list[str] = []


def shared_folder(spark: SparkSession, tag: str) -> str:
    """A new path in the folder that driver and executors share (``spark.checkpoint.dir``); it goes when the application ends.

    Where the setting is unset, as in tests, a folder of this process takes its place.
    """
    root = spark.conf.get("spark.checkpoint.dir", None)
    if not root:
        if not _OWN:
            _OWN.append("file://" + tempfile.mkdtemp(prefix="gapline-shared-"))
        root = _OWN[0]
    path = f"{root.rstrip('/')}/{tag}-{uuid.uuid4().hex}"
    at = spark._jvm.org.apache.hadoop.fs.Path(path)
    at.getFileSystem(spark._jsc.hadoopConfiguration()).deleteOnExit(at)
    return path


def written(df: DataFrame, tag: str) -> DataFrame:
    """A table written to the shared folder and read again: lineage ends there, and lost executors cost nothing."""
    path = shared_folder(df.sparkSession, tag)
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def local_session(cores: str = "*", partitions: int = 8) -> SparkSession:
    """A session for tests and the bench; production code takes the session it is given."""
    spark = (
        SparkSession.builder.master(f"local[{cores}]")
        .appName("gapline")
        .config("spark.ui.enabled", "false")
        .config("spark.sql.shuffle.partitions", str(partitions))
        .config("spark.sql.session.timeZone", "UTC")
        .config("spark.driver.memory", "12g")
        .getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    return ship(spark)
