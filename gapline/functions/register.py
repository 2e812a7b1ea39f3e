"""SQL functions for users of the methods: a scalar, an aggregate and a table function."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import types as T
from pyspark.sql.functions import pandas_udf, udtf

from gapline.operators.kernels import SortedRing
from gapline.operators.split import best_cut_of


def split_cut(win: pd.Series) -> pd.Series:
    """Cut of an array of gaps; null where there is none."""
    out = [best_cut_of(np.sort(np.asarray(x, np.int64)))[0] if x is not None and len(x) else None for x in win]
    return pd.Series([None if c is None else int(c) for c in out], dtype="Int64")


def split_threshold(gap: pd.Series) -> int:
    """Cut of a group's gaps. Its groups must fit a task; ``split.static_split`` has no such bound."""
    cut = best_cut_of(np.sort(gap.dropna().to_numpy(np.int64)))[0]
    return None if cut is None else int(cut)


class LabelGaps:
    """label_gaps(TABLE(t) PARTITION BY sensor ORDER BY pos, w): simple labels of (sensor, pos, gap)."""

    def __init__(self):
        self.ring = None

    def eval(self, row, w: int):
        self.ring = self.ring or SortedRing(w)
        self.ring.push(row["gap"])
        cut = self.ring.best()[0]
        yield row["sensor"], row["pos"], row["gap"], "S" if cut is not None and row["gap"] > cut else "C"


def register(spark: SparkSession) -> None:
    kind = T.StructType([T.StructField("sensor", T.StringType()), T.StructField("pos", T.LongType()), T.StructField("gap", T.LongType()), T.StructField("label", T.StringType())])
    spark.udf.register("split_cut", pandas_udf(split_cut, T.LongType()))
    spark.udf.register("split_threshold", pandas_udf(split_threshold, T.LongType()))
    spark.udtf.register("label_gaps", udtf(LabelGaps, returnType=kind))
