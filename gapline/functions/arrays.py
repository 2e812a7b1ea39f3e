"""Splits of array columns, in built-in functions; the SQL twins are in ``register``."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def best_cut(win: Column) -> Column:
    """struct(cut, m, n, score) of an array of gaps: one fold over the sorted values."""
    n = F.size(win).cast("bigint")
    y = F.aggregate(win, F.lit(0).cast("bigint"), lambda s, g: s + g)
    none = F.struct(F.lit(0).cast("bigint").alias("i"), F.lit(0).cast("bigint").alias("x"), F.lit(0.0).alias("best"), F.lit(None).cast("bigint").alias("cut"), F.lit(0).cast("bigint").alias("at"))

    def step(s: Column, g: Column) -> Column:
        m, x = s["i"] + 1, s["x"] + g
        d = (n * x - m * y).cast("double")
        score = F.when(m < n, d * d / (m * (n - m)).cast("double")).otherwise(F.lit(-1.0))
        better = score > s["best"]
        return F.struct(m.alias("i"), x.alias("x"), F.when(better, score).otherwise(s["best"]).alias("best"), F.when(better, g).otherwise(s["cut"]).alias("cut"), F.when(better, m).otherwise(s["at"]).alias("at"))

    out = lambda s: F.struct(s["cut"].alias("cut"), s["at"].alias("m"), s["i"].alias("n"), s["best"].alias("score"))
    return F.aggregate(F.array_sort(win), none, step, out)


def label(gap: Column, cut: Column) -> Column:
    """S above the cut, C otherwise and where there is none."""
    return F.when(gap > cut, "S").otherwise("C")


def ladder_lengths(w: int, min_window: int = 2) -> list[int]:
    """w, w/2, w/4, ... down to ``min_window``; two gaps at least."""
    out, k = [], 0
    while 2**k < w:
        if w >> k >= max(2, min_window):
            out.append(w >> k)
        k += 1
    if not out:
        raise ValueError("a window holds two gaps at least")
    return out


def suffix(win: Column, size: int) -> Column:
    """The latest ``size`` values, or all."""
    n = F.size(win)
    return F.slice(win, F.greatest(n - size + 1, F.lit(1)), F.lit(size))
