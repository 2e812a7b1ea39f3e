"""What the exact split is compared with: Lloyd iterations, two micro-cluster stream methods, a mean-change test, charts."""

from __future__ import annotations

import bisect
import math
from collections.abc import Callable
from functools import partial

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from gapline.functions.arrays import best_cut, label
from gapline.operators.kernels import MATRIX_VALUES, chunked, rolled
from gapline.operators.slices import PLACES, running_sums, small
from gapline.operators.split import window_arrays
from gapline.session import written

#: One-sided normal quantiles of the levels 0.1, 0.01 and 0.001 (fixed values).
QUANTILES = {0.1: 1.2816, 0.01: 2.3263, 0.001: 3.0902}
#: Entries that a matrix of the micro-cluster methods' macro steps holds.
MICRO_VALUES = 1 << 17


def _lloyd(win: Column, start: Column, max_iter: int) -> Column:
    """struct(bar, iters, done): 2-means in one dimension is a threshold; a step moves it to the middle of the means on both sides."""

    def step(s: Column, _: Column) -> Column:
        low, high = F.filter(win, lambda g: g <= s["bar"]), F.filter(win, lambda g: g > s["bar"])
        total = lambda a: F.aggregate(a, F.lit(0).cast("bigint"), lambda t, g: t + g)
        to = (total(low) / F.size(low) + total(high) / F.size(high)) / 2
        stop = (F.size(low) == 0) | (F.size(high) == 0)
        moved = F.when(stop, s["bar"]).otherwise(to)
        one = F.struct(moved.alias("bar"), (s["iters"] + 1).alias("iters"), (stop | (moved == s["bar"])).alias("done"))
        return F.when(s["done"], s).otherwise(one)

    first = F.struct(start.cast("double").alias("bar"), F.lit(0).alias("iters"), F.lit(False).alias("done"))
    return F.aggregate(F.sequence(F.lit(1), F.lit(max_iter)), first, step)


#: Fixed values of the generator that random starts are drawn by, from place and seed.
DRAW = (48271, 69621, 2147483647)


def lloyd(gaps: DataFrame, w: int, init: str = "minmax", max_iter: int | None = None, seed: int = 0) -> DataFrame:
    """sensor, pos, gap, label, iters, bar, win: 2-means on each window. init: minmax, first_two, quantile or random (two draws by seed).

    Without ``max_iter`` a window is iterated until it is stable: each step but the last lowers the squares,
    so w + 1 steps always reach that.
    """
    rows = window_arrays(gaps, w)
    at = lambda i: F.element_at("win", i)
    quarter = lambda q: F.element_at(F.array_sort("win"), F.expr(f"cast(floor((size(win) - 1) * {q}) as int) + 1"))
    draw = lambda k: at((F.pmod(F.pmod(F.col("pos") * DRAW[0] + (seed * 2 + k + 1) * DRAW[1], F.lit(DRAW[2])), F.size("win")) + 1).cast("int"))
    mean2 = {
        "minmax": (F.array_min("win") + F.array_max("win")) / 2,
        "first_two": (at(1) + F.coalesce(F.try_element_at("win", F.lit(2)), at(1))) / 2,
        "quantile": (quarter(0.25) + quarter(0.75)) / 2,
        "random": (draw(0) + draw(1)) / 2,
    }[init]
    rows = rows.withColumn("b", _lloyd(F.col("win"), mean2, max_iter or w + 1))
    split = (F.array_max("win") > F.col("b.bar")) & (F.array_min("win") <= F.col("b.bar"))
    label_ = F.when(split & (F.col("gap") > F.col("b.bar")), "S").otherwise("C")
    return rows.select("sensor", "pos", "gap", label_.alias("label"), F.col("b.iters").alias("iters"), F.when(split, F.col("b.bar")).alias("bar"), "win")


def sse(win: Column, bar: Column) -> Column:
    """Squares within both sides of a threshold; all in one cluster where it is null. Sums are whole numbers of 38 digits."""

    def side(keep) -> Column:
        a = F.filter(win, keep)
        whole = lambda f: F.aggregate(a, F.lit(0).cast("decimal(38,0)"), lambda t, g: (t + f(g.cast("decimal(18,0)"))).cast("decimal(38,0)"))
        x = whole(lambda g: g).cast("double")
        return F.when(F.size(a) > 0, whole(lambda g: g * g).cast("double") - x * x / F.size(a)).otherwise(0.0)

    bar = F.coalesce(bar.cast("double"), F.lit(float("inf")))
    return side(lambda g: g <= bar) + side(lambda g: g > bar)


def _over(bar: str | Column) -> Column:
    bar = F.col(bar) if isinstance(bar, str) else bar
    return F.size(F.filter("win", lambda g: g > bar))


#: By how much squares must exceed the exact cut's to count as worse: double rounding stays below.
SLACK = 1e-6


def lloyd_vs_exact(gaps: DataFrame, w: int, init: str = "minmax") -> DataFrame:
    """Per sensor: windows, windows where Lloyd ends with the exact cut's partition, windows where its squares are worse, mean and largest number of steps, values scanned a window by Lloyd and by the exact scan."""
    rows = lloyd(gaps, w, init).withColumn("cut", best_cut(F.col("win"))["cut"])
    same = F.coalesce((_over("bar") == _over("cut")).cast("int"), (F.col("bar").isNull() & F.col("cut").isNull()).cast("int"))
    worse = (sse(F.col("win"), F.col("bar")) > sse(F.col("win"), F.col("cut")) * (1 + SLACK) + SLACK).cast("int")
    n = F.size("win")
    return rows.groupBy("sensor").agg(
        F.count(F.lit(1)).alias("windows"), F.sum(same).alias("same"), F.sum(worse).alias("worse"), F.round(F.avg("iters"), 6).alias("mean_iters"), F.max("iters").alias("max_iters"),
        F.round(F.avg(F.col("iters") * n), 6).alias("scanned_lloyd"), F.round(F.avg(n), 6).alias("scanned_exact"),
    )


def _lloyd_rows(bar: np.ndarray, v: np.ndarray, x: np.ndarray, n: np.ndarray) -> np.ndarray:
    """How many values of each sorted window lie at or below its stable threshold. x: sums of the first 0, 1, ... values."""
    bar, live = bar.copy(), np.arange(len(v))
    below = lambda rows: np.minimum((v[rows] <= bar[rows, None]).sum(axis=1), n[rows])
    for _ in range(v.shape[1] + 1):
        k, size = below(live), n[live]
        inside = (k > 0) & (k < size)
        live, k, size = live[inside], k[inside], size[inside]
        low, all_ = x[live, k], x[live, size]
        to = (low.astype(np.float64) / k + (all_ - low).astype(np.float64) / (size - k)) / 2
        moved = to != bar[live]
        bar[live] = to
        live = live[moved]
        if not len(live):
            break
    return below(np.arange(len(v)))


def _squares(k: np.ndarray, n: np.ndarray, x: np.ndarray, xx: np.ndarray) -> np.ndarray:
    """Squares within both sides of a window cut after ``k`` of its sorted values, from whole sums."""
    rows, out = np.arange(len(k)), np.zeros(len(k))
    for a, b in ((np.zeros_like(k), k), (k, n)):
        m, s, q = b - a, (x[rows, b] - x[rows, a]).astype(np.float64), (xx[rows, b] - xx[rows, a]).astype(np.float64)
        out += np.where(m > 0, q - s * s / np.maximum(m, 1), 0.0)
    return out


def random_starts(gap: np.ndarray, pos: np.ndarray, first: int, w: int, seeds: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """For the windows that end at ``first`` and later: whether seeds end in unequal partitions, how many end worse than the exact cut, the relative spread of squares."""
    top, none, worse, spread = np.iinfo(np.int64).max, [], [], []
    view = np.lib.stride_tricks.sliding_window_view(np.concatenate([np.full(w - 1, top), gap]), w)[first:]
    many, pos = np.minimum(np.arange(first + 1, len(gap) + 1), w), pos[first:]
    most = max(abs(int(gap.max(initial=0))), abs(int(gap.min(initial=0))))
    kind = np.int64 if most * most * w < 1 << 62 else object
    cut = rolled(gap, first, w)[:2]
    step = max(1, MATRIX_VALUES // w)
    for a in range(0, len(view), step):
        raw, n, rows = view[a : a + step], many[a : a + step], np.arange(len(view[a : a + step]))
        v = np.sort(raw, axis=1)
        real = np.where(v < top, v, 0).astype(kind)
        x, xx = (np.concatenate([np.zeros((len(v), 1), kind), np.cumsum(s, axis=1)], axis=1) for s in (real, real * real))
        m = np.where(cut[1][a : a + step] > 0, np.minimum((v <= cut[0][a : a + step, None]).sum(axis=1), n), n)
        best, overs, ds = _squares(m, n, x, xx), [], []
        for seed in range(seeds):
            draw = [raw[rows, w - n + (pos[a : a + step] * DRAW[0] + (seed * 2 + j + 1) * DRAW[1]) % DRAW[2] % n] for j in range(2)]
            k = _lloyd_rows((draw[0] + draw[1]) / 2, v, x, n)
            k = np.where(k > 0, k, n)
            overs.append(n - k)
            ds.append(_squares(k, n, x, xx))
        overs, ds = np.stack(overs), np.stack(ds)
        none.append(overs.max(axis=0) != overs.min(axis=0))
        worse.append((ds > best * (1 + SLACK) + SLACK).sum(axis=0))
        spread.append(np.where(best > 0, (ds.max(axis=0) - ds.min(axis=0)) / np.where(best > 0, best, 1.0), 0.0))
    return tuple(np.concatenate(c) if c else np.zeros(0) for c in (none, worse, spread))


def init_sensitivity(gaps: DataFrame, w: int, seeds: int = 5, chunk: int = 20_000) -> DataFrame:
    """Per sensor over random starts: share of windows whose partitions differ between seeds, share of runs with worse squares than the exact cut, largest relative spread of squares.

    Windows are iterated until stable, many at a time, as matrices over chunks of places; a chunk gives one row of sums.
    """

    def run(table: pa.Table) -> pa.Table:
        table = table.sort_by("pos")
        ahead = int(np.searchsorted(table["home"].to_numpy(), table["chunk"][0].as_py()))
        unequal, worse, spread = random_starts(table["gap"].to_numpy(), table["pos"].to_numpy(), ahead, w, seeds)
        values = (len(unequal), int(unequal.sum()), int(worse.sum()), float(spread.max(initial=0.0)))
        return pa.table({"sensor": table["sensor"].slice(0, 1), **{name: pa.array([x]) for name, x in zip(("windows", "unequal", "worse", "spread"), values, strict=True)}})

    each = chunked(gaps, w, chunk).groupBy("sensor", "chunk").applyInArrow(run, "sensor string, windows bigint, unequal bigint, worse bigint, spread double")
    n = F.sum("windows")
    return each.groupBy("sensor").agg(F.round(F.sum("unequal") / n, 6).alias("unequal"), F.round(F.sum("worse") / n / seeds, 6).alias("worse"), F.round(F.max("spread"), 4).alias("most_spread"))


def lloyd_static(gaps: DataFrame, by: str = "sensor", max_iter: int | None = None) -> DataFrame:
    """by, bar, iters: 2-means over all gaps of each series, until stable; each step is one aggregation of the counted gaps.

    Only thresholds are carried over, a row a series, by a table in the shared folder.
    """
    counts = gaps.groupBy(by, "gap").agg(F.count(F.lit(1)).alias("k"))
    bars = counts.groupBy(by).agg(((F.min("gap") + F.max("gap")) / 2).alias("bar")).withColumn("iters", F.lit(0)).withColumn("done", F.lit(False))
    low, step = F.col("gap") <= F.col("bar"), 0
    mean = lambda side: F.sum(F.when(side, F.col("gap") * F.col("k"))) / F.sum(F.when(side, F.col("k")))
    while max_iter is None or step < max_iter:
        step += 1
        moved = counts.join(small(bars) if step > 1 else bars, by).groupBy(by, "bar", "iters", "done").agg(((mean(low) + mean(~low)) / 2).alias("to"))
        to = F.coalesce(F.when(F.col("done"), F.col("bar")).otherwise(F.col("to")), F.col("bar"))
        bars = moved.select(by, to.alias("bar"), (F.col("iters") + (~F.col("done")).cast("int")).alias("iters"), (F.col("done") | (to == F.col("bar"))).alias("done"))
        bars = written(bars, "thresholds")
        if not bars.where("not done").take(1):
            break
    return bars.select(by, F.round("bar", 6).alias("bar"), "iters")


def shift_sums(gap: np.ndarray, first: int, w: int, rank: bool) -> tuple[np.ndarray, ...]:
    """For the windows that end at ``first`` and later: size n, n (n - 1) times the variance, n times the last gap's distance from the mean and, with ``rank``, the share of gaps at least as large (1 where it isn't above the mean). Sums are whole numbers."""
    most = max(abs(int(gap.max(initial=0))), abs(int(gap.min(initial=0))))
    g = gap if most * most * w * w < 1 << 62 else gap.astype(object)
    stop = np.arange(first + 1, len(gap) + 1)
    n = np.minimum(stop, w)
    sums = (np.concatenate([np.zeros(1, g.dtype), np.cumsum(v)]) for v in (g, g * g))
    x, xx = (v[stop] - v[stop - n] for v in sums)
    last = g[first:]
    spread, off, share = (n * xx - x * x).astype(np.float64), (n * last - x).astype(np.float64), np.ones(len(n))
    if rank:
        low, step = np.iinfo(np.int64).min, max(1, MATRIX_VALUES // w)
        view = np.lib.stride_tricks.sliding_window_view(np.concatenate([np.full(w - 1, low), gap]), w)[first:]
        for a in range(0, len(n), step):
            at = slice(a, a + step)
            share[at] = np.count_nonzero(view[at] >= gap[first:][at, None], axis=1) / n[at]
        share[gap[first:] <= x.astype(np.float64) / n] = 1.0
    return n, spread, off, share


def shift_scores(gaps: DataFrame, w: int, p: tuple[str, ...] = ("rank", "normal", "mean_se"), chunk: int = 20_000) -> DataFrame:
    """sensor, pos, gap and, for each reading of the test, a number that is compared with a level.

    share: of the window's gaps those at least as large, 1 where the gap isn't above their mean. z_normal, z_mean_se: the
    gap's distance from the mean in deviations and in standard errors, null where there is no deviation.
    """

    def run(table: pa.Table) -> pa.Table:
        table = table.sort_by("pos")
        first = int(np.searchsorted(table["home"].to_numpy(), table["chunk"][0].as_py()))
        out = table.slice(first).select(["sensor", "pos", "gap"])
        if out.num_rows:
            columns = shift_sums(table["gap"].to_numpy(), first, w, "rank" in p)
        else:
            columns = (np.zeros(0, np.int64), *(np.zeros(0) for _ in range(3)))
        for name, c in zip(("n", "spread", "off", "share"), columns, strict=True):
            out = out.append_column(name, pa.array(c))
        return out

    seen = chunked(gaps, w, chunk).groupBy("sensor", "chunk").applyInArrow(run, "sensor string, pos bigint, gap bigint, n bigint, spread double, off double, share double")
    deviation, usable = F.sqrt(F.col("spread") / (F.col("n") * (F.col("n") - 1))), (F.col("n") > 1) & (F.col("spread") > 0)
    by = {
        "rank": F.col("share"),
        "normal": F.when(usable, F.col("off") / F.col("n") / deviation).alias("z_normal"),
        "mean_se": F.when(usable, F.col("off") / F.col("n") / (deviation / F.sqrt(F.col("n")))).alias("z_mean_se"),
    }
    return seen.select("sensor", "pos", "gap", *(c for name, c in by.items() if name in p))


def shift_label(alpha: float, p: str) -> Column:
    """The label by one reading and level of the scores."""
    hit = F.col("share") < alpha if p == "rank" else F.col(f"z_{p}") > QUANTILES[alpha]
    return F.when(hit, "S").otherwise("C")


def mean_shift(gaps: DataFrame, w: int, alpha: float, p: str = "rank") -> DataFrame:
    """S if the one-sided p-value of the gap in its window is below alpha. rank: share of window gaps at least as large (and above the mean); normal: by deviations; mean_se: by standard errors."""
    return shift_scores(gaps, w, (p,)).select("sensor", "pos", "gap", shift_label(alpha, p).alias("label"))


def _past(gaps: DataFrame, places: int) -> DataFrame:
    """sensor, pos, gap, x, n: sum and number of the gaps before each, by slices of places."""
    sums = running_sums(gaps.select("sensor", "pos", "gap"), {"x": F.col("gap"), "n": F.lit(1)}, ["pos"], F.expr(f"(pos - 1) div {places}"))
    return sums.withColumns({"x": F.col("x") - F.col("gap"), "n": F.col("n") - 1})


def running_mean(gaps: DataFrame, factor: float = 2.0, places: int = PLACES) -> DataFrame:
    """S if the gap is above ``factor`` times the mean of the gaps before it; the first is C."""
    above = (F.col("n") > 0) & (F.col("gap") * F.col("n") > F.col("x") * factor)
    return _past(gaps, places).select("sensor", "pos", "gap", F.when(above, "S").otherwise("C").alias("label"))


#: Thousandths in which charts count.
UNIT = 1000


def chart(steps: np.ndarray, start: np.ndarray, h: int) -> tuple[np.ndarray, list[np.ndarray]]:
    """Ends of a chart that begins at each of ``start``, and for the steps whether it signals, start by start.

    Starts that meet go on as one, and all meet where the sum falls to zero or signals.
    """
    lanes, of = np.unique(start, return_inverse=True)
    signals = []
    for x in steps.tolist():
        lanes = np.maximum(lanes + x, 0)
        hit = lanes > h
        signals.append(hit[of])
        lanes = np.where(hit, 0, lanes)
        if len(lanes) > 1:
            lanes, to = np.unique(lanes, return_inverse=True)
            of = to[of]
    return lanes[of], signals


def cusum(gaps: DataFrame, k: float = 0.5, h: float = 2.0, places: int = PLACES) -> DataFrame:
    """Upper chart on gaps in units of the mean before them: the sum of (gap / mean - 1 - k), never below zero; above h it signals S and starts anew.

    Sums are whole thousandths (each step rounded down), so a chart has h * 1000 + 1 states. Chunks of places
    are run from every state at once, their state maps are composed, one row a chunk, and then each chunk
    is run from the state it begins in; so a long sensor is many tasks.
    """
    top, drift = int(h * UNIT), int((1 + k) * UNIT)
    share = F.expr(f"cast(cast(gap as decimal(19,0)) * cast(n as decimal(15,0)) * {UNIT} as decimal(38,0)) div x")
    step = F.least(F.when(F.col("x") > 0, share).otherwise(F.lit(UNIT)), F.lit(1 << 40)) - drift
    rows = _past(gaps, places).select("sensor", "pos", "gap", step.alias("step"), F.expr(f"(pos - 1) div {places}").alias("chunk"))

    def maps(table: pa.Table) -> pa.Table:
        table = table.sort_by("pos")
        ends, _ = chart(table["step"].to_numpy(), np.arange(top + 1), top)
        ends = ends[:1] if (ends == ends[0]).all() else ends
        return pa.table({"sensor": table["sensor"].slice(0, 1), "chunk": table["chunk"].slice(0, 1), "ends": pa.array([ends.tolist()], pa.list_(pa.int64()))})

    def run(table: pa.Table) -> pa.Table:
        table = table.sort_by("pos")
        _, signals = chart(table["step"].to_numpy(), table["begin"].to_numpy()[:1], top)
        labels = np.where(np.array([s[0] for s in signals], bool), "S", "C")
        return table.select(["sensor", "pos", "gap"]).append_column("label", pa.array(labels.tolist(), pa.string()))

    def compose(table: pa.Table) -> pa.Table:
        table = table.sort_by("chunk")
        begin, state = [], 0
        for ends in table["ends"].to_pylist():
            begin.append(state)
            state = ends[state if len(ends) > 1 else 0]
        return table.select(["sensor", "chunk"]).append_column("begin", pa.array(begin, pa.int64()))

    mapped = rows.groupBy("sensor", "chunk").applyInArrow(maps, "sensor string, chunk bigint, ends array<bigint>")
    begins = mapped.groupBy("sensor").applyInArrow(compose, "sensor string, chunk bigint, begin bigint")
    return rows.join(begins, ["sensor", "chunk"]).groupBy("sensor", "chunk").applyInArrow(run, "sensor string, pos bigint, gap bigint, label string")


def macro_step(centres: np.ndarray, weights: np.ndarray, macro: str = "lloyd") -> tuple[float, int]:
    """Threshold of the weighted 2-means of micro-cluster centres, and its iterations: Lloyd from the ends until stable, or the exact cut."""
    order = np.argsort(centres, kind="stable")
    c, w = centres[order], weights[order]
    if len(c) < 2 or c[0] == c[-1]:
        return math.inf, 0
    n, x = np.cumsum(w), np.cumsum(w * c)
    if macro == "exact":
        score = (x[:-1] - n[:-1] * x[-1] / n[-1]) ** 2 / (n[:-1] * (n[-1] - n[:-1]))
        k = int(np.argmax(score))
        return (c[k] + c[k + 1]) / 2, 1
    bar = (c[0] + c[-1]) / 2
    for steps in range(1, len(c) + 2):  # a partition never comes back, so there are at most as many steps
        k = int(np.searchsorted(c, bar, "right"))
        if k in (0, len(c)):
            break
        to = (x[k - 1] / n[k - 1] + (x[-1] - x[k - 1]) / (n[-1] - n[k - 1])) / 2
        if to == bar:
            break
        bar = to
    return bar, steps


def macro_bar(centres: np.ndarray, weights: np.ndarray, macro: str = "lloyd") -> float:
    return macro_step(centres, weights, macro)[0]


def macro_rows(c: np.ndarray, w: np.ndarray, macro: str = "lloyd") -> tuple[np.ndarray, np.ndarray]:
    """What ``macro_step`` gives for each row of centres and weights; a row is in order of its centres, and entries without weight are left out."""
    keep = w > 0
    many = keep.sum(axis=1)
    if (keep[:, :-1] < keep[:, 1:]).any():
        order = np.argsort(~keep, axis=1, kind="stable")
        c, w = np.take_along_axis(c, order, axis=1), np.take_along_axis(w, order, axis=1)
    bar, steps = np.full(len(c), math.inf), np.zeros(len(c), np.int64)
    if not many.any():
        return bar, steps
    rows = np.arange(len(c))
    live = rows[(many > 1) & (c[:, 0] != c[rows, np.maximum(many - 1, 0)])]
    n, x = np.cumsum(w, axis=1), np.cumsum(w * c, axis=1)
    ends_n, ends_x = n[:, -1], x[:, -1]
    if macro == "exact":
        for i in live:
            m, y = n[i, : many[i] - 1], x[i, : many[i] - 1]
            k = int(np.argmax((y - m * ends_x[i] / ends_n[i]) ** 2 / (m * (ends_n[i] - m))))
            bar[i], steps[i] = (c[i, k] + c[i, k + 1]) / 2, 1
        return bar, steps
    bar[live] = (c[live, 0] + c[live, many[live] - 1]) / 2
    while len(live):
        steps[live] += 1
        at, low, high = bar[live], np.zeros(len(live), np.int64), many[live]
        while (open_ := low < high).any():
            mid = (low + high) // 2
            below = open_ & (c[live, np.minimum(mid, many[live] - 1)] <= at)
            low, high = np.where(below, mid + 1, low), np.where(open_ & ~below, mid, high)
        inside = (low > 0) & (low < many[live])
        live, at, k = live[inside], at[inside], low[inside] - 1
        nk, xk = n[live, k], x[live, k]
        to = (xk / nk + (ends_x[live] - xk) / (ends_n[live] - nk)) / 2
        bar[live] = to
        live = live[(to != at) & (steps[live] <= many[live])]
    return bar, steps


class MicroClusters:
    """CluStream's online part in one dimension: (count, sum, squares, times, squared times) of at most k clusters.

    Clusters are held in order of their centres, those with the same centre by age, so the nearest is found by bisection.
    """

    def __init__(self, h: int, k: int = 100, t: float = 2.0):
        self.h, self.k, self.t, self.born = h, k, t, 0
        self.centres, self.counts, self.stamps, self.rest = [], [], [], []

    def _put(self, f: list, age: int) -> None:
        n, mean = f[0], f[3] / f[0]
        c = f[1] / n
        i = bisect.bisect_left(self.centres, c)
        while i < len(self.centres) and self.centres[i] == c and self.rest[i][1] < age:
            i += 1
        self.centres.insert(i, c)
        self.counts.insert(i, n)
        self.stamps.insert(i, mean + math.sqrt(max(0.0, f[4] / n - mean * mean)))
        self.rest.insert(i, (f, age))

    def _take(self, i: int) -> tuple[list, int]:
        del self.centres[i], self.counts[i], self.stamps[i]
        return self.rest.pop(i)

    def _nearest(self, g: float) -> int:
        """The cluster whose centre is nearest; of several the oldest."""
        c = self.centres
        right = bisect.bisect_left(c, g)
        left, most = right - 1, len(c)
        best = min(abs(c[i] - g) for i in (left, right) if 0 <= i < most)
        near = []
        while left >= 0 and abs(c[left] - g) == best:
            near.append(left)
            left -= 1
        while right < most and abs(c[right] - g) == best:
            near.append(right)
            right += 1
        return near[0] if len(near) == 1 else min(near, key=lambda i: self.rest[i][1])

    def push(self, g: float, now: int) -> None:
        new, c = [1.0, g, g * g, float(now), float(now * now)], self.centres
        if len(c) >= 2:
            i = self._nearest(g)
            f = self.rest[i][0]
            if f[0] > 1:
                radius = self.t * math.sqrt(max(0.0, f[2] / f[0] - c[i] ** 2))
            else:
                radius = min(abs(c[j] - c[i]) for j in (i - 1, i + 1) if 0 <= j < len(c))
            if abs(c[i] - g) <= radius:
                f, age = self._take(i)
                self._put([a + b for a, b in zip(f, new, strict=True)], age)
                return
        if len(c) >= self.k:
            least = min(self.stamps)
            if least < now - self.h:
                self._take(min((i for i, s in enumerate(self.stamps) if s == least), key=lambda i: self.rest[i][1]))
            else:
                apart = [b - a for a, b in zip(c, c[1:])]
                j = apart.index(min(apart))
                other, _ = self._take(j + 1)
                f, age = self._take(j)
                self._put([a + b for a, b in zip(f, other, strict=True)], age)
        self._put(new, self.born)
        self.born += 1

    def held(self) -> np.ndarray:
        return np.array([self.centres, self.counts])

    def weighed(self, rows: np.ndarray, now: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        return rows[0], rows[1]

    def tidy(self) -> None:
        pass

    def step(self, macro: str) -> tuple[float, int]:
        return macro_step(np.array(self.centres), np.array(self.counts), macro)

    def bar(self, macro: str) -> float:
        return self.step(macro)[0]


class Node:
    """A tree node. Entries are lists (weight, centre, mean square, last update); a leaf's are in ``rows``, each with its place in the tree's pool, an inner node's in ``f``, with a child for each."""

    __slots__ = ("child", "f", "rows")

    def __init__(self, rows: list[list] | None = None):
        self.rows, self.f, self.child = rows, [], []


class ClusterTree:
    """A height-bounded index of decayed micro-clusters. decay: weight halves every 1/decay gaps; by default a gap of age h weighs 0.05.

    Centres are kept beside weights, so a weight that has all but vanished does no harm. Centre, weight and
    last update of the leaves' entries also lie in one array in order of centre, then place, so the macro step
    neither walks the tree nor sorts; entries that no longer count for it leave that array (``tidy``).
    """

    FANOUT, LIGHT, LEAST, COUNTS = 3, 0.05, 1e-300, 1e-9

    def __init__(self, h: int, height: int = 8, decay: float | None = None):
        self.height, self.decay = height, decay if decay is not None else math.log2(20) / h
        self.root, self.now, self.entries = Node([]), 0, []
        self.line, self.place, self.m = np.zeros((3, 64)), np.zeros(64, np.int64), 0

    @property
    def used(self) -> int:
        return len(self.entries)

    @property
    def pool(self) -> np.ndarray:
        return np.array([e[:4] for e in self.entries]).reshape(-1, 4)

    def _aged(self, f: np.ndarray) -> np.ndarray:
        out = f.copy()
        out[:, 0] = np.maximum(f[:, 0] * 2.0 ** (-self.decay * (self.now - f[:, 3])), self.LEAST)
        out[:, 3] = self.now
        return out

    def _age(self, entries: list[list]) -> None:
        for e in entries:
            if e[3] != self.now:
                e[0] = max(e[0] * 2.0 ** (-self.decay * (self.now - e[3])), self.LEAST)
                e[3] = self.now

    @staticmethod
    def _joined(f: list[list]) -> list:
        """One entry for several of the same age."""
        n = c = q = 0.0
        for e in f:
            n, c, q = n + e[0], c + e[0] * e[1], q + e[0] * e[2]
        return [n, c / n, q / n, f[0][3]]

    def _find(self, c: float, place: int) -> int:
        """Where an entry is in the line, or would be."""
        line = self.line[0, : self.m]
        i = int(line.searchsorted(c))
        if i < self.m and line[i] == c and self.place[i] < place:
            i += int(self.place[i : int(line.searchsorted(c, "right"))].searchsorted(place))
        return i

    def _is_at(self, i: int, e: list) -> bool:
        return i < self.m and self.place[i] == e[4] and self.line[0, i] == e[1]

    def _enter(self, e: list) -> None:
        if self.m == len(self.place):
            self.line, self.place = np.concatenate([self.line, np.zeros_like(self.line)], axis=1), np.concatenate([self.place, np.zeros_like(self.place)])
        i, m = self._find(e[1], e[4]), self.m
        self.line[:, i + 1 : m + 1], self.place[i + 1 : m + 1] = self.line[:, i:m], self.place[i:m]
        self.line[:, i], self.place[i], self.m = (e[1], e[0], e[3]), e[4], m + 1

    def _leave(self, e: list) -> None:
        i, m = self._find(e[1], e[4]), self.m
        if self._is_at(i, e):
            self.line[:, i : m - 1], self.place[i : m - 1], self.m = self.line[:, i + 1 : m], self.place[i + 1 : m], m - 1

    def _change(self, e: list, f: list) -> None:
        """Let an entry hold other values."""
        if e[1] == f[1]:
            e[:4] = f[:4]
            self._note(e, enter=True)
        else:
            self._leave(e)
            e[:4] = f[:4]
            self._enter(e)

    def _note(self, e: list, enter: bool = False) -> None:
        """Carry an entry's weight and age over to the line."""
        i = self._find(e[1], e[4])
        if self._is_at(i, e):
            self.line[1, i], self.line[2, i] = e[0], e[3]
        elif enter:
            self._enter(e)

    def _settle(self, leaf: Node, f: list, depth: int) -> None:
        """Take an entry into a leaf: in place of a light one, as one more, or at full height by joining the closest two."""
        held = leaf.rows
        self._age(held)
        light = next((e for e in held if e[0] < self.LIGHT), None)
        if len(held) < self.FANOUT or (depth < self.height and light is None):
            for e in held:
                self._note(e)
            self.entries.append([*f, len(self.entries)])
            self._enter(self.entries[-1])
            leaf.rows = [*held, self.entries[-1]]
        elif light is not None:
            for e in held:
                if e is not light:
                    self._note(e)
            self._change(light, f)
        else:
            both = sorted([*(e[:4] for e in held), f], key=lambda e: e[1])
            apart = [b[1] - a[1] for a, b in zip(both, both[1:])]
            j = apart.index(min(apart))
            both[j : j + 2] = [self._joined(both[j : j + 2])]
            for e, to in zip(held, both, strict=True):
                self._change(e, to)

    def _entries(self, node: Node) -> list[list]:
        return node.rows if node.rows is not None else node.f

    def _halves(self, node: Node) -> list[Node]:
        held = self._entries(node)
        order, parts = sorted(range(len(held)), key=lambda i: held[i][1]), []
        for half in (order[: len(order) // 2], order[len(order) // 2 :]):
            part = Node([node.rows[i] for i in half] if node.rows is not None else None)
            if node.rows is None:
                part.f, part.child = [node.f[i] for i in half], [node.child[i] for i in half]
            parts.append(part)
        return parts

    def _total(self, node: Node) -> list:
        """One entry for a node that this push has aged."""
        return self._joined(self._entries(node))

    def _insert(self, node: Node, f: list, depth: int) -> list[Node] | None:
        if node.rows is not None:
            self._settle(node, f, depth)
        else:
            self._age(node.f)
            far = [abs(e[1] - f[1]) for e in node.f]
            i = far.index(min(far))
            node.f[i] = self._joined([node.f[i], f])
            pair = self._insert(node.child[i], f, depth + 1)
            if pair:
                node.f[i], node.child[i] = self._total(pair[0]), pair[0]
                node.f.append(self._total(pair[1]))
                node.child.append(pair[1])
        return self._halves(node) if len(self._entries(node)) > self.FANOUT else None

    def push(self, g: float, now: int) -> None:
        self.now = now
        pair = self._insert(self.root, [1.0, g, g * g, now], 1)
        if pair:
            self.root = Node()
            self.root.f = [self._total(p) for p in pair]
            self.root.child = pair

    def held(self) -> np.ndarray:
        return self.line[:, : self.m].copy()

    def weighed(self, rows: np.ndarray, now: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        w = rows[1] * 2.0 ** (-self.decay * (now[:, None] - rows[2]))
        return rows[0], np.where(w > self.COUNTS, w, 0.0)

    def tidy(self) -> None:
        w = self.weighed(self.line[:, None, : self.m], np.array([self.now]))[1][0]
        keep = np.flatnonzero(w > 0)
        if len(keep) < self.m:
            self.line[:, : len(keep)], self.place[: len(keep)], self.m = self.line[:, keep], self.place[keep], len(keep)

    def step(self, macro: str) -> tuple[float, int]:
        bar, steps = macro_rows(*self.weighed(self.held()[:, None], np.array([self.now])), macro)
        return float(bar[0]), int(steps[0])

    def bar(self, macro: str) -> float:
        return self.step(macro)[0]


def stepped(model: MicroClusters | ClusterTree, values: list[float], macro: str, most: int = MICRO_VALUES) -> tuple[np.ndarray, np.ndarray]:
    """Threshold and iterations of the macro step after each value. It changes no cluster, so it is done for many values at a time, at most ``most`` entries."""
    bars, steps, rows, size = [], [], [], 0
    for now, g in enumerate(values, 1):
        model.push(g, now)
        rows.append(model.held())
        size = max(size, rows[-1].shape[1])
        if now == len(values) or size * (len(rows) + 1) > most:
            padded = np.zeros((len(rows[0]), len(rows), size))
            for i, row in enumerate(rows):
                padded[:, i, : row.shape[1]] = row
            bar, step = macro_rows(*model.weighed(padded, np.arange(now - len(rows) + 1, now + 1)), macro)
            bars.append(bar)
            steps.append(step)
            rows, size = [], 0
            model.tidy()
    return np.concatenate(bars), np.concatenate(steps)


def micro_clusters(gaps: DataFrame, models: dict[tuple[str, int], Callable], macro: str = "lloyd") -> DataFrame:
    """method, h, sensor, pos, gap, label, steps by each model, named by method and horizon.

    State reaches back over the whole history, so a sensor is one task for each model.
    """

    def run(table: pa.Table) -> pa.Table:
        table = table.sort_by("pos")
        gap = table["gap"].to_numpy().astype(np.float64)
        bar, steps = stepped(models[table["method"][0].as_py(), table["h"][0].as_py()](), gap.tolist(), macro)
        return table.append_column("label", pa.array(np.where(gap > bar, "S", "C").tolist(), pa.string())).append_column("steps", pa.array(steps.astype(np.int32)))

    each = F.array(*(F.struct(F.lit(name).alias("method"), F.lit(h).alias("h")) for name, h in models))
    rows = gaps.select(F.explode(each).alias("m"), "sensor", "pos", "gap").select("m.method", "m.h", "sensor", "pos", "gap")
    # a number of partitions that isn't lowered: few rows are much work
    rows = rows.repartition(int(gaps.sparkSession.conf.get("spark.sql.shuffle.partitions")), "method", "h", "sensor")
    return rows.groupBy("method", "h", "sensor").applyInArrow(run, "method string, h int, sensor string, pos bigint, gap bigint, label string, steps int")


def micro_models(horizons: tuple[int, ...]) -> dict[tuple[str, int], Callable]:
    """Both methods at each horizon."""
    return {(name, h): partial(make, h) for name, make in (("clustream", MicroClusters), ("clustree", ClusterTree)) for h in horizons}


def clustream_steps(gaps: DataFrame, h: int, k: int = 100, t: float = 2.0, macro: str = "lloyd") -> DataFrame:
    """Labels, with the macro step's iterations."""
    return micro_clusters(gaps, {("clustream", h): partial(MicroClusters, h, k, t)}, macro).drop("method", "h")


def clustree_steps(gaps: DataFrame, h: int, height: int = 8, decay: float | None = None, macro: str = "lloyd") -> DataFrame:
    return micro_clusters(gaps, {("clustree", h): partial(ClusterTree, h, height, decay)}, macro).drop("method", "h")


def clustream(gaps: DataFrame, h: int, k: int = 100, t: float = 2.0, macro: str = "lloyd") -> DataFrame:
    return clustream_steps(gaps, h, k, t, macro).drop("steps")


def clustree(gaps: DataFrame, h: int, height: int = 8, decay: float | None = None, macro: str = "lloyd") -> DataFrame:
    return clustree_steps(gaps, h, height, decay, macro).drop("steps")


__all__ = ["label", "lloyd", "lloyd_static", "lloyd_vs_exact", "mean_shift", "running_mean", "cusum", "clustream", "clustree"]
