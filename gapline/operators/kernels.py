"""The sliding split as a vectorised kernel over time chunks.

A sensor's series is cut into chunks of places; rows also go to the chunks whose first windows reach
back to them (a halo of w - 1 rows), so one hot sensor becomes many equal tasks. Within a task short
windows are sorted and scored many at a time, as a matrix with a row for each; a long window is a
sorted array that the expired value leaves and the new one enters by binary search, and one prefix sum
scores all its cuts.
"""

from __future__ import annotations

from collections import deque

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from gapline.operators.split import whole

#: Longest window that is scored as a row of a matrix, and the values a matrix holds.
MATRIX_WINDOW, MATRIX_VALUES = 512, 1 << 18


class SortedRing:
    """The latest ``size`` values, in order of value, with their best cut."""

    def __init__(self, size: int):
        self.size, self.n = size, 0
        self.values, self.order, self.parts = np.empty(size + 1, np.int64), deque(), {}

    def __getstate__(self) -> tuple:
        """The values alone; the factors of each count are built anew."""
        return self.size, self.n, self.values, self.order

    def __setstate__(self, state: tuple) -> None:
        self.size, self.n, self.values, self.order = state
        self.parts = {}

    def push(self, g: int) -> None:
        v = self.values
        if self.n == self.size:
            old = self.order.popleft()
            i = int(np.searchsorted(v[: self.n], old))
            v[i : self.n - 1] = v[i + 1 : self.n]
            self.n -= 1
        i = int(np.searchsorted(v[: self.n], g, "right"))
        v[i + 1 : self.n + 1] = v[i : self.n]
        v[i] = g
        self.order.append(g)
        self.n += 1

    def best(self) -> tuple[int | None, int, int, float]:
        n, v = self.n, self.values
        if n < 2 or v[0] == v[n - 1]:
            return None, 0, n, 0.0
        if n not in self.parts:
            m = np.arange(1, n)
            self.parts = {n: (m, (m * (n - m)).astype(np.float64))}
        m, share = self.parts[n]
        x = np.cumsum(whole(v[:n], n))
        d = (n * x[:-1] - m * x[-1:]).astype(np.float64)
        d *= d
        d /= share
        k = int(d.argmax())
        return int(v[k]), k + 1, n, float(d[k])


def rolled(gap: np.ndarray, first: int, size: int, ahead: int = 0) -> tuple[np.ndarray, ...]:
    """cut, m, n, score of the windows that end ``ahead`` after ``first`` and later, by matrices of sorted windows; m is 0 where there is no cut. A window ends with the values at the latest."""
    top, rows = np.iinfo(np.int64).max, len(gap) - first
    padded = np.concatenate([np.full(size - 1 - ahead, top), gap, np.full(ahead, top)])
    view = np.lib.stride_tricks.sliding_window_view(padded, size)[first:]
    n = np.minimum(np.arange(first + 1, len(gap) + 1), size - ahead) + np.minimum(np.arange(rows)[::-1], ahead)
    cut, m, score = np.zeros(rows, np.int64), np.zeros(rows, np.int64), np.zeros(rows)
    places, kind = np.arange(1, size), whole(gap, size).dtype
    step = max(1, MATRIX_VALUES // size)
    for a in range(0, rows, step):
        v, k = np.sort(view[a : a + step], axis=1), n[a : a + step, None]
        x = np.cumsum(np.where(v < top, v, 0).astype(kind), axis=1)
        y = np.take_along_axis(x, k - 1, axis=1)
        d = (k * x[:, :-1] - places * y).astype(np.float64)
        left = places * (k - places)
        d *= d
        d /= np.where(left > 0, left, 1)
        d[left <= 0] = -1.0
        best = d.argmax(axis=1)[:, None]
        at = slice(a, a + len(v))
        found = (k[:, 0] > 1) & (v[:, 0] != np.take_along_axis(v, k - 1, axis=1)[:, 0])
        cut[at] = np.where(found, np.take_along_axis(v, best, axis=1)[:, 0], 0)
        m[at] = np.where(found, best[:, 0] + 1, 0)
        score[at] = np.where(found, np.take_along_axis(d, best, axis=1)[:, 0], 0.0)
    return cut, m, n, score


def pushed(gap: np.ndarray, first: int, size: int) -> tuple[np.ndarray, ...]:
    """What ``rolled`` gives, by one sorted ring."""
    ring, out = SortedRing(size), []
    for i, g in enumerate(gap.tolist()):
        ring.push(g)
        if i >= first:
            c, m, n, score = ring.best()
            out.append((0 if c is None else c, m, n, score))
    return tuple(np.array([r[k] for r in out], np.float64 if k == 3 else np.int64) for k in range(4))


def scan(gap: np.ndarray, first: int, lengths: list[int], ahead: int = 0) -> list[np.ndarray]:
    """cut, m, n, score of the rows from ``first`` on, each a matrix with a column a length."""
    each = [pushed(gap, first, k) if k > MATRIX_WINDOW and not ahead else rolled(gap, first, k, ahead) for k in lengths]
    return [np.stack([e[c] for e in each], axis=1) for c in range(4)]


def chunked(gaps: DataFrame, w: int, chunk: int, ahead: int = 0) -> DataFrame:
    """sensor, pos, gap, home, chunk: each row in the chunk of its place, and where windows of ``w`` that end ``ahead`` later reach it from other chunks."""
    home, first, last = (F.expr(f"{at} div {chunk}") for at in ("(pos - 1)", f"greatest(pos - 1 - {ahead}, 0)", f"(pos - 1 + {w - 1 - ahead})"))
    return gaps.select("sensor", "pos", "gap", home.alias("home"), F.explode(F.sequence(first, last)).alias("chunk"))


def sliding_kernel(gaps: DataFrame, lengths: list[int], chunk: int = 20_000, ahead: int = 0) -> DataFrame:
    """sensor, pos, gap and arrays cut, m, n, score, one entry for each window length (longest first). Windows end ``ahead`` places after a gap, less than their length."""
    rows = chunked(gaps, max(lengths), chunk, ahead)

    def run(table: pa.Table) -> pa.Table:
        table = table.sort_by("pos")
        home, part = table["home"].to_numpy(), table["chunk"][0].as_py()
        first, stop = (int(np.searchsorted(home, part, side)) for side in ("left", "right"))
        mine = table.slice(first, stop - first).select(["sensor", "pos", "gap"])
        if not mine.num_rows:
            return kind.empty_table()
        columns = [c[: stop - first] for c in scan(table["gap"].to_numpy(), first, lengths, ahead)]
        ends = pa.array(np.arange(mine.num_rows + 1, dtype=np.int32) * len(lengths))
        none = columns[1].ravel() == 0
        lists = [pa.ListArray.from_arrays(ends, pa.array(c.ravel(), mask=none if i == 0 else None)) for i, c in enumerate(columns)]
        return pa.table([*(c.combine_chunks() for c in mine.columns), *lists], schema=kind)

    longs, doubles = pa.list_(pa.int64()), pa.list_(pa.float64())
    kind = pa.schema([("sensor", pa.string()), ("pos", pa.int64()), ("gap", pa.int64()), ("cut", longs), ("m", longs), ("n", longs), ("score", doubles)])
    return rows.groupBy("sensor", "chunk").applyInArrow(run, "sensor string, pos bigint, gap bigint, cut array<bigint>, m array<bigint>, n array<bigint>, score array<double>")
