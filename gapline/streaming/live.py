"""Live labelling: events in, labelled gaps out, with the batch kernel as state.

Events of a sensor wait until the watermark has passed them and are then taken in order, so disorder
within the delay changes nothing; later ones are dropped by the watermark and go to a side table
(``flag_late``, ``parted``). The state holds the latest w gaps, the place number, and the last finish; it
restarts from the query's checkpoint. Results can be kept by key in a store that a rerun batch doesn't
change (``upsert``, ``latest``).
"""

from __future__ import annotations

import pickle
from collections.abc import Callable, Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from gapline.functions.arrays import ladder_lengths
from gapline.operators.kernels import SortedRing, scan
from gapline.sources.tables import EVENTS, micros

LABELS = "sensor string, pos bigint, gap bigint, at_us bigint, label string, votes_s int, votes_n int"
GROUPS = "sensor string, group_id bigint, size bigint, first_start bigint, last_finish bigint, moving_us bigint"


def stream_events(spark: SparkSession, path: str, files_per_trigger: int = 1) -> DataFrame:
    """Event files as a stream, by the fixed schema."""
    return spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", files_per_trigger).parquet(path)


def prepare(stream: DataFrame, sensor: str = "event_type", delay: str = "1 hour") -> DataFrame:
    """sensor, seq, start_us, at (event time with its watermark); repeated events go while the watermark remembers them."""
    e = stream.select(F.col(sensor).cast("string").alias("sensor"), F.col("event_id").alias("seq"), micros("ts").alias("start_us"))
    e = e.withColumn("at", F.timestamp_micros("start_us")).withWatermark("at", delay)
    return e.dropDuplicatesWithinWatermark(["sensor", "seq"])


def step(state: tuple, start_us: int, w: int, lengths: list[int], unit: int) -> tuple[tuple, tuple | None]:
    """One event in order: the next state and, if it closes a gap, that gap's row."""
    last, pos, rings = state
    if last is None:
        return (start_us, 0, [SortedRing(k) for k in lengths]), None
    gap, cuts = (start_us - last) // unit, []
    for r in rings:
        r.push(gap)
        cuts.append(r.best()[0])
    s = sum(c is not None and gap > c for c in cuts)
    return (start_us, pos + 1, rings), (pos + 1, gap, start_us, "S" if 2 * s > len(cuts) else "C", s, len(cuts))


def _in_order(prepared: DataFrame, fresh: tuple, fold: Callable, schema: str, idle: Callable | None = None) -> DataFrame:
    """Each sensor's events in order of time, as the watermark permits, folded into (state, row or None).

    idle: takes a state and the watermark, gives (state, row or None, when to look again or None); called
    once the events up to the watermark are folded, and again when the watermark has reached that time.
    """
    names = [c.split()[0] for c in schema.split(", ")]

    def run(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        blob = state.get[0] if state.exists else None
        inner, waiting = pickle.loads(blob) if blob else (fresh, [])
        for pdf in frames:
            waiting += list(zip(pdf["start_us"].tolist(), pdf["seq"].tolist(), strict=True))
        mark, rows, due = state.getCurrentWatermarkMs() * 1000, [], None
        waiting.sort()
        ready = [x for x in waiting if x[0] <= mark]
        waiting = waiting[len(ready) :]
        for start, _ in ready:
            inner, row = fold(inner, start)
            if row:
                rows.append((key[0], *row))
        if idle:
            inner, row, due = idle(inner, mark)
            if row:
                rows.append((key[0], *row))
        state.update((pickle.dumps((inner, waiting)),))
        next_ = [t for t in (waiting[0][0] if waiting else None, due) if t is not None]
        if next_:
            state.setTimeoutTimestamp(max(min(next_) // 1000 + 1, state.getCurrentWatermarkMs() + 1))
        yield pd.DataFrame(rows, columns=names)

    return prepared.groupBy("sensor").applyInPandasWithState(run, schema, T.StructType([T.StructField("blob", T.BinaryType())]), "append", GroupStateTimeout.EventTimeTimeout)


def labels(prepared: DataFrame, w: int, min_window: int = 2, unit: int = 1000, rows: int = 100_000) -> DataFrame:
    """Ladder labels of each sensor's gaps, as the watermark permits; by matrices of windows, ``rows`` events at a time.

    The state holds the latest w - 1 gaps, the place number, the last start and the events that wait.
    """
    lengths = ladder_lengths(w, min_window)
    names = [c.split()[0] for c in LABELS.split(", ")]

    def run(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        none = np.zeros(0, np.int64)
        last, pos, past, starts, seqs = pickle.loads(state.get[0]) if state.exists else (None, 0, none, none, none)
        for pdf in frames:
            starts, seqs = np.concatenate([starts, pdf["start_us"].to_numpy(np.int64)]), np.concatenate([seqs, pdf["seq"].to_numpy(np.int64)])
        order = np.lexsort((seqs, starts))
        starts, seqs = starts[order], seqs[order]
        upto = int(np.searchsorted(starts, state.getCurrentWatermarkMs() * 1000, "right"))
        for a in range(0, upto, rows):
            at = starts[a : min(a + rows, upto)]
            gaps = np.diff(at, prepend=at[0] if last is None else last) // unit
            if last is None:
                at, gaps = at[1:], gaps[1:]
                last = int(starts[0])
            if not len(at):
                continue
            series, first = np.concatenate([past, gaps]), len(past)
            cut, m, _, _ = scan(series, first, lengths)
            s = ((gaps[:, None] > cut) & (m > 0)).sum(axis=1)
            values = (key[0], np.arange(pos + 1, pos + 1 + len(at)), gaps, at, np.where(2 * s > len(lengths), "S", "C"), s, len(lengths))
            last, pos, past = int(at[-1]), pos + len(at), series[max(0, len(series) - w + 1) :]
            yield pd.DataFrame(dict(zip(names, values, strict=True)))
        starts, seqs = starts[upto:], seqs[upto:]
        state.update((pickle.dumps((last, pos, past, starts, seqs)),))
        if len(starts):
            state.setTimeoutTimestamp(max(int(starts[0]) // 1000 + 1, state.getCurrentWatermarkMs() + 1))

    return prepared.groupBy("sensor").applyInPandasWithState(run, LABELS, T.StructType([T.StructField("blob", T.BinaryType())]), "append", GroupStateTimeout.EventTimeTimeout)


def groups(prepared: DataFrame, w: int, min_window: int = 2, unit: int = 1000, limit_us: int | None = None) -> DataFrame:
    """Groups that a separator has closed, by ladder labels.

    A gap above ``limit_us`` separates by rule and stays out of the windows; so a group is also closed by a
    timer, as soon as the watermark is that far past its last event.
    """
    lengths = ladder_lengths(w, min_window)

    def fold(state: tuple, start: int) -> tuple[tuple, tuple | None]:
        inner, number, size, first, last = state
        if inner[0] is not None and limit_us is not None and start - inner[0] > limit_us:
            inner, cut = (start, inner[1], inner[2]), True
        else:
            inner, row = step(inner, start, w, lengths, unit)
            cut = row is not None and row[3] == "S"
        if cut and size:
            return (inner, number + 1, 1, start, start), (number, size, first, last, last - first)
        return (inner, number, size + 1, start if first is None else first, start), None

    def idle(state: tuple, mark: int) -> tuple[tuple, tuple | None, int | None]:
        inner, number, size, first, last = state
        if not size:
            return state, None, None
        if last + limit_us >= mark:
            return state, None, last + limit_us + 1
        return (inner, number + 1, 0, None, None), (number, size, first, last, last - first), None

    return _in_order(prepared, ((None, 0, None), 0, 0, None, None), fold, GROUPS, idle if limit_us is not None else None)


def tumbling(prepared: DataFrame, every: str = "1 hour") -> DataFrame:
    """Events per sensor and period, once the watermark has passed it."""
    return prepared.groupBy("sensor", F.window("at", every).alias("w")).agg(F.count(F.lit(1)).alias("n")).select("sensor", F.unix_micros("w.start").alias("start_us"), "n")


def sliding(prepared: DataFrame, length: str = "30 minutes", every: str = "10 minutes") -> DataFrame:
    """Events per sensor and sliding period, once the watermark has passed it."""
    return prepared.groupBy("sensor", F.window("at", length, every).alias("w")).agg(F.count(F.lit(1)).alias("n")).select("sensor", F.unix_micros("w.start").alias("start_us"), "n")


def sessions(prepared: DataFrame, gap: str = "30 minutes") -> DataFrame:
    """Runs of events of a sensor that are less than a fixed time apart, once the watermark has passed their end."""
    return prepared.groupBy("sensor", F.session_window("at", gap).alias("w")).agg(F.count(F.lit(1)).alias("n")).select("sensor", F.unix_micros("w.start").alias("start_us"), "n")


def together(a: DataFrame, b: DataFrame, within: str = "10 minutes") -> DataFrame:
    """Pairs of events of two streams that begin within a time of each other, by the sensors' ``pair`` where both have one; state of both sides is bounded by the time.

    Events are dealt out by parts of that time: one side to its own part, the other also to both next to it, so an
    event meets the events of three parts and not all that the state holds, and a pair meets once.
    """
    span = pd.Timedelta(within) // pd.Timedelta(1, "us")
    part = F.floor(F.unix_micros("at") / F.lit(span))
    key = lambda df: F.col("pair") if "pair" in df.columns else F.lit("all")
    left = a.select(key(a).alias("pair"), F.explode(F.array(part - 1, part, part + 1)).alias("part"), F.col("seq").alias("a_seq"), F.col("at").alias("a_at"))
    right = b.select(key(b).alias("b_pair"), part.alias("b_part"), F.col("seq").alias("b_seq"), F.col("at").alias("b_at"))
    near = F.expr(f"pair = b_pair and part = b_part and b_at >= a_at - interval {within} and b_at <= a_at + interval {within}")
    return left.join(right, near).drop("b_pair", "part", "b_part")


def flag_late(events: DataFrame, delay_us: int) -> DataFrame:
    """sensor, seq, start_us, late: whether an event begins more than ``delay_us`` before the latest its sensor had in earlier batches.

    The state is that latest time, a number a sensor.
    """

    def run(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        before = state.get[0] if state.exists else None
        high = before
        for pdf in frames:
            late = pdf["start_us"] < before - delay_us if before is not None else pd.Series(False, index=pdf.index)
            top = int(pdf["start_us"].max())
            high = top if high is None else max(high, top)
            yield pdf[["sensor", "seq", "start_us"]].assign(late=late)
        if high is not None:
            state.update((high,))

    return events.select("sensor", "seq", "start_us").groupBy("sensor").applyInPandasWithState(
        run, "sensor string, seq bigint, start_us bigint, late boolean", "high bigint", "append", GroupStateTimeout.NoTimeout
    )


def parted(flagged: DataFrame, on_time: str, late: str, checkpoint: str) -> None:
    """Run a stream of flagged events into two tables; a batch that is run again replaces what it wrote."""

    def write(df: DataFrame, batch: int) -> None:
        df = df.persist()
        for path, rows in ((on_time, df.where("not late")), (late, df.where("late"))):
            rows.drop("late").write.mode("overwrite").parquet(f"{path}/batch={batch}")
        df.unpersist()

    flagged.writeStream.foreachBatch(write).option("checkpointLocation", checkpoint).trigger(availableNow=True).start().awaitTermination()


def upsert(stream: DataFrame, path: str, checkpoint: str) -> None:
    """Run a stream of rows into a store by key: each batch is a folder of its own, so a batch that is run again replaces itself."""

    def write(df: DataFrame, batch: int) -> None:
        df.write.mode("overwrite").parquet(f"{path}/batch={batch}")

    stream.writeStream.foreachBatch(write).option("checkpointLocation", checkpoint).trigger(availableNow=True).start().awaitTermination()


def latest(spark: SparkSession, path: str, keys: list[str]) -> DataFrame:
    """The store's rows: of each key that of the latest batch (one row a key and batch)."""
    rows = spark.read.option("basePath", path).parquet(path)
    values = [c for c in rows.columns if c not in (*keys, "batch")]
    return rows.groupBy(*keys).agg(F.max_by(F.struct(*values), "batch").alias("v")).select(*keys, "v.*")


def replay(spark: SparkSession, df: DataFrame, name: str, checkpoint: str) -> DataFrame:
    """Run a stream over what there is and give the result table, which lies beside the checkpoint and never in the driver."""
    rows = f"{checkpoint}/rows"
    q = df.writeStream.format("parquet").queryName(name).outputMode("append").option("checkpointLocation", f"{checkpoint}/state").option("path", rows).trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.read.schema(df.schema).parquet(rows)
