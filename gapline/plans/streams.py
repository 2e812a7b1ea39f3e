"""Streams over replayed events. A replay ends at its watermark, the latest event's millisecond, which the SQL follows."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from gapline.operators import labels
from gapline.plans.registry import BY_TYPE, EV, LADDER16, SIMPLE, W, by_type, cuts_sql, query, with_sql
from gapline.plans.use_case import GROUPS, HOUR, folder
from gapline.sources import tables
from gapline.streaming import live

HALF_HOUR, TEN_MINUTES = HOUR // 2, HOUR // 6
MARK = "mark AS (SELECT max(epoch_us(ts)) // 1000 * 1000 AS mark FROM events)"
#: Events up to the watermark, for SQL that begins with them.
SEEN = EV.replace("FROM events)", "FROM events WHERE epoch_us(ts) <= (SELECT max(epoch_us(ts)) // 1000 * 1000 FROM events))")
SEEN_GROUPS = [SEEN, *GROUPS[1:]]


def replayed(s: SparkSession, d: str, delay: str = "0 seconds") -> DataFrame:
    return live.prepare(live.stream_events(s, f"{d}/event[s].parquet"), delay=delay)


@query("stream_labels", with_sql(SEEN, *LADDER16[1:]) + " SELECT g.sensor, g.pos, g.gap, g.at_us, l.label, l.votes_s, l.votes_n FROM gaps g JOIN ladder l USING (sensor, pos)")
def stream_labels(s, d):
    """Ladder labels of the replayed events; all but what waits for the watermark."""
    return live.replay(s, live.labels(replayed(s, d), W), "gapline_stream_labels", folder(s))


LADDER_GROUPS = ["numbered AS (SELECT *, row_number() OVER (PARTITION BY sensor ORDER BY start_us, seq) - 1 AS pos FROM ev)",
    "grouped AS (SELECT n.*, CAST(sum(CASE WHEN l.label = 'S' THEN 1 ELSE 0 END) OVER (PARTITION BY n.sensor ORDER BY n.pos) AS BIGINT) AS group_id FROM numbered n LEFT JOIN ladder l USING (sensor, pos))",
    """facts AS (SELECT sensor, group_id, count(*) AS size, min(start_us) AS first_start, max(start_us) AS last_finish, group_id = max(group_id) OVER (PARTITION BY sensor) AS open
      FROM grouped GROUP BY sensor, group_id)"""]  # fmt: skip


@query("stream_groups", with_sql(SEEN, *LADDER16[1:], *LADDER_GROUPS) + " SELECT sensor, group_id, size, first_start, last_finish, last_finish - first_start AS moving_us FROM facts WHERE NOT open")
def stream_groups(s, d):
    """Groups of the replayed events that a separator has closed."""
    return live.replay(s, live.groups(replayed(s, d), W), "gapline_stream_groups", folder(s))


@query("stream_counts", f"WITH {MARK} SELECT event_type AS sensor, epoch_us(ts) // {HOUR} * {HOUR} AS start_us, count(*) AS n FROM events, mark WHERE epoch_us(ts) // {HOUR} * {HOUR} + {HOUR} <= mark GROUP BY ALL")
def stream_counts(s, d):
    """Events an hour."""
    return live.replay(s, live.tumbling(replayed(s, d)), "gapline_stream_counts", folder(s))


SLID = f"epoch_us(ts) // {TEN_MINUTES} * {TEN_MINUTES} - k * {TEN_MINUTES}"


@query("stream_sliding", f"WITH {MARK} SELECT event_type AS sensor, {SLID} AS start_us, count(*) AS n FROM events, mark, range(3) t(k) WHERE {SLID} + {HALF_HOUR} <= mark GROUP BY ALL")
def stream_sliding(s, d):
    """Events of the last half hour, every ten minutes."""
    return live.replay(s, live.sliding(replayed(s, d)), "gapline_stream_sliding", folder(s))


SESSIONS = with_sql(MARK, EV, f"fresh AS (SELECT *, CASE WHEN start_us - lag(start_us) OVER (PARTITION BY sensor ORDER BY start_us) < {HALF_HOUR} THEN 0 ELSE 1 END AS new FROM ev)",
    "runs AS (SELECT *, sum(new) OVER (PARTITION BY sensor ORDER BY start_us) AS run FROM fresh)") + f""" SELECT sensor, min(start_us) AS start_us, count(*) AS n FROM runs, mark GROUP BY sensor, run, mark HAVING max(start_us) + {HALF_HOUR} <= mark"""


@query("stream_sessions", SESSIONS)
def stream_sessions(s, d):
    """Runs of events less than half an hour apart."""
    return live.replay(s, live.sessions(replayed(s, d)), "gapline_stream_sessions", folder(s))


@query("stream_corridor", f"""SELECT a.event_id AS a_seq, b.event_id AS b_seq, epoch_us(a.ts) AS a_us, epoch_us(b.ts) AS b_us FROM events a JOIN events b
  ON a.event_type = 'view' AND b.event_type = 'purchase' AND epoch_us(b.ts) BETWEEN epoch_us(a.ts) - {TEN_MINUTES} AND epoch_us(a.ts) + {TEN_MINUTES}""")
def stream_corridor(s, d):
    """Events of two streams within ten minutes of each other."""
    e = live.stream_events(s, f"{d}/event[s].parquet")
    a, b = (live.prepare(e.where(F.col("event_type") == t)) for t in ("view", "purchase"))
    met = live.together(a, b).select("a_seq", "b_seq", F.unix_micros("a_at").alias("a_us"), F.unix_micros("b_at").alias("b_us"))
    return live.replay(s, met, "gapline_stream_corridor", folder(s))


IDLE_US = 2 * HOUR
IDLE_SQL = f"""cut AS (SELECT sensor, seq, start_us, CASE WHEN start_us - lag(start_us) OVER w > {IDLE_US} THEN 1 ELSE 0 END AS forced, row_number() OVER w AS n FROM ev WINDOW w AS (PARTITION BY sensor ORDER BY start_us, seq))"""


@query("stream_idle_groups", with_sql(
    SEEN, IDLE_SQL, "raw AS (SELECT sensor, n - 1 AS place, (start_us - lag(start_us) OVER (PARTITION BY sensor ORDER BY n)) // 1000 AS gap, forced FROM cut)",
    "gaps AS (SELECT sensor, place, row_number() OVER (PARTITION BY sensor ORDER BY place) AS pos, gap FROM raw WHERE place > 0 AND forced = 0)", *LADDER16[2:],
    "grouped AS (SELECT c.sensor, c.start_us, CAST(sum(CASE WHEN c.forced = 1 OR l.label = 'S' THEN 1 ELSE 0 END) OVER (PARTITION BY c.sensor ORDER BY c.n) AS BIGINT) AS group_id FROM cut c LEFT JOIN gaps g ON g.sensor = c.sensor AND g.place = c.n - 1 LEFT JOIN ladder l ON l.sensor = g.sensor AND l.pos = g.pos)",
    "facts AS (SELECT sensor, group_id, count(*) AS size, min(start_us) AS first_start, max(start_us) AS last_finish, group_id = max(group_id) OVER (PARTITION BY sensor) AS open FROM grouped GROUP BY sensor, group_id)", MARK,
) + f" SELECT sensor, group_id, size, first_start, last_finish, last_finish - first_start AS moving_us FROM facts, mark WHERE NOT open OR last_finish + {IDLE_US} < mark")
def stream_idle_groups(s, d):
    """Groups closed by a separator, or by a timer two hours after their last event."""
    return live.replay(s, live.groups(replayed(s, d), W, limit_us=IDLE_US), "gapline_stream_idle", folder(s))


@query("late_rows", with_sql(EV, "high AS (SELECT sensor, max(start_us) AS high FROM ev WHERE seq % 7 <> 0 GROUP BY sensor)") + f" SELECT sensor, seq, start_us FROM ev JOIN high USING (sensor) WHERE seq % 7 = 0 AND start_us < high - {HOUR}")
def late_rows(s, d):
    """Events that come over an hour late: a seventh of them is replayed after the others; the side table, read back."""
    events, root = tables.table(s, d, "events"), folder(s)
    for k, part in enumerate(("event_id % 7 != 0", "event_id % 7 = 0")):
        events.where(part).coalesce(1).write.parquet(f"{root}/in/part={k}")
    raw = live.stream_events(s, f"{root}/in/*").select(F.col("event_type").alias("sensor"), F.col("event_id").alias("seq"), tables.micros("ts").alias("start_us"))
    live.parted(live.flag_late(raw, HOUR), f"{root}/on_time", f"{root}/late", f"{root}/checkpoint")
    return s.read.option("basePath", f"{root}/late").parquet(f"{root}/late").select("sensor", "seq", "start_us")


@query("stream_upsert", with_sql(*BY_TYPE, cuts_sql([W]), SIMPLE.format(src="gaps")) + " SELECT * FROM simple")
def stream_upsert(s, d):
    """Labels kept by (sensor, pos): a first batch of guesses, replaced by a second one; the store, read back."""
    root, g = folder(s), by_type(s, d)
    for k, rows in enumerate((labels.constant(g), labels.simple(g, W))):
        rows.coalesce(1).write.parquet(f"{root}/in/part={k}")
    kind = s.read.parquet(f"{root}/in/part=0").schema
    stream = s.readStream.schema(kind).option("maxFilesPerTrigger", 1).parquet(f"{root}/in/*")
    live.upsert(stream, f"{root}/store", f"{root}/checkpoint")
    return live.latest(s, f"{root}/store", ["sensor", "pos"])
