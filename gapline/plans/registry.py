"""All registered queries of the gap engine and their SQL."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from gapline.functions.arrays import ladder_lengths
from gapline.functions.register import register
from gapline.operators import baselines, corridor, gaps, groups, labels, metrics, rules, split, synth
from gapline.operators.slices import DAY_US
from gapline.sources import tables

QUERIES: dict = {}
SQL: dict = {}
MS = 1000
W = 16
DAY_MS = 86_400_000


def query(name: str, sql: str | None = None):
    def put(f):
        QUERIES[name] = f
        if sql:
            SQL[name] = sql
        return f

    return put


# SQL blocks -------------------------------------------------------------------------------------

EV = "ev AS (SELECT event_type AS sensor, event_id AS seq, epoch_us(ts) AS start_us, epoch_us(ts) AS finish_us FROM events)"
EV_USER = "ev AS (SELECT CAST(user_id AS VARCHAR) AS sensor, event_id AS seq, epoch_us(ts) AS start_us, epoch_us(ts) AS finish_us FROM events)"
LONG = "long AS (SELECT event_type AS sensor, event_id AS seq, epoch_us(ts) AS start_us, epoch_us(ts) + CAST(floor(value * 1000) AS BIGINT) * 1000 AS finish_us FROM events)"
CLAMP = "ev AS (SELECT sensor, seq, start_us, least(finish_us, coalesce(lead(start_us) OVER (PARTITION BY sensor ORDER BY start_us, seq), finish_us)) AS finish_us FROM long)"


def gaps_sql(unit: int = MS) -> str:
    return f"""gaps AS (SELECT * FROM (SELECT sensor, row_number() OVER w - 1 AS pos, lag(seq) OVER w AS prev_seq, seq AS next_seq,
      (start_us - lag(finish_us) OVER w) // {unit} AS gap, start_us AS at_us FROM ev WINDOW w AS (PARTITION BY sensor ORDER BY start_us, seq)) WHERE pos > 0)"""


def cuts_sql(lengths: list[int], src: str = "gaps", ahead: int = 0) -> str:
    """cuts(sensor, pos, len, m, n, cut, score): a self join over each window, its ordered running sums, the best score, then the least m."""
    return f"""lens(len) AS (VALUES {", ".join(f"({k})" for k in lengths)}),
    win AS (SELECT a.sensor, a.pos, l.len, b.gap, row_number() OVER o AS m, CAST(sum(b.gap) OVER o AS BIGINT) AS x, count(*) OVER p AS n, CAST(sum(b.gap) OVER p AS BIGINT) AS y
      FROM {src} a JOIN lens l ON true JOIN {src} b ON a.sensor = b.sensor AND b.pos BETWEEN a.pos - l.len + 1 + {ahead} AND a.pos + {ahead}
      WINDOW o AS (PARTITION BY a.sensor, a.pos, l.len ORDER BY b.gap, b.pos ROWS UNBOUNDED PRECEDING), p AS (PARTITION BY a.sensor, a.pos, l.len)),
    scored AS (SELECT *, CAST(n * x - m * y AS DOUBLE) * CAST(n * x - m * y AS DOUBLE) / CAST(m * (n - m) AS DOUBLE) AS score FROM win WHERE m < n),
    ranked AS (SELECT *, row_number() OVER (PARTITION BY sensor, pos, len ORDER BY score DESC, m) AS best FROM scored WHERE score > 0),
    cuts AS (SELECT sensor, pos, len, m, n, gap AS cut, score FROM ranked WHERE best = 1)"""


def with_sql(*parts: str, recursive: bool = False) -> str:
    return f"WITH {'RECURSIVE ' if recursive else ''}" + ",\n".join(parts)


SIMPLE = "simple AS (SELECT g.sensor, g.pos, g.gap, CASE WHEN g.gap > c.cut THEN 'S' ELSE 'C' END AS label FROM {src} g LEFT JOIN cuts c USING (sensor, pos))"


def ladder_sql(lengths: list[int], tie: str = "connector", src: str = "gaps") -> str:
    even = {"connector": "'C'", "separator": "'S'", "largest": "max_by(v, len)", "smallest": "min_by(v, len)"}[tie]
    return f"""each AS (SELECT g.sensor, g.pos, g.gap, l.len, CASE WHEN g.gap > c.cut THEN 'S' ELSE 'C' END AS v FROM {src} g JOIN lens l ON true LEFT JOIN cuts c ON c.sensor = g.sensor AND c.pos = g.pos AND c.len = l.len),
    ladder AS (SELECT sensor, pos, gap, CASE WHEN 2 * sum(CAST(v = 'S' AS INT)) > count(*) THEN 'S' WHEN 2 * sum(CAST(v = 'S' AS INT)) < count(*) THEN 'C' ELSE {even} END AS label,
      CAST(sum(CAST(v = 'S' AS INT)) AS INTEGER) AS votes_s, CAST(count(*) AS INTEGER) AS votes_n FROM each GROUP BY sensor, pos, gap)"""


def by_type(s: SparkSession, d: str, unit: int = MS) -> DataFrame:
    """Gaps of the events of each type; the few long sensors are dealt out by days."""
    return gaps.events_to_gaps(tables.instant_events(s, d), unit=unit, slice_us=DAY_US)


BY_TYPE = [EV, gaps_sql()]
LADDER16 = [*BY_TYPE, cuts_sql(ladder_lengths(W)), ladder_sql(ladder_lengths(W))]

# worked examples ----------------------------------------------------------------------------------

NINE = [(1, 2), (3, 5), (7, 8), (15, 16), (18, 20), (23, 24), (33, 34), (35, 36), (39, 40)]
NINE_SQL = "ev(sensor, seq, start_us, finish_us) AS (VALUES " + ", ".join(f"('x', CAST({i} AS BIGINT), CAST({a} AS BIGINT), CAST({b} AS BIGINT))" for i, (a, b) in enumerate(NINE)) + ")"
STATIC_SQL = """upto AS (SELECT sensor, gap, row_number() OVER o AS m, CAST(sum(gap) OVER o AS BIGINT) AS x, count(*) OVER p AS n, CAST(sum(gap) OVER p AS BIGINT) AS y FROM gaps
    WINDOW o AS (PARTITION BY sensor ORDER BY gap, pos ROWS UNBOUNDED PRECEDING), p AS (PARTITION BY sensor)),
  scored AS (SELECT *, CAST(n * x - m * y AS DOUBLE) * CAST(n * x - m * y AS DOUBLE) / CAST(m * (n - m) AS DOUBLE) AS score FROM upto WHERE m < n),
  best AS (SELECT * FROM (SELECT *, row_number() OVER (PARTITION BY sensor ORDER BY score DESC, m) AS r FROM scored WHERE score > 0) WHERE r = 1)"""
STATIC_OUT = " SELECT sensor, gap AS cut, m, n, round(score, 3) AS score, round(CAST(x AS DOUBLE) / m, 6) AS mean_c, round(CAST(y - x AS DOUBLE) / (n - m), 6) AS mean_s FROM best"


def nine(s: SparkSession) -> DataFrame:
    return s.createDataFrame([("x", i, a, b) for i, (a, b) in enumerate(NINE)], "sensor string, seq bigint, start_us bigint, finish_us bigint")


def array_gaps(s: SparkSession, values: list[int]) -> DataFrame:
    return s.createDataFrame([("x", i, g) for i, g in enumerate(values, 1)], "sensor string, pos bigint, gap bigint")


def array_sql(values: list[int]) -> str:
    return "gaps(sensor, pos, gap) AS (VALUES " + ", ".join(f"('x', CAST({i} AS BIGINT), CAST({g} AS BIGINT))" for i, g in enumerate(values, 1)) + ")"


query("ex1_static_split", with_sql(NINE_SQL, gaps_sql(1), STATIC_SQL) + STATIC_OUT)(lambda s, d: split.static_split(gaps.events_to_gaps(nine(s))))
EX1_GROUPS = with_sql(NINE_SQL, gaps_sql(1), STATIC_SQL) + """, marks AS (SELECT e.*, coalesce(CAST(g.gap > b.gap AS INT), 0) AS s FROM (SELECT *, row_number() OVER (PARTITION BY sensor ORDER BY start_us, seq) - 1 AS pos FROM ev) e
    LEFT JOIN gaps g USING (sensor, pos) LEFT JOIN best b USING (sensor)) SELECT sensor, seq, CAST(sum(s) OVER (PARTITION BY sensor ORDER BY pos) AS BIGINT) AS group_id FROM marks"""
query("ex1_groups", EX1_GROUPS)(lambda s, d: groups.assign_groups(nine(s), labels.static(gaps.events_to_gaps(nine(s)))).select("sensor", "seq", "group_id"))
WIN_A, WIN_B = [1, 1, 1, 8, 1, 1, 1, 4], [1, 1, 1, 4, 1, 1, 1, 1]
query("ex2_simple", with_sql(array_sql(WIN_A), cuts_sql([8]), SIMPLE.format(src="gaps")) + " SELECT * FROM simple")(lambda s, d: labels.simple(array_gaps(s, WIN_A), 8))
query("ex3_votes", with_sql(array_sql(WIN_A), cuts_sql([8, 4, 2]), ladder_sql([8, 4, 2])) + " SELECT * FROM ladder")(lambda s, d: labels.ladder(array_gaps(s, WIN_A), 8))

# sources and gaps ---------------------------------------------------------------------------------

query("events_window_filter", "SELECT event_id, event_type, epoch_us(ts) AS at_us FROM events WHERE ts >= TIMESTAMP '2024-01-03' AND ts < TIMESTAMP '2024-01-10'")(
    lambda s, d: tables.table(s, d, "events").where("ts >= timestamp_ntz'2024-01-03' and ts < timestamp_ntz'2024-01-10'").select("event_id", "event_type", tables.micros("ts").alias("at_us")))
query("event_scalars", """SELECT event_id, CAST(hour(ts) AS INTEGER) AS hour, CAST(dayofweek(ts) + 1 AS INTEGER) AS dow, epoch_us(date_trunc('hour', ts)) AS hour_us, event_type || '-' || user_id AS tag, round(value, 1) AS value1, CASE WHEN value > 50 THEN 'high' ELSE 'low' END AS band FROM events""")(
    lambda s, d: tables.table(s, d, "events").select("event_id", F.hour("ts").alias("hour"), F.dayofweek("ts").alias("dow"), (tables.micros("ts") - F.pmod(tables.micros("ts"), F.lit(3_600_000_000))).alias("hour_us"),
        F.concat_ws("-", "event_type", "user_id").alias("tag"), F.round("value", 1).alias("value1"), F.when(F.col("value") > 50, "high").otherwise("low").alias("band")))
query("props_k", "SELECT event_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k FROM events")(
    lambda s, d: tables.table(s, d, "events").select("event_id", F.get_json_object("props", "$.k").cast("bigint").alias("k")))
GAP_COLS = " SELECT sensor, pos, prev_seq, next_seq, gap, at_us FROM gaps"
query("events_gap_micros", with_sql(EV, gaps_sql(1)) + GAP_COLS)(lambda s, d: by_type(s, d, 1))
query("user_gap_micros", with_sql(EV_USER, gaps_sql(1)) + GAP_COLS)(lambda s, d: gaps.events_to_gaps(tables.instant_events(s, d, "user_id")))
query("order_gap_days", with_sql("ev AS (SELECT CAST(o_custkey AS VARCHAR) AS sensor, o_orderkey AS seq, epoch_us(o_orderdate) AS start_us, epoch_us(o_orderdate) AS finish_us FROM orders)", gaps_sql(86_400_000_000)) + GAP_COLS)(
    lambda s, d: gaps.events_to_gaps(tables.order_events(s, d), unit=86_400_000_000))
query("events_gap_clamped", with_sql(LONG, CLAMP, gaps_sql(1)) + GAP_COLS)(lambda s, d: gaps.events_to_gaps(tables.lasting_events(s, d), "clamp"))
REACH = "reach AS (SELECT *, max(finish_us) OVER (PARTITION BY sensor ORDER BY start_us, seq ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS reach FROM long)"
query("events_merge_overlaps", with_sql(LONG, REACH, "runs AS (SELECT *, CAST(sum(CASE WHEN reach IS NULL OR start_us > reach THEN 1 ELSE 0 END) OVER (PARTITION BY sensor ORDER BY start_us, seq ROWS UNBOUNDED PRECEDING) AS BIGINT) AS run FROM reach)")
    + " SELECT sensor, run AS seq, min(start_us) AS start_us, max(finish_us) AS finish_us FROM runs GROUP BY sensor, run")(lambda s, d: gaps.merge_overlaps(tables.lasting_events(s, d)))
query("events_drop_overlaps", with_sql(LONG, REACH) + " SELECT sensor, seq, start_us, finish_us FROM reach WHERE reach IS NULL OR start_us >= reach")(lambda s, d: gaps.settle(tables.lasting_events(s, d), "drop"))


def bits_sql(bits: str) -> str:
    return f"""bits AS ({bits}), flags AS (SELECT *, CASE WHEN t - lag(t) OVER (PARTITION BY sensor ORDER BY t) > 1 OR lag(t) OVER (PARTITION BY sensor ORDER BY t) IS NULL THEN 1 ELSE 0 END AS fresh FROM bits),
    runs AS (SELECT *, CAST(sum(fresh) OVER (PARTITION BY sensor ORDER BY t ROWS UNBOUNDED PRECEDING) AS BIGINT) AS seq FROM flags), ev AS (SELECT sensor, seq, min(t) AS start_us, max(t) AS finish_us FROM runs GROUP BY sensor, seq)"""


DAY_BITS = "SELECT DISTINCT CAST(l_suppkey AS VARCHAR) AS sensor, CAST(epoch_us(l_shipdate) // 86400000000 AS BIGINT) AS t FROM lineitem"
BIN_BITS = "SELECT DISTINCT event_type AS sensor, CAST(epoch_us(ts) // 900000000 AS BIGINT) AS t FROM events"
query("bits_to_events", with_sql(bits_sql(DAY_BITS)) + " SELECT * FROM ev")(lambda s, d: gaps.reads_to_events(tables.day_bits(s, d)))
query("bits_to_gaps", with_sql(bits_sql(BIN_BITS), gaps_sql(1)) + GAP_COLS)(lambda s, d: gaps.events_to_gaps(gaps.reads_to_events(tables.bin_bits(s, d))))
query("gap_histogram", with_sql(*BY_TYPE) + " SELECT sensor, gap // 600000 AS bin, count(*) AS n FROM gaps GROUP BY ALL")(lambda s, d: gaps.histogram(by_type(s, d), 600_000))
query("sensor_summary", with_sql(*BY_TYPE) + " SELECT sensor, count(gap) AS n, min(gap) AS least, max(gap) AS most, round(avg(gap), 3) AS mean, round(stddev_samp(gap), 2) AS deviation, round(quantile_cont(gap, 0.5), 3) AS median FROM gaps GROUP BY sensor")(
    lambda s, d: metrics.sensor_summary(by_type(s, d)))
query("distinct_users_type", "SELECT event_type, count(DISTINCT user_id) AS users FROM events GROUP BY event_type")(lambda s, d: tables.table(s, d, "events").groupBy("event_type").agg(F.count_distinct("user_id").alias("users")))
query("approx_users_type")(lambda s, d: tables.table(s, d, "events").groupBy("event_type").agg(F.approx_count_distinct("user_id").alias("users")))

# static splits ------------------------------------------------------------------------------------

query("static_split_type", with_sql(*BY_TYPE, STATIC_SQL) + STATIC_OUT)(lambda s, d: split.static_split(by_type(s, d)))
DAY_GAPS = [bits_sql(DAY_BITS), gaps_sql(1)]
query("static_split_hist", with_sql(*DAY_GAPS, STATIC_SQL) + STATIC_OUT)(lambda s, d: split.static_split(gaps.events_to_gaps(gaps.reads_to_events(tables.day_bits(s, d))), compress=True))
query("static_split_global", with_sql("ev AS (SELECT 'all' AS sensor, event_id AS seq, epoch_us(ts) AS start_us, epoch_us(ts) AS finish_us FROM events)", gaps_sql(), STATIC_SQL) + STATIC_OUT.replace("sensor,", "sensor AS series,"))(
    lambda s, d: split.static_split_global(gaps.events_to_gaps(tables.instant_events(s, d, "all"), unit=MS)))
query("static_split_docs", with_sql("gaps AS (SELECT source AS sensor, doc_id AS pos, n_chars AS gap FROM documents)", STATIC_SQL) + STATIC_OUT)(
    lambda s, d: split.static_split(tables.table(s, d, "documents").select(F.col("source").alias("sensor"), F.col("doc_id").alias("pos"), F.col("n_chars").alias("gap"))))
query("static_split_emb", with_sql("gaps AS (SELECT CAST(label AS VARCHAR) AS sensor, vec_id AS pos, CAST(floor(CAST(embedding[1] AS DOUBLE) * 1000000) AS BIGINT) AS gap FROM embeddings)", STATIC_SQL) + STATIC_OUT)(
    lambda s, d: split.static_split(tables.table(s, d, "embeddings").select(F.col("label").cast("string").alias("sensor"), F.col("vec_id").alias("pos"), F.floor(F.col("embedding")[0].cast("double") * 1_000_000).alias("gap"))))
query("static_labels", with_sql(*BY_TYPE, STATIC_SQL) + " SELECT g.sensor, g.pos, g.gap, CASE WHEN g.gap > b.gap THEN 'S' ELSE 'C' END AS label FROM gaps g LEFT JOIN best b USING (sensor)")(lambda s, d: labels.static(by_type(s, d)))

# sliding splits and labels ------------------------------------------------------------------------


def sliding_sql(w: int) -> str:
    return with_sql(*BY_TYPE, cuts_sql([w])) + f""" SELECT g.sensor, g.pos, g.gap, c.cut, coalesce(c.m, 0) AS m, least(g.pos, {w}) AS n, coalesce(c.score, CAST(0 AS DOUBLE)) AS score FROM gaps g LEFT JOIN cuts c USING (sensor, pos)"""


for w_ in (8, 16, 64):
    query(f"sliding_split_w{w_}", sliding_sql(w_))(lambda s, d, w=w_: split.sliding_split(by_type(s, d), w))
query("sliding_kernel_w64", sliding_sql(64))(lambda s, d: split.sliding_split(by_type(s, d), 64, "kernel", 500))
query("sliding_join_w8", sliding_sql(8))(lambda s, d: split.sliding_split(by_type(s, d), 8, "join"))
query("simple_labels", with_sql(*BY_TYPE, cuts_sql([W]), SIMPLE.format(src="gaps")) + " SELECT * FROM simple")(lambda s, d: labels.simple(by_type(s, d), W))
LADDER_OUT = " SELECT sensor, pos, gap, label, votes_s, votes_n FROM ladder"
query("ladder_labels", with_sql(*LADDER16) + LADDER_OUT)(lambda s, d: labels.ladder(by_type(s, d), W))
query("ladder_kernel", with_sql(*BY_TYPE, cuts_sql(ladder_lengths(64)), ladder_sql(ladder_lengths(64))) + LADDER_OUT)(lambda s, d: labels.ladder(by_type(s, d), 64, engine="kernel", chunk=500))
for t_ in ("connector", "separator", "largest", "smallest"):
    query(f"ladder_tie_{t_}", with_sql(*BY_TYPE, cuts_sql(ladder_lengths(W)), ladder_sql(ladder_lengths(W), t_)) + LADDER_OUT)(lambda s, d, t=t_: labels.ladder(by_type(s, d), W, tie=t))
query("ladder_min16", with_sql(*BY_TYPE, cuts_sql(ladder_lengths(64, 16)), ladder_sql(ladder_lengths(64, 16))) + LADDER_OUT)(lambda s, d: labels.ladder(by_type(s, d), 64, min_window=16))
SKIP_SQL = ladder_sql(ladder_lengths(W)).replace("FROM gaps g JOIN lens l ON true", f"FROM gaps g JOIN lens l ON l.len = {W} OR l.len <= g.pos")
query("ladder_skip", with_sql(*BY_TYPE, cuts_sql(ladder_lengths(W)), SKIP_SQL) + LADDER_OUT)(lambda s, d: labels.ladder(by_type(s, d), W, warmup="skip"))
query("ladder_votes", with_sql(*LADDER16) + " SELECT e.sensor, e.pos, CAST(e.len AS INTEGER) AS len, c.cut, e.v AS label FROM each e LEFT JOIN cuts c USING (sensor, pos, len)")(lambda s, d: labels.votes(by_type(s, d), W))
query("deferred_labels", with_sql(*BY_TYPE, cuts_sql([W], ahead=5), SIMPLE.format(src="gaps")) + " SELECT * FROM simple")(lambda s, d: labels.deferred(by_type(s, d), W, 5))
query("containing_labels", with_sql(*BY_TYPE, cuts_sql([8])) + """ SELECT g.sensor, g.pos, g.gap, CASE WHEN 2 * sum(CASE WHEN g.gap > c.cut THEN 1 ELSE 0 END) > count(*) THEN 'S' ELSE 'C' END AS label
  FROM gaps g JOIN gaps h ON g.sensor = h.sensor AND h.pos BETWEEN g.pos AND g.pos + 7 LEFT JOIN cuts c ON c.sensor = h.sensor AND c.pos = h.pos GROUP BY g.sensor, g.pos, g.gap""")(lambda s, d: labels.containing(by_type(s, d), 8))
query("label_string", with_sql(*BY_TYPE, cuts_sql([W]), SIMPLE.format(src="gaps")) + " SELECT sensor, string_agg(label, '' ORDER BY pos) AS labels FROM simple GROUP BY sensor")(lambda s, d: labels.as_string(labels.simple(by_type(s, d), W)))
query("vote_map", with_sql(*LADDER16) + " SELECT sensor, CAST(len AS INTEGER) AS len, v AS label, count(*) AS n FROM each GROUP BY ALL")(
    lambda s, d: labels.votes(by_type(s, d), W).groupBy("sensor", "pos").agg(F.map_from_entries(F.collect_list(F.struct("len", "label"))).alias("votes")).select("sensor", F.explode("votes").alias("len", "label")).groupBy("sensor", "len", "label").agg(F.count(F.lit(1)).alias("n")))


def ruled_sql(forced: str, w: int, base: tuple = (EV_USER, gaps_sql())) -> str:
    own = ladder_sql(ladder_lengths(w), src="kept")
    return with_sql(*base, f"settled AS (SELECT sensor, pos, gap, {forced} AS settled FROM gaps)", "kept AS (SELECT sensor, pos AS at, row_number() OVER (PARTITION BY sensor ORDER BY pos) AS pos, gap FROM settled WHERE settled IS NULL)", cuts_sql(ladder_lengths(w), "kept"), own) + """
    SELECT k.sensor, k.at AS pos, k.pos AS kpos, k.gap, false AS forced, l.label FROM kept k JOIN ladder l USING (sensor, pos)
    UNION ALL SELECT sensor, pos, NULL, gap, true, settled FROM settled WHERE settled IS NOT NULL"""


def user_gaps(s: SparkSession, d: str) -> DataFrame:
    """Gaps of the events of each user, dealt out by 30 days, as most users have few events a day."""
    return gaps.events_to_gaps(tables.instant_events(s, d, "user_id"), unit=MS, slice_us=30 * DAY_US)


query("rule_ladder_users", ruled_sql(f"CASE WHEN gap > {DAY_MS} THEN 'S' END", 8))(lambda s, d: rules.apply_rules(user_gaps(s, d), [rules.Rule(F.col("gap") > DAY_MS)], lambda g: labels.ladder(g, 8)))
query("rule_two_sided", ruled_sql(f"CASE WHEN gap > {DAY_MS} THEN 'S' WHEN gap < 600000 THEN 'C' END", 8))(
    lambda s, d: rules.apply_rules(user_gaps(s, d), [rules.Rule(F.col("gap") > DAY_MS), rules.Rule(F.col("gap") < 600_000, "C")], lambda g: labels.ladder(g, 8)))

# baselines ----------------------------------------------------------------------------------------

LW = 32


def lloyd_steps(first: str, wins: str = "wins", extra: str = "") -> str:
    """states(sensor, pos, gap, win, lo, hi, bar, iters, done): every step of every window until it is stable; last: the final ones."""
    low, high = "list_filter(win, lambda g: g <= bar)", "list_filter(win, lambda g: g > bar)"
    mean = lambda a: f"CAST(coalesce(list_sum({a}), 0) AS DOUBLE) / nullif(len({a}), 0)"
    halt = f"(len({low}) = 0 OR len({high}) = 0)"
    return f"""states AS (SELECT sensor, pos, gap, win{extra}, list_aggregate(win, 'min') AS lo, list_aggregate(win, 'max') AS hi, {first} AS bar, 0 AS iters, false AS done FROM {wins}
      UNION ALL SELECT sensor, pos, gap, win{extra}, lo, hi, CASE WHEN halt THEN bar ELSE nxt END, iters + 1, halt OR nxt = bar
        FROM (SELECT *, {halt} AS halt, ({mean(low)} + {mean(high)}) / 2 AS nxt FROM states WHERE NOT done) t),
    last AS (SELECT *, CASE WHEN hi > bar AND lo <= bar THEN bar END AS split FROM states WHERE done)"""


def wins_sql(w: int) -> str:
    return f"wins AS (SELECT sensor, pos, gap, list(gap) OVER (PARTITION BY sensor ORDER BY pos ROWS BETWEEN {w - 1} PRECEDING AND CURRENT ROW) AS win FROM gaps)"


LLOYD_OUT = " SELECT sensor, pos, gap, CASE WHEN gap > split THEN 'S' ELSE 'C' END AS label, CAST(iters AS INTEGER) AS iters FROM last"


def lloyd_sql(first: str, w: int = LW, out: str = LLOYD_OUT, more: tuple = ()) -> str:
    return with_sql(*BY_TYPE, wins_sql(w), lloyd_steps(first), *more, recursive=True) + out


FIRST = {"minmax": "CAST(list_aggregate(win, 'min') + list_aggregate(win, 'max') AS DOUBLE) / 2", "first_two": "CAST(win[1] + coalesce(win[2], win[1]) AS DOUBLE) / 2",
    "quantile": "CAST(list_sort(win)[CAST(floor((len(win) - 1) * 0.25) AS INT) + 1] + list_sort(win)[CAST(floor((len(win) - 1) * 0.75) AS INT) + 1] AS DOUBLE) / 2"}


def random_start(seed: str, w: int = LW) -> str:
    a, b, m = baselines.DRAW
    draw = lambda k: f"win[CAST((pos * {a} + (({seed}) * 2 + {k + 1}) * {b}) % {m} % len(win) AS INT) + 1]"
    return f"CAST({draw(0)} + {draw(1)} AS DOUBLE) / 2"


def lloyd_labels(s: SparkSession, d: str, init: str) -> DataFrame:
    return baselines.lloyd(by_type(s, d), LW, init).select("sensor", "pos", "gap", "label", "iters")


def squares_sql(bar: str) -> str:
    """Squares within both sides of a threshold, from whole sums."""

    def side(keep: str) -> str:
        a = f"list_filter(win, lambda g: {keep})"
        x = f"CAST(coalesce(list_sum({a}), 0) AS DOUBLE)"
        xx = f"CAST(coalesce(list_sum(list_transform({a}, lambda g: CAST(g AS HUGEINT) * g)), 0) AS DOUBLE)"
        return f"CASE WHEN len({a}) > 0 THEN {xx} - {x} * {x} / len({a}) ELSE 0 END"

    return f"({side(f'g <= coalesce({bar}, CAST(1e300 AS DOUBLE))')} + {side(f'g > coalesce({bar}, CAST(1e300 AS DOUBLE))')})"


def over_sql(bar: str) -> str:
    return f"len(list_filter(win, lambda g: g > {bar}))"


for i_ in FIRST:
    query(f"lloyd_{i_}", lloyd_sql(FIRST[i_]))(lambda s, d, i=i_: lloyd_labels(s, d, i))
query("lloyd_random", lloyd_sql(random_start("0")))(lambda s, d: lloyd_labels(s, d, "random"))
MET = ("met AS (SELECT l.*, c.cut FROM last l LEFT JOIN cuts c USING (sensor, pos))", f"judged AS (SELECT *, {squares_sql('split')} AS d, {squares_sql('cut')} AS best FROM met)")
WORSE = f"d > best * (1 + {baselines.SLACK}) + {baselines.SLACK}"
SAME = f"CASE WHEN split IS NULL OR cut IS NULL THEN CAST(split IS NULL AND cut IS NULL AS INT) ELSE CAST({over_sql('split')} = {over_sql('cut')} AS INT) END"
for i_ in FIRST:
    out_ = f""" SELECT sensor, count(*) AS windows, CAST(sum({SAME}) AS BIGINT) AS same, CAST(sum(CAST({WORSE} AS INT)) AS BIGINT) AS worse, round(avg(iters), 6) AS mean_iters, CAST(max(iters) AS INTEGER) AS max_iters,
      round(avg(iters * len(win)), 6) AS scanned_lloyd, round(avg(len(win)), 6) AS scanned_exact FROM judged GROUP BY sensor"""
    query("lloyd_vs_exact" if i_ == "minmax" else f"lloyd_vs_exact_{i_}", lloyd_sql(FIRST[i_], more=(cuts_sql([LW]), *MET), out=out_))(lambda s, d, i=i_: baselines.lloyd_vs_exact(by_type(s, d), LW, i))
SEEDS = 3
SEEDED = wins_sql(LW).replace("wins AS", "plain AS") + f", wins AS (SELECT p.*, seed FROM plain p, range({SEEDS}) r(seed))"
SENSITIVE = with_sql(*BY_TYPE, SEEDED, lloyd_steps(random_start("seed"), extra=", seed"), cuts_sql([LW]), *MET, f"""each AS (SELECT sensor, pos, max(over) <> min(over) AS unequal, sum(CAST(bad AS INT)) AS worse,
    CASE WHEN max(best) > 0 THEN (max(d) - min(d)) / max(best) ELSE 0 END AS spread FROM (SELECT *, coalesce({over_sql('split')}, 0) AS over, {WORSE} AS bad FROM judged) GROUP BY sensor, pos)""", recursive=True)
query("init_sensitivity", SENSITIVE + f" SELECT sensor, round(avg(CAST(unequal AS INT)), 6) AS unequal, round(CAST(sum(worse) AS DOUBLE) / count(*) / {SEEDS}, 6) AS worse, round(max(spread), 4) AS most_spread FROM each GROUP BY sensor")(
    lambda s, d: baselines.init_sensitivity(by_type(s, d), LW, SEEDS))
LLOYD_ALL = """bars AS (SELECT sensor, CAST(min(gap) + max(gap) AS DOUBLE) / 2 AS bar, 0 AS iters, false AS done FROM gaps GROUP BY sensor
    UNION ALL SELECT sensor, coalesce(nxt, bar), iters + 1, coalesce(nxt, bar) = bar FROM (SELECT b.sensor, b.bar, b.iters,
      (CAST(sum(g.gap) FILTER (g.gap <= b.bar) AS DOUBLE) / count(*) FILTER (g.gap <= b.bar) + CAST(sum(g.gap) FILTER (g.gap > b.bar) AS DOUBLE) / count(*) FILTER (g.gap > b.bar)) / 2 AS nxt
      FROM bars b JOIN gaps g USING (sensor) WHERE NOT b.done GROUP BY b.sensor, b.bar, b.iters) t)"""
query("lloyd_static", with_sql(*BY_TYPE, LLOYD_ALL, recursive=True) + " SELECT sensor, round(bar, 6) AS bar, CAST(iters AS INTEGER) AS iters FROM bars WHERE done")(lambda s, d: baselines.lloyd_static(by_type(s, d)))
query("clustream_labels")(lambda s, d: baselines.clustream(by_type(s, d), 64))
query("clustree_labels")(lambda s, d: baselines.clustree(by_type(s, d), 64))
query("clustream_exact_macro")(lambda s, d: baselines.clustream(by_type(s, d), 64, macro="exact"))
query("clustree_exact_macro")(lambda s, d: baselines.clustree(by_type(s, d), 64, macro="exact"))


def shift_sql(w: int, alpha: float, p: str, base: tuple = tuple(BY_TYPE)) -> str:
    frame = f"(PARTITION BY sensor ORDER BY pos ROWS BETWEEN {w - 1} PRECEDING AND CURRENT ROW)"
    if p == "rank":
        return with_sql(*base, f"wins AS (SELECT sensor, pos, gap, list(gap) OVER {frame} AS win FROM gaps)") + f" SELECT sensor, pos, gap, CASE WHEN CAST(len(list_filter(win, lambda x: x >= gap)) AS DOUBLE) / len(win) < CAST({alpha} AS DOUBLE) AND gap > CAST(list_sum(win) AS DOUBLE) / len(win) THEN 'S' ELSE 'C' END AS label FROM wins"
    z = "off / n / " + ("dev" if p == "normal" else "(dev / sqrt(n))")
    return with_sql(*base, f"sums AS (SELECT sensor, pos, gap, CAST(count(*) OVER f AS DOUBLE) AS n, sum(gap) OVER f AS x, sum(CAST(gap AS HUGEINT) * gap) OVER f AS xx, count(*) OVER f AS k FROM gaps WINDOW f AS {frame})",
        "parts AS (SELECT *, CAST(k * xx - x * x AS DOUBLE) AS spread, CAST(k * gap - x AS DOUBLE) AS off FROM sums)", "devs AS (SELECT *, CASE WHEN k > 1 THEN sqrt(spread / (n * (n - 1))) END AS dev FROM parts)") + f" SELECT sensor, pos, gap, CASE WHEN k > 1 AND spread > 0 AND {z} > CAST({baselines.QUANTILES[alpha]} AS DOUBLE) THEN 'S' ELSE 'C' END AS label FROM devs"


for p_ in ("rank", "normal", "mean_se"):
    for a_, n_ in ((0.1, "10"), (0.01, "01"), (0.001, "001")):
        query(f"mvcd_{p_}_{n_}", shift_sql(32, a_, p_))(lambda s, d, p=p_, a=a_: baselines.mean_shift(by_type(s, d), 32, a, p))
query("running_mean_labels", with_sql(*BY_TYPE, "past AS (SELECT sensor, pos, gap, sum(gap) OVER b AS x, count(gap) OVER b AS n FROM gaps WINDOW b AS (PARTITION BY sensor ORDER BY pos ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING))") + " SELECT sensor, pos, gap, CASE WHEN gap * n > x * 2.0 THEN 'S' ELSE 'C' END AS label FROM past")(
    lambda s, d: baselines.running_mean(by_type(s, d)))
CHART = [
    "past AS (SELECT sensor, pos, gap, sum(gap) OVER b AS x, count(gap) OVER b AS n FROM gaps WINDOW b AS (PARTITION BY sensor ORDER BY pos ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING))",
    "steps AS MATERIALIZED (SELECT sensor, pos, gap, CAST(least(CASE WHEN x > 0 THEN CAST(gap AS HUGEINT) * n * 1000 // x ELSE 1000 END, 1099511627776) - 1500 AS BIGINT) AS step FROM past)",
    """run AS (SELECT sensor, pos, gap, greatest(step, 0) AS high FROM steps WHERE pos = 1
      UNION ALL SELECT n.sensor, n.pos, n.gap, greatest(CASE WHEN r.high > 2000 THEN 0 ELSE r.high END + n.step, 0) FROM run r JOIN steps n ON n.sensor = r.sensor AND n.pos = r.pos + 1)""",
]
query("cusum_labels", with_sql(*BY_TYPE, *CHART, recursive=True) + " SELECT sensor, pos, gap, CASE WHEN high > 2000 THEN 'S' ELSE 'C' END AS label FROM run")(lambda s, d: baselines.cusum(by_type(s, d)))

# generated truth and measures ---------------------------------------------------------------------

N = 30_000
SYN = [synth.SYNTH_SQL.format(n=N), "gaps AS (SELECT sensor, pos, gap FROM synth)"]
query("synth_gaps", with_sql(*SYN, recursive=True) + " SELECT sensor, pos, gap, truth, phase FROM synth")(lambda s, d: synth.synth(s, N))
#: Texts with a label, as ``tables.judged_documents`` gives them.
JUDGED_DOCS = [
    """numbered AS (SELECT d.source AS sensor, row_number() OVER (PARTITION BY d.source ORDER BY d.doc_id) AS pos, count(*) OVER (PARTITION BY d.source) AS total, CAST(d.n_chars AS BIGINT) AS gap,
      CASE WHEN l.quality = 0 THEN 'S' ELSE 'C' END AS truth FROM documents d JOIN labels l USING (doc_id) WHERE d.source IS NOT NULL AND d.n_chars IS NOT NULL)""",
    "judged AS (SELECT sensor, pos, gap, truth, CAST((pos - 1) * 3 // total AS INTEGER) AS phase, pos - 1 - ((pos - 1) * 3 // total * total + 2) // 3 AS since FROM numbered)",
    "gaps AS (SELECT sensor, pos, gap FROM judged)",
]
#: The texts right after each change of thirds.
CHANGED = "phase > 0 and since < 256"
query("always_connector", with_sql(*JUDGED_DOCS) + " SELECT count(*) AS n, round(avg(CAST(truth = 'C' AS INT)), 6) AS accuracy FROM judged")(
    lambda s, d: (lambda g: metrics.accuracy(labels.constant(g), g))(tables.judged_documents(s, d)))
query("class_balance", with_sql(*JUDGED_DOCS) + " SELECT count(*) AS n, CAST(sum(CAST(truth = 'S' AS INT)) AS BIGINT) AS separators, round(avg(CAST(truth = 'C' AS INT)), 6) AS constant_accuracy FROM judged")(lambda s, d: metrics.class_balance(tables.judged_documents(s, d)))
for w_ in (16, 64, 256):
    query(f"synth_accuracy_w{w_}", with_sql(*SYN, cuts_sql(ladder_lengths(w_)), ladder_sql(ladder_lengths(w_)), recursive=True) + " SELECT count(*) AS n, round(avg(CAST(l.label = s.truth AS INT)), 6) AS accuracy FROM ladder l JOIN synth s USING (sensor, pos)")(
        lambda s, d, w=w_: metrics.accuracy(labels.ladder(synth.synth(s, N), w), synth.synth(s, N)))
PHASED = with_sql(*SYN, cuts_sql([32]), SIMPLE.format(src="gaps"), recursive=True)
DOC_PHASED = with_sql(*JUDGED_DOCS, cuts_sql([32]), SIMPLE.format(src="gaps"))
query("accuracy_by_phase", DOC_PHASED + " SELECT s.phase, count(*) AS n, round(avg(CAST(l.label = s.truth AS INT)), 6) AS accuracy FROM simple l JOIN judged s USING (sensor, pos) GROUP BY s.phase")(
    lambda s, d: (lambda g: labels.simple(g, 32).join(g.drop("gap"), ["sensor", "pos"]).groupBy("phase").agg(F.count(F.lit(1)).alias("n"), F.round(F.avg((F.col("label") == F.col("truth")).cast("int")), 6).alias("accuracy")))(tables.judged_documents(s, d)))
query("accuracy_after_change", DOC_PHASED + f" SELECT count(*) AS n, round(avg(CAST(l.label = s.truth AS INT)), 6) AS accuracy FROM simple l JOIN judged s USING (sensor, pos) WHERE {CHANGED}")(
    lambda s, d: (lambda g: metrics.accuracy(labels.simple(g, 32), g.where(CHANGED)))(tables.judged_documents(s, d)))
query("confusion", DOC_PHASED + " SELECT s.truth, count(*) FILTER (l.label = 'C') AS as_c, count(*) FILTER (l.label = 'S') AS as_s FROM simple l JOIN judged s USING (sensor, pos) GROUP BY s.truth")(
    lambda s, d: (lambda g: metrics.confusion(labels.simple(g, 32), g))(tables.judged_documents(s, d)))


METHODS = with_sql(*SYN, cuts_sql(ladder_lengths(64)), ladder_sql(ladder_lengths(64)), "cut64 AS (SELECT * FROM cuts WHERE len = 64)", SIMPLE.format(src="gaps").replace("cuts c", "cut64 c"), recursive=True)
JUDGED = " SELECT '{name}' AS method, count(*) AS n, round(avg(CAST(l.label = s.truth AS INT)), 6) AS accuracy FROM {src} l JOIN synth s USING (sensor, pos)"
SHIFTS = {f"mvcd_{p}_{a}": (p, a) for p in ("rank", "normal", "mean_se") for a in baselines.QUANTILES}


def stream_labels(g: DataFrame) -> dict[str, DataFrame]:
    """Labels of a stream by every method that SQL can follow, window 64."""
    by = {"ladder": labels.ladder(g, 64), "simple": labels.simple(g, 64), "constant": labels.constant(g)}
    return by | {name: baselines.mean_shift(g, 64, a, p) for name, (p, a) in SHIFTS.items()}


query("synth_accuracy_methods", METHODS + " UNION ALL ".join([JUDGED.format(name="ladder", src="ladder"), JUDGED.format(name="simple", src="simple"), JUDGED.format(name="constant", src="(SELECT sensor, pos, 'C' AS label FROM gaps)"),
    *(JUDGED.format(name=name, src=f"({shift_sql(64, a, p, ())})") for name, (p, a) in SHIFTS.items())]))(lambda s, d: metrics.compare(stream_labels(synth.synth(s, N)), synth.synth(s, N)))


@query("accuracy_all")
def accuracy_all(s, d):
    """Every method on the texts with a label, one row each, and the micro-cluster methods at three horizons; after_change: the 256 texts of a source from each change of thirds on."""
    g = tables.judged_documents(s, d)
    by = stream_labels(g) | {"ladder_min16": labels.ladder(g, 64, 16), "containing": labels.containing(g, 64), "deferred": labels.deferred(g, 64, 5), "running_mean": baselines.running_mean(g), "cusum": baselines.cusum(g)}
    micro = baselines.micro_clusters(g, baselines.micro_models((64, 256, 1024))).withColumn("method", F.format_string("%s_h%d", "method", "h"))
    return metrics.compare(by, g, [micro], after_change=F.expr(CHANGED))


CURVE = (8, 16, 32, 64)
EACH = ladder_sql(ladder_lengths(64)).split("ladder AS")[0].rstrip().rstrip(",")
CURVE_SQL = with_sql(*JUDGED_DOCS, cuts_sql(ladder_lengths(64)), EACH, f"ws(w) AS (VALUES {', '.join(f'({w})' for w in CURVE)})",
    "voted AS (SELECT w, sensor, pos, CASE WHEN 2 * sum(CAST(v = 'S' AS INT)) > count(*) THEN 'S' ELSE 'C' END AS ladder, max(CASE WHEN len = w THEN v END) AS simple FROM each JOIN ws ON len <= w GROUP BY w, sensor, pos)",
    "curve AS (SELECT m.method, CAST(v.w AS INTEGER) AS w, count(*) AS n, round(avg(CAST(CASE WHEN m.method = 'ladder' THEN v.ladder ELSE v.simple END = s.truth AS INT)), 6) AS accuracy FROM voted v JOIN judged s USING (sensor, pos), (VALUES ('simple'), ('ladder')) m(method) GROUP BY ALL)")


@query("accuracy_curve", CURVE_SQL + " SELECT * FROM curve")
def accuracy_curve(s, d):
    """Accuracy of simple and ladder labels over windows, on the texts with a label."""
    g = tables.judged_documents(s, d)
    got = metrics.compare({f"{name} {w}": f(g, w) for w in CURVE for name, f in (("simple", labels.simple), ("ladder", labels.ladder))}, g)
    parts = F.split("method", " ")
    return got.select(parts[0].alias("method"), parts[1].cast("int").alias("w"), "n", "accuracy")


query("accuracy_stability", CURVE_SQL + " SELECT method, min(accuracy) AS least, max(accuracy) AS most, round(stddev_pop(accuracy), 5) AS deviation FROM curve GROUP BY method")(
    lambda s, d: metrics.stability(accuracy_curve(s, d)).withColumn("deviation", F.round("deviation", 5)))
SCORES = PHASED + """, hits AS (SELECT CAST(count(*) FILTER (s.truth = 'S' AND l.label = 'S') AS DOUBLE) AS ss, count(*) FILTER (s.truth = 'S' AND l.label = 'C') AS sc, count(*) FILTER (s.truth = 'C' AND l.label = 'S') AS cs, CAST(count(*) FILTER (s.truth = 'C' AND l.label = 'C') AS DOUBLE) AS cc FROM simple l JOIN synth s USING (sensor, pos))
  SELECT round(ss / (ss + cs), 6) AS "precision", round(ss / (ss + sc), 6) AS recall, round((ss / (ss + sc) + cc / (cc + cs)) / 2, 6) AS balanced FROM hits"""
query("separator_scores", SCORES)(lambda s, d: metrics.scores(labels.simple(synth.synth(s, N), 32), synth.synth(s, N)))
DAY = [synth.SYNTH_SQL.format(n=12_305).replace("synth AS", "unused AS"), """day AS (SELECT 'day' AS sensor, pos, CASE WHEN (pos - 1) * 20 // 12305 = 19 OR pos % 8 = 0 THEN 'S' ELSE 'C' END AS truth, (pos - 1) * 20 // 12305 = 19 AS night, (pos - 1) * 60 // 12305 // 19 AS shift, s - 6000 AS noise FROM chain WHERE k = 15)""",
    """gaps AS (SELECT sensor, pos, CAST(floor(greatest(CAST(100 AS DOUBLE), CASE WHEN night THEN 90000 + CAST(12 AS DOUBLE) * noise WHEN truth = 'S' THEN 14000 + 3000 * shift + CAST(noise AS DOUBLE) ELSE 2000 + 700 * shift + CAST(0.4 AS DOUBLE) * noise END)) AS BIGINT) AS gap FROM day)"""]


#: Characters above which a text is settled by rule.
LONG_TEXT = 10_000
DOC_RULED = ruled_sql(f"CASE WHEN gap > {LONG_TEXT} THEN 'S' END", 64, ())


@query("day_accuracy_rule", with_sql(*JUDGED_DOCS, f"labelled AS ({DOC_RULED})") + " SELECT l.forced, count(*) AS n, round(avg(CAST(l.label = d.truth AS INT)), 6) AS accuracy FROM labelled l JOIN judged d USING (sensor, pos) GROUP BY l.forced")
def day_accuracy_rule(s, d):
    """The texts with a label under the rule for long ones: the forced texts, and the others."""
    g = tables.judged_documents(s, d)
    got = rules.apply_rules(g, [rules.Rule(F.col("gap") > LONG_TEXT)], lambda k: labels.ladder(k, 64))
    return got.join(g.select("sensor", "pos", "truth"), ["sensor", "pos"]).groupBy("forced").agg(F.count(F.lit(1)).alias("n"), F.round(F.avg((F.col("label") == F.col("truth")).cast("int")), 6).alias("accuracy"))


query("doc_split_accuracy", with_sql("gaps AS (SELECT source AS sensor, doc_id AS pos, n_chars AS gap FROM documents)", STATIC_SQL) + """ SELECT count(*) AS n, round(avg(CAST((CASE WHEN g.gap > b.gap THEN 1 ELSE 0 END) = l.quality AS INT)), 6) AS accuracy FROM gaps g LEFT JOIN best b USING (sensor) JOIN labels l ON l.doc_id = g.pos""")(
    lambda s, d: metrics.accuracy(labels.static(doc_lengths(s, d)).join(doc_truth(s, d).select("pos").distinct(), "pos", "left_semi"), doc_lengths(s, d).drop("gap").join(doc_truth(s, d), "pos")))


def doc_lengths(s, d):
    return tables.table(s, d, "documents").select(F.col("source").alias("sensor"), F.col("doc_id").alias("pos"), F.col("n_chars").alias("gap"))


def doc_truth(s, d):
    return tables.table(s, d, "labels").select(F.col("doc_id").alias("pos"), F.when(F.col("quality") == 1, "S").otherwise("C").alias("truth"))


from gapline.plans import use_case  # noqa: E402, F401


def entry(spark: SparkSession, sf_dir: str) -> DataFrame:
    return QUERIES["ladder_labels"](spark, sf_dir)
