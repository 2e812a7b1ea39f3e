"""Queries on groups, queues and corridors, and the plain operators around the methods."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from gapline.operators import corridor, gaps, groups, labels, metrics
from gapline.plans.registry import BY_TYPE, LADDER16, MS, W, by_type, cuts_sql, query, with_sql, SIMPLE
from gapline.sources import tables
from gapline.session import shared_folder

HOUR = 3_600_000_000
GROUPS = [*BY_TYPE, cuts_sql([W]), SIMPLE.format(src="gaps"), "numbered AS (SELECT *, row_number() OVER (PARTITION BY sensor ORDER BY start_us, seq) - 1 AS pos FROM ev)",
    "grouped AS (SELECT n.*, CAST(sum(CASE WHEN l.label = 'S' THEN 1 ELSE 0 END) OVER (PARTITION BY n.sensor ORDER BY n.pos) AS BIGINT) AS group_id FROM numbered n LEFT JOIN simple l USING (sensor, pos))",
    """facts AS (SELECT sensor, group_id, count(*) AS size, min(start_us) AS first_start, max(finish_us) AS last_finish, max(finish_us) - min(start_us) AS moving_us, CAST(sum(finish_us - start_us) AS BIGINT) AS occupied_us,
      group_id = max(group_id) OVER (PARTITION BY sensor) AS open FROM grouped GROUP BY sensor, group_id)"""]  # fmt: skip


def events(s, d):
    return tables.instant_events(s, d)


def facts(s, d):
    return groups.group_facts(groups.assign_groups(events(s, d), labels.simple(by_type(s, d), W)))


query("groups_events", with_sql(*GROUPS) + " SELECT sensor, seq, pos, group_id FROM grouped")(lambda s, d: groups.assign_groups(events(s, d), labels.simple(by_type(s, d), W)).select("sensor", "seq", "pos", "group_id"))
query("group_facts", with_sql(*GROUPS) + " SELECT * FROM facts")(facts)
query("topk_groups", with_sql(*GROUPS) + " SELECT sensor, group_id, size, moving_us FROM facts ORDER BY moving_us DESC, sensor, group_id LIMIT 20")(lambda s, d: facts(s, d).select("sensor", "group_id", "size", "moving_us").orderBy(F.desc("moving_us"), "sensor", "group_id").limit(20))
query("queue_hourly", with_sql(*GROUPS) + f" SELECT sensor, first_start // {HOUR} AS period, count(*) AS groups, round(avg(size), 6) AS mean_size, max(size) AS max_size, max(moving_us) AS longest_us FROM facts GROUP BY ALL")(lambda s, d: groups.queue_series(facts(s, d)))
PARTS = f"parts AS (SELECT *, (first_start // {HOUR}) % 24 AS hour, (first_start // {24 * HOUR} + 4) % 7 + 1 AS dow FROM facts)"
MEASURE = "count(*) AS groups, round(avg(size), 6) AS mean_size, max(size) AS max_size"


def measured(df):
    return df.agg(F.count(F.lit(1)).alias("groups"), F.round(F.avg("size"), 6).alias("mean_size"), F.max("size").alias("max_size"))


query("queue_profile_rollup", with_sql(*GROUPS, PARTS) + f" SELECT sensor, dow, hour, {MEASURE} FROM parts GROUP BY ROLLUP (sensor, dow, hour)")(lambda s, d: measured(groups.hour_parts(facts(s, d)).rollup("sensor", "dow", "hour")))
query("queue_profile_cube", with_sql(*GROUPS, PARTS) + f" SELECT sensor, dow, {MEASURE} FROM parts GROUP BY CUBE (sensor, dow)")(lambda s, d: measured(groups.hour_parts(facts(s, d)).cube("sensor", "dow")))


@query("queue_grouping_sets", with_sql(*GROUPS, PARTS) + f" SELECT sensor, dow, hour, {MEASURE} FROM parts GROUP BY GROUPING SETS ((sensor, hour), (dow), ())")
def queue_grouping_sets(s, d):
    return s.sql("SELECT sensor, dow, hour, count(*) AS groups, round(avg(size), 6) AS mean_size, max(size) AS max_size FROM {g} GROUP BY GROUPING SETS ((sensor, hour), (dow), ())", g=groups.hour_parts(facts(s, d)))


PEAKS = """profile AS (SELECT sensor, hour, CAST(sum(size) AS BIGINT) AS cars FROM parts GROUP BY sensor, hour),
  near AS (SELECT *, max(cars) OVER (PARTITION BY sensor ORDER BY hour ROWS BETWEEN 1 PRECEDING AND 1 FOLLOWING) AS around, lag(cars) OVER (PARTITION BY sensor ORDER BY hour) AS earlier FROM profile),
  best AS (SELECT sensor, hour, cars, CAST(row_number() OVER (PARTITION BY sensor ORDER BY cars DESC, hour) AS INTEGER) AS rank FROM near WHERE cars = around AND (earlier IS NULL OR earlier < cars))"""
query("queue_peaks", with_sql(*GROUPS, PARTS, PEAKS) + " SELECT * FROM best WHERE rank <= 2")(lambda s, d: groups.peaks(groups.hour_parts(facts(s, d)).groupBy("sensor", "hour").agg(F.sum("size").alias("cars")), ["sensor"], "hour", "cars"))
query("moving_time", with_sql(*GROUPS) + " SELECT sensor, group_id, size, first_start, moving_us FROM facts WHERE NOT open")(lambda s, d: facts(s, d).where("not open").select("sensor", "group_id", "size", "first_start", "moving_us"))
FLAGS = """logs AS (SELECT *, ln(moving_us + 1) AS x FROM facts), mids AS (SELECT sensor, quantile_cont(x, 0.5) AS mid FROM logs GROUP BY sensor),
  offs AS (SELECT l.*, m.mid, abs(l.x - m.mid) AS off FROM logs l JOIN mids m USING (sensor)), mads AS (SELECT sensor, quantile_cont(off, 0.5) AS mad FROM offs GROUP BY sensor),
  flagged AS (SELECT o.*, o.x > o.mid + 0.5 * 1.4826 * m.mad AS flagged FROM offs o JOIN mads m USING (sensor))"""
query("moving_time_anomalies", with_sql(*GROUPS, FLAGS) + " SELECT sensor, group_id, size, moving_us FROM flagged WHERE flagged")(lambda s, d: corridor.moving_time_anomalies(facts(s, d), z=0.5).where("flagged").select("sensor", "group_id", "size", "moving_us"))
LIMIT_US = 2 * HOUR
query("moving_time_limit", with_sql(*GROUPS) + f" SELECT sensor, group_id, moving_us FROM facts WHERE moving_us > {LIMIT_US} AND size <= 40")(lambda s, d: corridor.moving_time_anomalies(facts(s, d), "limit", limit_us=LIMIT_US, max_size=40).where("flagged").select("sensor", "group_id", "moving_us"))


@query("corridor_anomalies", with_sql(*GROUPS) + f""", f AS (SELECT * FROM facts WHERE moving_us > {LIMIT_US})
  SELECT a.sensor AS upstream, b.sensor AS downstream, a.group_id AS a_group_id, b.group_id AS b_group_id, a.size AS a_size, b.size AS b_size, a.first_start AS a_first_start, b.first_start AS b_first_start
  FROM f a JOIN f b ON a.sensor = 'view' AND b.sensor = 'purchase' AND a.first_start - {HOUR} <= b.last_finish AND b.first_start <= a.last_finish + {HOUR}""")
def corridor_anomalies(s, d):
    pairs = s.createDataFrame([("view", "purchase")], "upstream string, downstream string")
    return corridor.corridor_anomalies(corridor.moving_time_anomalies(facts(s, d), "limit", limit_us=LIMIT_US), pairs, HOUR, 24 * HOUR)


@query("asof_upstream", with_sql(*GROUPS) + f""" SELECT b.group_id, b.first_start, b.size, a.group_id AS up_group, a.size AS up_size, b.first_start - a.last_finish AS travel_us
  FROM (SELECT * FROM facts WHERE sensor = 'purchase') b ASOF LEFT JOIN (SELECT * FROM facts WHERE sensor = 'view') a ON b.first_start >= a.last_finish""")
def asof_upstream(s, d):
    f = facts(s, d)
    return corridor.match_groups(f.where("sensor = 'view'"), f.where("sensor = 'purchase'"), 30 * 24 * HOUR)


# joins, sets, ranks, frames -----------------------------------------------------------------------

query("sensor_dims", "SELECT s_suppkey, s_name, n_name, r_name FROM supplier JOIN nation ON s_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey")(
    lambda s, d: tables.table(s, d, "supplier").join(F.broadcast(tables.table(s, d, "nation")), F.col("s_nationkey") == F.col("n_nationkey")).join(F.broadcast(tables.table(s, d, "region")), F.col("n_regionkey") == F.col("r_regionkey")).select("s_suppkey", "s_name", "n_name", "r_name"))
ORDER_GAPS = "og AS (SELECT o_custkey, (epoch_us(o_orderdate) - lag(epoch_us(o_orderdate)) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey)) // 86400000000 AS gap FROM orders)"
query("customer_gap_by_nation", f"WITH {ORDER_GAPS} SELECT n_name, count(gap) AS n, round(avg(gap), 6) AS mean_gap FROM og JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey WHERE gap IS NOT NULL GROUP BY n_name")(
    lambda s, d: gaps.events_to_gaps(tables.order_events(s, d), unit=24 * HOUR).join(tables.table(s, d, "customer"), F.col("sensor").cast("bigint") == F.col("c_custkey")).join(F.broadcast(tables.table(s, d, "nation")), F.col("c_nationkey") == F.col("n_nationkey")).groupBy("n_name").agg(F.count("gap").alias("n"), F.round(F.avg("gap"), 6).alias("mean_gap")))
query("sensors_with_anomaly", with_sql(*GROUPS) + f" SELECT DISTINCT e.event_type FROM events e WHERE e.event_type IN (SELECT sensor FROM facts WHERE moving_us > {2 * LIMIT_US})")(
    lambda s, d: tables.table(s, d, "events").select("event_type").distinct().join(facts(s, d).where(F.col("moving_us") > 2 * LIMIT_US), F.col("event_type") == F.col("sensor"), "left_semi"))
query("docs_without_label", "SELECT doc_id FROM documents WHERE doc_id NOT IN (SELECT doc_id FROM labels)")(lambda s, d: tables.table(s, d, "documents").select("doc_id").join(tables.table(s, d, "labels"), "doc_id", "left_anti"))
query("left_join_truth", "SELECT d.doc_id, d.n_chars, l.quality FROM documents d LEFT JOIN labels l USING (doc_id)")(lambda s, d: tables.table(s, d, "documents").select("doc_id", "n_chars").join(tables.table(s, d, "labels").select("doc_id", "quality"), "doc_id", "left"))
TWO = [*LADDER16, cuts_sql([W]).split("lens(len)")[0], "cut16 AS (SELECT * FROM cuts WHERE len = 16)", "simple AS (SELECT g.sensor, g.pos, g.gap, CASE WHEN g.gap > c.cut THEN 'S' ELSE 'C' END AS label FROM gaps g LEFT JOIN cut16 c USING (sensor, pos))"]
TWO = [x for x in TWO if x]
PAIR = "SELECT sensor, pos, label FROM simple {} SELECT sensor, pos, label FROM ladder"


def both(s, d):
    g = by_type(s, d)
    return [x.select("sensor", "pos", "label") for x in (labels.simple(g, W), labels.ladder(g, W))]


query("labels_agree", with_sql(*TWO) + " " + PAIR.format("INTERSECT"))(lambda s, d: (lambda a, b: a.intersect(b))(*both(s, d)))
query("labels_disagree", with_sql(*TWO) + " " + PAIR.format("EXCEPT ALL"))(lambda s, d: (lambda a, b: a.exceptAll(b))(*both(s, d)))
query("full_join_labellers", with_sql(*TWO) + " SELECT s.label AS simple, l.label AS ladder, count(*) AS n FROM simple s FULL JOIN ladder l USING (sensor, pos) GROUP BY ALL")(
    lambda s, d: (lambda a, b: a.withColumnRenamed("label", "simple").join(b.withColumnRenamed("label", "ladder"), ["sensor", "pos"], "full").groupBy("simple", "ladder").agg(F.count(F.lit(1)).alias("n")))(*both(s, d)))
by_gap = lambda: Window.partitionBy("sensor").orderBy("gap", "pos")
query("gap_rank", with_sql(*BY_TYPE) + " SELECT sensor, pos, CAST(row_number() OVER (PARTITION BY sensor ORDER BY gap, pos) AS INTEGER) AS place, CAST(dense_rank() OVER (PARTITION BY sensor ORDER BY gap) AS INTEGER) AS dense, CAST(ntile(10) OVER (PARTITION BY sensor ORDER BY gap, pos) AS INTEGER) AS tenth, round(percent_rank() OVER (PARTITION BY sensor ORDER BY gap, pos), 6) AS share, round(cume_dist() OVER (PARTITION BY sensor ORDER BY gap, pos), 6) AS cume FROM gaps")(
    lambda s, d: by_type(s, d).select("sensor", "pos", F.row_number().over(by_gap()).alias("place"), F.dense_rank().over(Window.partitionBy("sensor").orderBy("gap")).alias("dense"), F.ntile(10).over(by_gap()).alias("tenth"), F.round(F.percent_rank().over(by_gap()), 6).alias("share"), F.round(F.cume_dist().over(by_gap()), 6).alias("cume")))
query("topk_gaps_per_sensor", with_sql(*BY_TYPE) + " SELECT sensor, pos, gap FROM gaps QUALIFY row_number() OVER (PARTITION BY sensor ORDER BY gap DESC, pos) <= 5")(
    lambda s, d: by_type(s, d).withColumn("r", F.row_number().over(Window.partitionBy("sensor").orderBy(F.desc("gap"), "pos"))).where("r <= 5").select("sensor", "pos", "gap"))
query("rolling_mean_rows", with_sql(*BY_TYPE) + " SELECT sensor, pos, round(avg(gap) OVER (PARTITION BY sensor ORDER BY pos ROWS BETWEEN 9 PRECEDING AND CURRENT ROW), 3) AS mean10 FROM gaps")(
    lambda s, d: by_type(s, d).select("sensor", "pos", F.round(F.avg("gap").over(Window.partitionBy("sensor").orderBy("pos").rowsBetween(-9, 0)), 3).alias("mean10")))
query("rolling_count_range", with_sql(*BY_TYPE) + f" SELECT sensor, pos, count(*) OVER (PARTITION BY sensor ORDER BY at_us RANGE BETWEEN {HOUR} PRECEDING AND CURRENT ROW) AS n FROM gaps")(
    lambda s, d: by_type(s, d).select("sensor", "pos", F.count(F.lit(1)).over(Window.partitionBy("sensor").orderBy("at_us").rangeBetween(-HOUR, 0)).alias("n")))

# time windows -------------------------------------------------------------------------------------

query("tumbling_counts", "SELECT event_type, epoch_us(ts) // 600000000 * 600000000 AS start_us, count(*) AS n FROM events GROUP BY ALL")(
    lambda s, d: tables.table(s, d, "events").groupBy("event_type", F.window("ts", "10 minutes").alias("w")).agg(F.count(F.lit(1)).alias("n")).select("event_type", tables.micros("w.start").alias("start_us"), "n"))
query("sliding_counts", "SELECT event_type, epoch_us(ts) // 600000000 * 600000000 - k * 600000000 AS start_us, count(*) AS n FROM events, range(3) t(k) GROUP BY ALL")(
    lambda s, d: tables.table(s, d, "events").groupBy("event_type", F.window("ts", "30 minutes", "10 minutes").alias("w")).agg(F.count(F.lit(1)).alias("n")).select("event_type", tables.micros("w.start").alias("start_us"), "n"))
query("session_fixed_gap", with_sql(EV := BY_TYPE[0], "marks AS (SELECT *, CASE WHEN start_us - lag(start_us) OVER (PARTITION BY sensor ORDER BY start_us) <= 1800000000 THEN 0 ELSE 1 END AS fresh FROM ev)", "runs AS (SELECT *, sum(fresh) OVER (PARTITION BY sensor ORDER BY start_us) AS run FROM marks)") + " SELECT sensor AS event_type, min(start_us) AS start_us, count(*) AS n FROM runs GROUP BY sensor, run")(
    lambda s, d: tables.table(s, d, "events").groupBy("event_type", F.session_window("ts", "30 minutes").alias("w")).agg(F.count(F.lit(1)).alias("n")).select("event_type", tables.micros("w.start").alias("start_us"), "n"))
query("dedup_events", with_sql(BY_TYPE[0]) + " SELECT sensor, seq, start_us FROM ev")(lambda s, d: (lambda e: e.unionByName(e).dropDuplicates(["sensor", "seq"]).select("sensor", "seq", "start_us"))(events(s, d)))

# SQL text, functions, streams ---------------------------------------------------------------------


@query("sql_simple", with_sql(*BY_TYPE, cuts_sql([W]), SIMPLE.format(src="gaps")) + " SELECT * FROM simple")
def sql_simple(s, d):
    from gapline.functions.register import register

    register(s)
    return s.sql("SELECT sensor, pos, gap, CASE WHEN gap > split_cut(collect_list(gap) OVER (PARTITION BY sensor ORDER BY pos ROWS BETWEEN 15 PRECEDING AND CURRENT ROW)) THEN 'S' ELSE 'C' END AS label FROM {g}", g=by_type(s, d))


@query("udaf_split_threshold", with_sql(*BY_TYPE, __import__("gapline.plans.registry", fromlist=["x"]).STATIC_SQL) + " SELECT sensor, gap AS cut FROM best")
def udaf_split_threshold(s, d):
    from gapline.functions.register import register

    register(s)
    return s.sql("SELECT sensor, split_threshold(gap) AS cut FROM {g} GROUP BY sensor", g=by_type(s, d))


@query("udtf_label_gaps", with_sql(*BY_TYPE, cuts_sql([W]), SIMPLE.format(src="gaps")) + " SELECT * FROM simple")
def udtf_label_gaps(s, d):
    from gapline.functions.register import register

    register(s)
    by_type(s, d).select("sensor", "pos", "gap").createOrReplaceTempView("gapline_gaps")
    return s.sql(f"SELECT * FROM label_gaps(w => {W}, row => TABLE(gapline_gaps) PARTITION BY sensor ORDER BY pos)")


def folder(s) -> str:
    return shared_folder(s, "stream")


from gapline.plans import around, experiments, streams  # noqa: E402, F401

__all__ = ["facts", "metrics", "MS", "EV"]
