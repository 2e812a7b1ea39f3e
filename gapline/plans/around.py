"""More queries: long sensors by slices, rules of many forms, costs, text sources and sinks, SQL twins, streamed groups."""

from __future__ import annotations

import os

from pyspark.sql import Window
from pyspark.sql import functions as F

from gapline.functions.arrays import ladder_lengths
from gapline.functions.register import register
from gapline.operators import corridor, gaps, groups, labels, metrics, rules, split
from gapline.operators.slices import DAY_US
from gapline.plans.registry import BY_TYPE, CLAMP, DAY_MS, EV, FIRST, GAP_COLS, LADDER16, LONG, REACH, SIMPLE, W, by_type, cuts_sql, doc_lengths, doc_truth, gaps_sql, lloyd_labels, lloyd_sql, query, ruled_sql, user_gaps, with_sql
from gapline.plans.use_case import GROUPS, HOUR, events, facts, folder
from gapline.sources import tables

SIMPLE16 = with_sql(*BY_TYPE, cuts_sql([W]), SIMPLE.format(src="gaps"))

# long sensors -------------------------------------------------------------------------------------

query("sliced_gap_micros", with_sql(EV, gaps_sql(1)) + GAP_COLS)(lambda s, d: gaps.events_to_gaps(events(s, d), slice_us=DAY_US))
query("sliced_gap_clamped", with_sql(LONG, CLAMP, gaps_sql(1)) + GAP_COLS)(lambda s, d: gaps.events_to_gaps(tables.lasting_events(s, d), "clamp", slice_us=DAY_US))
query("sliced_gap_dropped", with_sql(LONG, REACH, "ev AS (SELECT sensor, seq, start_us, finish_us FROM reach WHERE reach IS NULL OR start_us >= reach)", gaps_sql(1)) + GAP_COLS)(
    lambda s, d: gaps.events_to_gaps(tables.lasting_events(s, d), "drop", slice_us=DAY_US))
query("sliced_groups", with_sql(*GROUPS) + " SELECT sensor, seq, pos, group_id FROM grouped")(
    lambda s, d: groups.assign_groups(events(s, d), labels.simple(gaps.events_to_gaps(events(s, d), unit=1000, slice_us=DAY_US), W), DAY_US).select("sensor", "seq", "pos", "group_id"))

# rules --------------------------------------------------------------------------------------------

FORCED = f"CASE WHEN gap > {DAY_MS} THEN 'S' END"
query("sliced_rule_users", ruled_sql(FORCED, 8))(lambda s, d: rules.apply_rules(user_gaps(s, d), [rules.Rule(F.col("gap") > DAY_MS)], lambda g: labels.ladder(g, 8), 16))
NIGHT_MS = 6 * 3_600_000
query("rule_night", ruled_sql(f"CASE WHEN gap > {NIGHT_MS} AND (at_us // {HOUR}) % 24 < 6 THEN 'S' END", 8))(
    lambda s, d: rules.apply_rules(user_gaps(s, d), [rules.Rule((F.col("gap") > NIGHT_MS) & (F.expr(f"(at_us div {HOUR}) % 24") < 6))], lambda g: labels.ladder(g, 8)))


@query("rule_per_sensor", ruled_sql(f"CASE WHEN gap > {DAY_MS} // (1 + CAST(sensor AS BIGINT) % 3) THEN 'S' END", 8))
def rule_per_sensor(s, d):
    """Each user has a limit of its own, joined on."""
    users = tables.table(s, d, "events").select("user_id").distinct()
    limits = users.select(F.col("user_id").cast("string").alias("sensor"), F.expr(f"{DAY_MS} div (1 + user_id % 3)").alias("bar"))
    return rules.apply_rules(user_gaps(s, d), [rules.Rule(F.col("gap") > F.col("bar"), dims=limits)], lambda g: labels.ladder(g, 8))


query("union_forced", f"SELECT forced, label, count(*) AS n FROM ({ruled_sql(FORCED, 8)}) GROUP BY ALL")(
    lambda s, d: rules.apply_rules(user_gaps(s, d), [rules.Rule(F.col("gap") > DAY_MS)], lambda g: labels.ladder(g, 8)).groupBy("forced", "label").agg(F.count(F.lit(1)).alias("n")))

# costs --------------------------------------------------------------------------------------------

query("lloyd_iters", f"SELECT sensor, round(avg(iters), 6) AS mean_iters, max(iters) AS max_iters FROM ({lloyd_sql(FIRST['minmax'])}) GROUP BY sensor")(
    lambda s, d: lloyd_labels(s, d, "minmax").groupBy("sensor").agg(F.round(F.avg("iters"), 6).alias("mean_iters"), F.max("iters").alias("max_iters")))
query("scan_cost", with_sql(*BY_TYPE) + f" SELECT sensor, round(avg(least(pos, {W})), 6) AS simple, round(avg({' + '.join(f'least(pos, {k})' for k in ladder_lengths(W))}), 6) AS ladder FROM gaps GROUP BY sensor")(
    lambda s, d: metrics.scan_cost(by_type(s, d), W, ladder_lengths(W)))
query("vote_agreement", with_sql(*LADDER16) + " SELECT sensor, round(avg(greatest(votes_s, votes_n - votes_s) / votes_n), 6) AS agreement FROM ladder GROUP BY sensor")(
    lambda s, d: labels.ladder(by_type(s, d), W).groupBy("sensor").agg(F.round(F.avg(F.greatest("votes_s", F.col("votes_n") - F.col("votes_s")) / F.col("votes_n")), 6).alias("agreement")))
query("split_objective", with_sql(*BY_TYPE, cuts_sql([W])) + " SELECT sensor, count(*) AS windows, CAST(sum(m) AS BIGINT) AS connectors, CAST(sum(n - m) AS BIGINT) AS separators FROM cuts GROUP BY sensor")(
    lambda s, d: split.sliding_split(by_type(s, d), W, "auto").where("cut is not null").groupBy("sensor").agg(F.count(F.lit(1)).alias("windows"), F.sum("m").alias("connectors"), F.sum(F.col("n") - F.col("m")).alias("separators")))

# queues and moving time ---------------------------------------------------------------------------

query("queue_clear", with_sql(*GROUPS) + " SELECT sensor, round(avg(size), 6) AS mean_size, max(size) AS max_size, first(moving_us ORDER BY size DESC, group_id) AS clear_us FROM facts GROUP BY sensor")(
    lambda s, d: facts(s, d).groupBy("sensor").agg(F.round(F.avg("size"), 6).alias("mean_size"), F.max("size").alias("max_size"), F.max_by("moving_us", F.struct("size", -F.col("group_id"))).alias("clear_us")))
query("moving_time_quantile", with_sql(*GROUPS, "logs AS (SELECT *, ln(moving_us + 1) AS x FROM facts)", "bars AS (SELECT sensor, quantile_cont(x, 0.9) AS bar FROM logs GROUP BY sensor)") + " SELECT sensor, group_id, moving_us FROM logs JOIN bars USING (sensor) WHERE x > bar")(
    lambda s, d: corridor.moving_time_anomalies(facts(s, d), "quantile", share=0.9).where("flagged").select("sensor", "group_id", "moving_us"))
PARTS = f"parts AS (SELECT sensor, size, (first_start // {HOUR}) % 24 AS hour, (first_start // {24 * HOUR} + 4) % 7 + 1 AS dow FROM facts)"
query("queue_day_types", with_sql(*GROUPS, PARTS) + " SELECT sensor, CASE WHEN dow IN (1, 7) THEN 'weekend' ELSE 'weekday' END AS day_type, hour, CAST(sum(size) AS BIGINT) AS cars, max(size) AS longest FROM parts GROUP BY ALL")(
    lambda s, d: groups.hour_parts(facts(s, d)).groupBy("sensor", F.when(F.col("dow").isin(1, 7), "weekend").otherwise("weekday").alias("day_type"), "hour").agg(F.sum("size").alias("cars"), F.max("size").alias("longest")))

# ranks and joins ----------------------------------------------------------------------------------

by_gap = lambda *order: Window.partitionBy("sensor").orderBy(*order)
query("gap_ntile", with_sql(*BY_TYPE) + " SELECT sensor, tile, min(gap) AS least, max(gap) AS most, count(*) AS n FROM (SELECT sensor, gap, CAST(ntile(4) OVER (PARTITION BY sensor ORDER BY gap, pos) AS INTEGER) AS tile FROM gaps) GROUP BY ALL")(
    lambda s, d: by_type(s, d).withColumn("tile", F.ntile(4).over(by_gap("gap", "pos"))).groupBy("sensor", "tile").agg(F.min("gap").alias("least"), F.max("gap").alias("most"), F.count(F.lit(1)).alias("n")))
query("gap_cume", with_sql(*BY_TYPE) + " SELECT sensor, gap, round(max(c), 6) AS cume FROM (SELECT sensor, gap, cume_dist() OVER (PARTITION BY sensor ORDER BY gap) AS c FROM gaps) GROUP BY ALL")(
    lambda s, d: by_type(s, d).withColumn("c", F.cume_dist().over(by_gap("gap"))).groupBy("sensor", "gap").agg(F.round(F.max("c"), 6).alias("cume")))
query("unlabelled_gaps", "SELECT source AS sensor, doc_id AS pos, n_chars AS gap FROM documents WHERE doc_id NOT IN (SELECT doc_id FROM labels)")(lambda s, d: doc_lengths(s, d).join(doc_truth(s, d), "pos", "left_anti").select("sensor", "pos", "gap"))

# SQL text and functions ---------------------------------------------------------------------------


@query("udf_split_cut", with_sql(*BY_TYPE, cuts_sql([W])) + " SELECT g.sensor, g.pos, c.cut FROM gaps g LEFT JOIN cuts c USING (sensor, pos)")
def udf_split_cut(s, d):
    register(s)
    return split.window_arrays(by_type(s, d), W).select("sensor", "pos", F.call_function("split_cut", "win").alias("cut"))


@query("sql_ladder", with_sql(*LADDER16) + " SELECT sensor, pos, gap, label FROM ladder")
def sql_ladder(s, d):
    """The vote in SQL: cuts of the window's suffixes, counted."""
    register(s)
    lengths = ladder_lengths(W)
    votes = " + ".join(f"coalesce(cast(gap > split_cut(slice(win, greatest(size(win) - {k - 1}, 1), {k})) as int), 0)" for k in lengths)
    return s.sql(f"WITH w AS (SELECT sensor, pos, gap, collect_list(gap) OVER (PARTITION BY sensor ORDER BY pos ROWS BETWEEN {W - 1} PRECEDING AND CURRENT ROW) AS win FROM {{g}}), v AS (SELECT sensor, pos, gap, {votes} AS s FROM w) SELECT sensor, pos, gap, CASE WHEN 2 * s > {len(lengths)} THEN 'S' ELSE 'C' END AS label FROM v", g=by_type(s, d))


@query("sql_queue", with_sql(*GROUPS) + f" SELECT sensor, first_start // {HOUR} AS period, round(avg(size), 6) AS mean_size, max(size) AS max_size FROM facts GROUP BY ALL")
def sql_queue(s, d):
    return s.sql(f"SELECT sensor, first_start div {HOUR} AS period, round(avg(size), 6) AS mean_size, max(size) AS max_size FROM {{f}} GROUP BY ALL", f=facts(s, d))


# sources, sinks, streams --------------------------------------------------------------------------


@query("read_csv_json", "SELECT kind, event_id, event_type, epoch_us(ts) AS at_us, value, props FROM events, (VALUES ('csv'), ('json')) k(kind)")
def read_csv_json(s, d):
    """The events, written as text and read back by the fixed schema, once for each kind."""
    e, out, root = tables.table(s, d, "events"), None, folder(s)
    for kind in ("csv", "json"):
        path = os.path.join(root, kind)
        e.write.format(kind).option("header", True).option("timestampNTZFormat", "yyyy-MM-dd'T'HH:mm:ss[.SSSSSS]").save(path)
        back = tables.read_text(s, path, kind).select(F.lit(kind).alias("kind"), "event_id", "event_type", tables.micros("ts").alias("at_us"), "value", "props")
        out = back if out is None else out.unionByName(back)
    return out


@query("write_labels", SIMPLE16.replace("g.sensor, g.pos, g.gap,", "g.sensor, g.pos, g.gap, g.at_us,") + " SELECT sensor, pos, gap, label, at_us // 86400000000 AS day_number FROM simple")
def write_labels(s, d):
    """Labels in the partitioned store, read back with the day that its folders name."""
    g, path = by_type(s, d), folder(s)
    tables.write_labels(labels.simple(g, W).join(g.select("sensor", "pos", "at_us"), ["sensor", "pos"]), path, buckets=4)
    return s.read.parquet(path).select("sensor", "pos", "gap", "label", F.unix_date("day").cast("bigint").alias("day_number"))
