"""The experiments over their whole grids: accuracy over windows and methods on both generated sets, costs, weeks, nations."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from gapline.functions.arrays import best_cut, label, ladder_lengths
from gapline.operators import baselines, corridor, gaps, groups, labels, rules, split, synth
from gapline.operators.kernels import sliding_kernel
from gapline.operators.slices import halo, own, small
from gapline.plans.registry import BY_TYPE, CHANGED, DAY, DAY_GAPS, JUDGED_DOCS, LONG_TEXT, STATIC_SQL, W, by_type, cuts_sql, ladder_sql, query, ruled_sql, shift_sql, with_sql
from gapline.plans.use_case import GROUPS, HOUR, PARTS, facts
from gapline.sources import tables

#: Windows that SQL follows, and all windows of the published curves.
SHORT, WINDOWS = (8, 16, 32, 64, 128, 256), (8, 16, 32, 64, 128, 256, 512, 1024)
RULE_MS = 30_000
#: Readings and levels of the change test.
SHIFTS = [(p, a) for p in ("rank", "normal", "mean_se") for a in baselines.QUANTILES]

# accuracy over windows and methods ----------------------------------------------------------------


def named(rows: DataFrame, by: dict[tuple[str, int], Column]) -> DataFrame:
    """method, w, sensor, pos, label: a row for each of a row's labels."""
    each = F.array(*(F.struct(F.lit(name).alias("method"), F.lit(w).alias("w"), c.alias("label")) for (name, w), c in by.items()))
    return rows.select("sensor", "pos", F.explode(each).alias("v")).select("v.method", "v.w", "sensor", "pos", "v.label")


def split_labels(g: DataFrame, windows: tuple[int, ...], more: bool = False) -> DataFrame:
    """Simple and ladder labels at every window from one run of the kernel; more: also the ladder without windows below 16."""
    lengths = ladder_lengths(max(windows))
    cuts = sliding_kernel(g.select("sensor", "pos", "gap"), lengths)
    vote = {k: label(F.col("gap"), F.col("cut")[i]) for i, k in enumerate(lengths)}
    by = {}
    for w in windows:
        by["simple", w] = vote[w]
        by["ladder", w] = labels.majority([vote[k] for k in ladder_lengths(w)])[0]
        if more and w >= 16:
            by["ladder_min16", w] = labels.majority([vote[k] for k in ladder_lengths(w, 16)])[0]
    return named(cuts, by)


def shift_labels(g: DataFrame, windows: tuple[int, ...]) -> list[DataFrame]:
    """The change test's readings and levels, all from one pass a window."""
    return [named(baselines.shift_scores(g, w), {(f"mvcd_{p}_{a}", w): baselines.shift_label(a, p) for p, a in SHIFTS}) for w in windows]


def one(df: DataFrame, name: str, w: int) -> DataFrame:
    return df.select(F.lit(name).alias("method"), F.lit(w).alias("w"), "sensor", "pos", "label")


def short_labels(g: DataFrame) -> DataFrame:
    """What SQL follows."""
    return reduce(DataFrame.unionByName, [split_labels(g, SHORT), *shift_labels(g, SHORT)])


def all_labels(g: DataFrame) -> DataFrame:
    """Every method at every window or horizon; those without a window at 0."""
    each = [split_labels(g, WINDOWS, True), *shift_labels(g, WINDOWS)]
    each += [one(f(g), name, 0) for name, f in (("constant", labels.constant), ("running_mean", baselines.running_mean), ("cusum", baselines.cusum))]
    each += [one(labels.deferred(g, w, 5), "deferred", w) for w in (16, 64)]
    each.append(baselines.micro_clusters(g, baselines.micro_models(WINDOWS)).select("method", F.col("h").alias("w"), "sensor", "pos", "label"))
    return reduce(DataFrame.unionByName, each)


def plain_grid(g: DataFrame, every) -> DataFrame:
    """method, w, n, accuracy on all texts with a label, and after_change on a source's 256 texts from each change of thirds on; the truth is met once."""
    truth = g.select("sensor", "pos", "truth", F.expr(CHANGED).alias("after"))
    met = every(g.select("sensor", "pos", "gap")).join(small(truth), ["sensor", "pos"]).withColumn("ok", (F.col("label") == F.col("truth")).cast("int"))
    return met.groupBy("method", "w").agg(F.count(F.lit(1)).alias("n"), F.round(F.avg("ok"), 6).alias("accuracy"), F.round(F.avg(F.when(F.col("after"), F.col("ok"))), 6).alias("after_change"))


def ruled_grid(g: DataFrame, every) -> DataFrame:
    """method, w, n, accuracy on the texts that the rule for long ones leaves, accuracy_all with those it settles.

    Texts that the rule settles are S for every method, as they never enter a window.
    """
    bar = F.col("gap") > LONG_TEXT
    kept = rules.apply_rules(g, [rules.Rule(bar)], labels.constant)
    free = kept.where("not forced").select("sensor", F.col("kpos").alias("pos"), "gap", F.col("pos").alias("at"))
    truth = free.join(g.select("sensor", F.col("pos").alias("at"), "truth"), ["sensor", "at"]).select("sensor", "pos", "truth")
    met = every(free.select("sensor", "pos", "gap")).join(small(truth), ["sensor", "pos"]).withColumn("ok", (F.col("label") == F.col("truth")).cast("int"))
    right = g.where(bar).agg(F.count(F.lit(1)).alias("forced_n"), F.coalesce(F.sum((F.col("truth") == "S").cast("int")), F.lit(0)).alias("forced_ok"))
    by = met.groupBy("method", "w").agg(F.count(F.lit(1)).alias("n"), F.sum("ok").alias("ok"))
    everywhere = F.round((F.col("ok") + F.col("forced_ok")) / (F.col("n") + F.col("forced_n")), 6)
    return by.crossJoin(F.broadcast(right)).select("method", "w", "n", F.round(F.col("ok") / F.col("n"), 6).alias("accuracy"), everywhere.alias("accuracy_all"))


def grid_labels_sql() -> list[str]:
    """voted(method, w, sensor, pos, label) of the methods and windows that SQL follows, from gaps(sensor, pos, gap)."""
    windows = ", ".join(f"({w})" for w in SHORT)
    parts = [
        cuts_sql(ladder_lengths(max(SHORT))),
        ladder_sql(ladder_lengths(max(SHORT))).split("ladder AS")[0].rstrip().rstrip(","),
        f"ws(w) AS (VALUES {windows})",
        """voted AS (SELECT w, sensor, pos, CASE WHEN 2 * sum(CAST(v = 'S' AS INT)) > count(*) THEN 'S' ELSE 'C' END AS ladder,
          max(CASE WHEN len = w THEN v END) AS simple FROM each JOIN ws ON len <= w GROUP BY w, sensor, pos)""",
    ]
    shifts = " UNION ALL ".join(f"SELECT 'mvcd_{p}_{a}' AS method, {w} AS w, sensor, pos, label FROM ({shift_sql(w, a, p, ())})" for p, a in SHIFTS for w in SHORT)
    parts.append(f"named AS (SELECT 'ladder' AS method, w, sensor, pos, ladder AS label FROM voted UNION ALL SELECT 'simple', w, sensor, pos, simple FROM voted UNION ALL {shifts})")
    return parts


PLAIN_GRID = with_sql(*JUDGED_DOCS, *grid_labels_sql()) + f"""
  SELECT method, CAST(w AS INTEGER) AS w, count(*) AS n, round(avg(ok), 6) AS accuracy, round(avg(CASE WHEN after THEN ok END), 6) AS after_change
  FROM (SELECT m.method, m.w, CAST(m.label = s.truth AS INT) AS ok, {CHANGED} AS after FROM named m JOIN judged s USING (sensor, pos)) GROUP BY ALL"""
query("accuracy_grid", PLAIN_GRID)(lambda s, d: plain_grid(tables.judged_documents(s, d), short_labels))
RULED_GRID = (
    with_sql(
        *JUDGED_DOCS[:2],
        f"settled AS (SELECT sensor, pos, gap, truth, gap > {LONG_TEXT} AS forced FROM judged)",
        "kept AS (SELECT sensor, row_number() OVER (PARTITION BY sensor ORDER BY pos) AS pos, gap, truth FROM settled WHERE NOT forced)",
        "gaps AS (SELECT sensor, pos, gap FROM kept)", *grid_labels_sql(),
        "forced AS (SELECT count(*) AS forced_n, coalesce(sum(CAST(truth = 'S' AS INT)), 0) AS forced_ok FROM settled WHERE forced)",
        "hits AS (SELECT m.method, m.w, count(*) AS n, sum(CAST(m.label = k.truth AS INT)) AS ok FROM named m JOIN kept k USING (sensor, pos) GROUP BY ALL)",
    )
    + " SELECT method, CAST(w AS INTEGER) AS w, n, round(CAST(ok AS DOUBLE) / n, 6) AS accuracy, round(CAST(ok + forced_ok AS DOUBLE) / (n + forced_n), 6) AS accuracy_all FROM hits, forced"
)
query("day_accuracy_grid", RULED_GRID)(lambda s, d: ruled_grid(tables.judged_documents(s, d), short_labels))


@query("accuracy_curve_all")
def accuracy_curve_all(s, d):
    """Every method at every window or horizon on the texts with a label, without and with the rule for long ones, with the least, most and spread of its accuracy over windows."""
    g = tables.judged_documents(s, d)
    both = [f(g, all_labels).select(F.lit(name).alias("data"), "method", "w", "n", "accuracy") for name, f in (("all", plain_grid), ("ruled", ruled_grid))]
    over = Window.partitionBy("data", "method")
    return both[0].unionByName(both[1]).withColumns({"least": F.min("accuracy").over(over), "most": F.max("accuracy").over(over), "deviation": F.round(F.stddev_pop("accuracy").over(over), 5)})


RULED = ruled_sql(f"CASE WHEN gap > {RULE_MS} THEN 'S' END", 64, ())
NIGHT = with_sql(*DAY, f"labelled AS ({RULED})", recursive=True) + """
  SELECT d.night, CAST((d.pos - 1) * 20 // 12305 AS INTEGER) AS part, count(*) AS n, round(avg(CAST(l.label = d.truth AS INT)), 6) AS accuracy, CAST(sum(CAST(l.forced AS INT)) AS BIGINT) AS forced
  FROM labelled l JOIN day d USING (sensor, pos) GROUP BY ALL"""


@query("night_accuracy", NIGHT)
def night_accuracy(s, d):
    """Accuracy in each twentieth of the generated day, of which the last is night, under the rule."""
    g = synth.synth_day(s)
    got = rules.apply_rules(g, [rules.Rule(F.col("gap") > RULE_MS)], lambda k: labels.ladder(k, 64))
    met = got.join(g.select("sensor", "pos", "truth", "night"), ["sensor", "pos"]).withColumn("part", F.expr("cast((pos - 1) * 20 div 12305 as int)"))
    ok = (F.col("label") == F.col("truth")).cast("int")
    return met.groupBy("night", "part").agg(F.count(F.lit(1)).alias("n"), F.round(F.avg(ok), 6).alias("accuracy"), F.sum(F.col("forced").cast("int")).alias("forced"))


# objective and operations of each window ----------------------------------------------------------

DETAIL = with_sql(
    *BY_TYPE, cuts_sql([W]),
    "sums AS (SELECT sensor, pos, max(y) AS y, sum(CAST(gap AS HUGEINT) * gap) AS xx FROM win GROUP BY sensor, pos)",
    "best_of AS (SELECT c.sensor, c.pos, c.m, c.n, r.x, s.y, CAST(s.xx AS DOUBLE) AS xx FROM cuts c JOIN ranked r ON r.best = 1 AND r.sensor = c.sensor AND r.pos = c.pos JOIN sums s ON s.sensor = c.sensor AND s.pos = c.pos)",
    "objective AS (SELECT *, CAST(x AS DOUBLE) * CAST(x AS DOUBLE) / m + CAST(y - x AS DOUBLE) * CAST(y - x AS DOUBLE) / (n - m) AS f FROM best_of)",
) + " SELECT sensor, pos, m, n, round(CAST(x AS DOUBLE) / m, 6) AS mean_c, round(CAST(y - x AS DOUBLE) / (n - m), 6) AS mean_s, round(f / n / 1000000, 3) AS f, round((xx - f) / n / 1000000, 3) AS d FROM objective"


@query("split_details", DETAIL)
def split_details(s, d):
    """Counts, means, F (squares of the means) and D (squares within the clusters) of each window's cut; F and D a gap, in square seconds."""
    rows = split.window_arrays(by_type(s, d), W).withColumn("b", best_cut(F.col("win"))).where("b.cut is not null")
    total = lambda a: F.aggregate(a, F.lit(0).cast("bigint"), lambda t, g: t + g)
    squares = F.aggregate("win", F.lit(0).cast("decimal(38,0)"), lambda t, g: (t + g.cast("decimal(18,0)") * g.cast("decimal(18,0)")).cast("decimal(38,0)"))
    rows = rows.select("sensor", "pos", "b.m", "b.n", total(F.filter("win", lambda g: g <= F.col("b.cut"))).alias("x"), total(F.col("win")).alias("y"), squares.cast("double").alias("xx"))
    x, rest = F.col("x").cast("double"), (F.col("y") - F.col("x")).cast("double")
    rows = rows.withColumn("f", x * x / F.col("m") + rest * rest / (F.col("n") - F.col("m")))
    each = lambda v: F.round(v / F.col("n") / 1_000_000, 3)
    return rows.select("sensor", "pos", "m", "n", F.round(x / F.col("m"), 6).alias("mean_c"), F.round(rest / (F.col("n") - F.col("m")), 6).alias("mean_s"), each(F.col("f")).alias("f"), each(F.col("xx") - F.col("f")).alias("d"))


@query("scan_counters", with_sql(*BY_TYPE) + f" SELECT sensor, CAST(sum({' + '.join(f'least(pos, {k})' for k in ladder_lengths(64))}) AS BIGINT) AS scanned, count(*) AS updates FROM gaps GROUP BY sensor")
def scan_counters(s, d):
    """Values that the kernel scanned for the ladder's windows, as it counted them."""
    each = sliding_kernel(by_type(s, d), ladder_lengths(64)).select("sensor", F.aggregate("n", F.lit(0).cast("bigint"), lambda t, k: t + k).alias("k"))
    return each.groupBy("sensor").agg(F.sum("k").alias("scanned"), F.count(F.lit(1)).alias("updates"))


@query("macro_steps")
def macro_steps(s, d):
    """Iterations of the micro-cluster methods' macro step, a gap, on the first 3,000 generated gaps' regime."""
    g = synth.synth(s, 3000)
    each = [f(g, 64).select(F.lit(name).alias("method"), "steps") for name, f in (("clustream", baselines.clustream_steps), ("clustree", baselines.clustree_steps))]
    return each[0].unionByName(each[1]).groupBy("method").agg(F.count(F.lit(1)).alias("updates"), F.round(F.avg("steps"), 6).alias("mean_steps"), F.max("steps").alias("max_steps"))


# weeks and peaks ----------------------------------------------------------------------------------

WEEK = "week AS (SELECT f.* FROM facts f, (SELECT min(first_start) // 86400000000 AS day0 FROM facts) z WHERE f.first_start // 86400000000 < z.day0 + 7)"
KIND = "CASE WHEN dow IN (1, 7) THEN 'weekend' ELSE 'weekday' END"


def week(f: DataFrame) -> DataFrame:
    """Groups of the first seven days."""
    day0 = f.agg(F.min(F.expr("first_start div 86400000000")).alias("day0"))
    return f.join(F.broadcast(day0), F.expr("first_start div 86400000000 < day0 + 7")).drop("day0")


@query("queue_week", with_sql(*GROUPS, WEEK) + f"""
  SELECT sensor, first_start // 86400000000 AS day, (first_start // {HOUR}) % 24 AS hour, count(*) AS groups, round(avg(size), 6) AS mean_size, max(size) AS max_size, max(moving_us) AS longest_us FROM week GROUP BY ALL""")
def queue_week(s, d):
    """Queue lengths hour by hour over the first week: mean, largest, and the time the longest takes to clear."""
    parts = groups.hour_parts(week(facts(s, d)))
    return parts.groupBy("sensor", "day", "hour").agg(F.count(F.lit(1)).alias("groups"), F.round(F.avg("size"), 6).alias("mean_size"), F.max("size").alias("max_size"), F.max("moving_us").alias("longest_us"))


def peaks_sql(by: str) -> str:
    return f"""profile AS (SELECT sensor, {by}, hour, CAST(sum(size) AS BIGINT) AS cars FROM parts GROUP BY ALL),
      near AS (SELECT *, max(cars) OVER (w ROWS BETWEEN 1 PRECEDING AND 1 FOLLOWING) AS around, lag(cars) OVER w AS earlier FROM profile WINDOW w AS (PARTITION BY sensor, {by.split(' AS ')[-1]} ORDER BY hour)),
      best AS (SELECT *, CAST(row_number() OVER (PARTITION BY sensor, {by.split(' AS ')[-1]} ORDER BY cars DESC, hour) AS INTEGER) AS rank FROM near WHERE cars = around AND (earlier IS NULL OR earlier < cars))"""


@query("queue_peaks_day_type", with_sql(*GROUPS, PARTS, peaks_sql(f"{KIND} AS day_type")) + " SELECT sensor, day_type, hour, cars, rank FROM best WHERE rank <= CASE WHEN day_type = 'weekend' THEN 1 ELSE 2 END")
def queue_peaks_day_type(s, d):
    """Peak hours of each sensor: two on weekdays, one at weekends."""
    parts = groups.hour_parts(facts(s, d)).withColumn("day_type", F.when(F.col("dow").isin(1, 7), "weekend").otherwise("weekday"))
    profile = parts.groupBy("sensor", "day_type", "hour").agg(F.sum("size").alias("cars"))
    return groups.peaks(profile, ["sensor", "day_type"], "hour", "cars").where("rank <= if(day_type = 'weekend', 1, 2)")


@query("queue_peaks_week", with_sql(*GROUPS, WEEK, PARTS.replace("FROM facts", "FROM week"), peaks_sql("first_start // 86400000000 AS day")) + " SELECT sensor, day, hour, cars, rank FROM best WHERE rank <= 2")
def queue_peaks_week(s, d):
    """The two largest peaks of each day of the first week."""
    profile = groups.hour_parts(week(facts(s, d))).groupBy("sensor", "day", "hour").agg(F.sum("size").alias("cars"))
    return groups.peaks(profile, ["sensor", "day"], "hour", "cars")


# sensors of a nation ------------------------------------------------------------------------------

#: Days that a group of shipping days must last to be flagged.
LONG_DAYS, MONTH = 20, 30
NATION = with_sql(
    *DAY_GAPS, STATIC_SQL,
    "numbered AS (SELECT *, row_number() OVER (PARTITION BY sensor ORDER BY start_us, seq) - 1 AS pos FROM ev)",
    "grouped AS (SELECT n.*, CAST(sum(coalesce(CAST(g.gap > b.gap AS INT), 0)) OVER (PARTITION BY n.sensor ORDER BY n.pos) AS BIGINT) AS group_id FROM numbered n LEFT JOIN gaps g USING (sensor, pos) LEFT JOIN best b USING (sensor))",
    "facts AS (SELECT sensor, group_id, count(*) AS size, min(start_us) AS first_start, max(finish_us) AS last_finish FROM grouped GROUP BY sensor, group_id)",
    f"flagged AS (SELECT f.*, s_nationkey AS nation FROM facts f JOIN supplier ON s_suppkey = CAST(sensor AS BIGINT) WHERE last_finish - first_start > {LONG_DAYS})",
) + """ SELECT a.sensor AS upstream, b.sensor AS downstream, a.group_id AS a_group_id, b.group_id AS b_group_id, a.size AS a_size, b.size AS b_size, a.first_start AS a_first_start, b.first_start AS b_first_start
  FROM flagged a JOIN flagged b ON a.nation = b.nation AND CAST(a.sensor AS BIGINT) < CAST(b.sensor AS BIGINT) AND a.first_start <= b.last_finish AND b.first_start <= a.last_finish"""  # fmt: skip


@query("corridor_nation_pairs", NATION)
def corridor_nation_pairs(s, d):
    """Suppliers of one nation as sensors of one corridor: pairs whose long shipping groups overlap."""
    e = gaps.reads_to_events(tables.day_bits(s, d))
    f = groups.group_facts(groups.assign_groups(e, labels.static(gaps.events_to_gaps(e)), 365))
    at = tables.table(s, d, "supplier").select(F.col("s_suppkey").cast("string").alias("sensor"), F.col("s_nationkey").alias("corridor"), F.col("s_suppkey").cast("bigint").alias("rank"))
    return corridor.shared_anomalies(corridor.moving_time_anomalies(f, "limit", limit_us=LONG_DAYS), at, 0, MONTH)


# operators around the methods ---------------------------------------------------------------------


@query("grid", "SELECT m.method, w.w, a.alpha FROM (VALUES ('rank'), ('normal'), ('mean_se')) m(method), (VALUES (8), (16), (32), (64), (128), (256), (512), (1024)) w(w), (VALUES (CAST(0.1 AS DOUBLE)), (CAST(0.01 AS DOUBLE)), (CAST(0.001 AS DOUBLE))) a(alpha)")
def grid(s, d):
    """Methods, windows and levels of the change test, each with each."""
    of = lambda name, kind, values: s.createDataFrame([(v,) for v in values], f"{name} {kind}")
    return of("method", "string", ("rank", "normal", "mean_se")).crossJoin(of("w", "int", WINDOWS)).crossJoin(of("alpha", "double", tuple(baselines.QUANTILES)))


@query("events_sample", "SELECT event_id, event_type FROM events WHERE (event_id * 48271 + 11) % 2147483647 % 100 < 10")
def events_sample(s, d):
    """A tenth of the events, by a hash of their number, so that reruns agree."""
    return tables.table(s, d, "events").where("(event_id * 48271 + 11) % 2147483647 % 100 < 10").select("event_id", "event_type")


@query("gap_first_nth", with_sql(*BY_TYPE) + """ SELECT sensor, pos, first_value(gap) OVER w AS first_gap, nth_value(gap, 2) OVER w AS second_gap, last_value(gap) OVER w AS last_gap FROM gaps
  WINDOW w AS (PARTITION BY sensor ORDER BY pos ROWS BETWEEN 4 PRECEDING AND 2 FOLLOWING)""")
def gap_first_nth(s, d):
    """First, second and last gap from four before to two after."""
    rows, order = halo(by_type(s, d).select("sensor", "pos", "gap"), 4, 2)
    frame = order.rowsBetween(-4, 2)
    return own(rows.withColumns({"first_gap": F.first("gap").over(frame), "second_gap": F.nth_value("gap", 2).over(frame), "last_gap": F.last("gap").over(frame)})).drop("gap")


@query("null_safe_truth", "SELECT d.doc_id, l.quality IS NOT DISTINCT FROM 1 AS good FROM documents d LEFT JOIN labels l USING (doc_id)")
def null_safe_truth(s, d):
    met = tables.table(s, d, "documents").select("doc_id").join(tables.table(s, d, "labels").select("doc_id", "quality"), "doc_id", "left")
    return met.select("doc_id", F.col("quality").eqNullSafe(F.lit(1)).alias("good"))


# SQL text -----------------------------------------------------------------------------------------

BEST_SQL = STATIC_SQL + " SELECT sensor, gap AS cut, m, n FROM best"


@query("sql_static", with_sql(*BY_TYPE, BEST_SQL))
def sql_static(s, d):
    """The static split in SQL text."""
    return s.sql(
        """WITH upto AS (SELECT sensor, gap, row_number() OVER o AS m, sum(gap) OVER o AS x, count(*) OVER p AS n, sum(gap) OVER p AS y FROM {g}
             WINDOW o AS (PARTITION BY sensor ORDER BY gap, pos ROWS UNBOUNDED PRECEDING), p AS (PARTITION BY sensor)),
           scored AS (SELECT *, power(cast(n * x - m * y AS double), 2) / cast(m * (n - m) AS double) AS score FROM upto WHERE m < n)
           SELECT sensor, max_by(gap, struct(score, -m)) AS cut, cast(max_by(m, struct(score, -m)) AS bigint) AS m, max(n) AS n FROM scored WHERE score > 0 GROUP BY sensor""",
        g=by_type(s, d),
    )


@query("sql_groups", with_sql(*GROUPS) + " SELECT sensor, group_id, size, moving_us FROM facts")
def sql_groups(s, d):
    """Groups and their facts in SQL text, from events and labels."""
    events = tables.instant_events(s, d)
    return s.sql(
        """WITH numbered AS (SELECT *, row_number() OVER (PARTITION BY sensor ORDER BY start_us, seq) - 1 AS pos FROM {e}),
           grouped AS (SELECT n.*, sum(if(l.label = 'S', 1, 0)) OVER (PARTITION BY n.sensor ORDER BY n.pos) AS group_id FROM numbered n LEFT JOIN {l} l ON l.sensor = n.sensor AND l.pos = n.pos)
           SELECT sensor, group_id, count(*) AS size, max(finish_us) - min(start_us) AS moving_us FROM grouped GROUP BY sensor, group_id""",
        e=events, l=labels.simple(by_type(s, d), W),
    )


@query("sql_mean_change", shift_sql(32, 0.01, "normal"))
def sql_mean_change(s, d):
    """The mean-change test in SQL text."""
    return s.sql(
        f"""WITH sums AS (SELECT sensor, pos, gap, count(*) OVER f AS n, sum(gap) OVER f AS x, sum(cast(gap AS decimal(38,0)) * gap) OVER f AS xx FROM {{g}}
              WINDOW f AS (PARTITION BY sensor ORDER BY pos ROWS BETWEEN 31 PRECEDING AND CURRENT ROW)),
            parts AS (SELECT *, cast(n * xx - cast(x AS decimal(38,0)) * x AS double) AS spread, cast(n * gap - x AS double) AS off FROM sums)
            SELECT sensor, pos, gap, CASE WHEN n > 1 AND spread > 0 AND off / n / sqrt(spread / (n * (n - 1))) > {baselines.QUANTILES[0.01]}D THEN 'S' ELSE 'C' END AS label FROM parts""",
        g=by_type(s, d),
    )


@query("sql_deferred", with_sql(*BY_TYPE, cuts_sql([W], ahead=5)) + " SELECT g.sensor, g.pos, g.gap, CASE WHEN g.gap > c.cut THEN 'S' ELSE 'C' END AS label FROM gaps g LEFT JOIN cuts c USING (sensor, pos)")
def sql_deferred(s, d):
    """Deferred labels in SQL text."""
    from gapline.functions.register import register

    register(s)
    return s.sql(
        f"""SELECT sensor, pos, gap, CASE WHEN gap > split_cut(collect_list(gap) OVER (PARTITION BY sensor ORDER BY pos ROWS BETWEEN {W - 6} PRECEDING AND 5 FOLLOWING)) THEN 'S' ELSE 'C' END AS label FROM {{g}}""",
        g=by_type(s, d),
    )
