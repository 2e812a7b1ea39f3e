"""Baselines against plain re-implementations, Lloyd to its end, charts in chunks, quantiles and sums by slices."""

import math
import statistics

import numpy as np
import pytest
from pyspark.sql import functions as F

from gapline.operators import baselines, gaps, groups, labels, metrics, slices, split, synth
from gapline.operators.kernels import SortedRing, rolled
from gapline.plans.registry import array_gaps


def marks(df):
    return "".join(r["label"] for r in df.orderBy("pos").collect())


def values_of(g):
    return [float(r["gap"]) for r in g.orderBy("pos").collect()]


def two_means(points):
    """Threshold of weighted 2-means of (centre, weight), from the middle of the ends until nothing changes."""
    centres = [c for c, _ in points]
    if len(set(centres)) < 2:
        return math.inf
    bar = (min(centres) + max(centres)) / 2
    while True:
        low, high = [p for p in points if p[0] <= bar], [p for p in points if p[0] > bar]
        if not low or not high:
            return bar
        mean = lambda side: sum(c * w for c, w in side) / sum(w for _, w in side)
        to = (mean(low) + mean(high)) / 2
        if abs(to - bar) < 1e-9 * abs(bar):
            return to
        bar = to


def plain_clustream(values, h, most, factor):
    """Micro-clusters as dictionaries of counts, sums, squares and times."""
    held, out = [], []
    for now, g in enumerate(values, 1):
        centre = lambda f: f["x"] / f["n"]
        absorbed = False
        if len(held) >= 2:
            near = min(held, key=lambda f: abs(centre(f) - g))
            if near["n"] > 1:
                radius = factor * math.sqrt(max(0.0, near["xx"] / near["n"] - centre(near) ** 2))
            else:
                radius = min(abs(centre(f) - centre(near)) for f in held if f is not near)
            if abs(centre(near) - g) <= radius:
                for k, v in (("n", 1), ("x", g), ("xx", g * g), ("t", now), ("tt", now * now)):
                    near[k] += v
                absorbed = True
        if not absorbed:
            if len(held) >= most:
                stamp = lambda f: f["t"] / f["n"] + math.sqrt(max(0.0, f["tt"] / f["n"] - (f["t"] / f["n"]) ** 2))
                old = min(held, key=stamp)
                if stamp(old) < now - h:
                    held.remove(old)
                else:
                    held.sort(key=centre)
                    k = min(range(len(held) - 1), key=lambda k: centre(held[k + 1]) - centre(held[k]))
                    held[k] = {c: held[k][c] + held[k + 1][c] for c in held[k]}
                    del held[k + 1]
            held.append({"n": 1, "x": g, "xx": g * g, "t": now, "tt": now * now})
        out.append("S" if g > two_means([(centre(f), f["n"]) for f in held]) else "C")
    return "".join(out)


@pytest.mark.parametrize("h,most", [(30, 8), (200, 5), (10, 100)])
def test_micro_clusters_against_plain_ones(spark, h, most):
    g = synth.synth(spark, 300)
    want = plain_clustream(values_of(g), h, most, 2.0)
    got = marks(baselines.clustream(g, h, most))
    assert sum(a != b for a, b in zip(got, want)) <= 1 and want.count("S") > 10  # equal but for a tie in the last digit


class PlainTree:
    """The cluster tree with lists and recursion: a leaf is a list of [weight, centre, age mark], a node a list of children."""

    FANOUT, LIGHT = 3, 0.05

    def __init__(self, height, decay):
        self.height, self.decay, self.now, self.root = height, decay, 0, {"leaf": []}

    def weight(self, e):
        return e[0] * 2 ** (-self.decay * (self.now - e[2]))

    def entries(self, node):
        if "leaf" in node:
            return [(self.weight(e), e[1]) for e in node["leaf"]]
        return [node["sum"][id(c)] for c in node["kids"]]

    def total(self, node):
        n = sum(w for w, _ in self.leaves(node))
        return n, sum(w * c for w, c in self.leaves(node)) / n

    def leaves(self, node):
        if "leaf" in node:
            return [(self.weight(e), e[1]) for e in node["leaf"]]
        return [x for c in node["kids"] for x in self.leaves(c)]

    def insert(self, node, g, depth):
        if "leaf" in node:
            held = node["leaf"]
            light = [k for k, e in enumerate(held) if self.weight(e) < self.LIGHT]
            if len(held) < self.FANOUT or (depth < self.height and not light):
                held.append([1.0, g, self.now])
            elif light:
                held[light[0]] = [1.0, g, self.now]
            else:
                both = sorted([[self.weight(e), e[1], self.now] for e in held] + [[1.0, g, self.now]], key=lambda e: e[1])
                k = min(range(len(both) - 1), key=lambda k: both[k + 1][1] - both[k][1])
                a, b = both[k], both[k + 1]
                both[k : k + 2] = [[a[0] + b[0], (a[0] * a[1] + b[0] * b[1]) / (a[0] + b[0]), self.now]]
                node["leaf"] = both
        else:
            kids = node["kids"]
            k = min(range(len(kids)), key=lambda k: abs(node["centre"][k] - g))
            w = node["w"][k] * 2 ** (-self.decay * (self.now - node["at"]))
            node["w"] = [x * 2 ** (-self.decay * (self.now - node["at"])) for x in node["w"]]
            node["at"] = self.now
            node["centre"][k] = (w * node["centre"][k] + g) / (w + 1)
            node["w"][k] = w + 1
            pair = self.insert(kids[k], g, depth + 1)
            if pair:
                sums = [self.summary(p) for p in pair]
                kids[k] = pair[0]
                node["w"][k], node["centre"][k] = sums[0]
                kids.append(pair[1])
                node["w"].append(sums[1][0]), node["centre"].append(sums[1][1])
        size = len(node["leaf"]) if "leaf" in node else len(node["kids"])
        return self.halves(node) if size > self.FANOUT else None

    def summary(self, node):
        if "leaf" in node:
            pairs = [(self.weight(e), e[1]) for e in node["leaf"]]
        else:
            fade = 2 ** (-self.decay * (self.now - node["at"]))
            pairs = [(w * fade, c) for w, c in zip(node["w"], node["centre"])]
        n = sum(w for w, _ in pairs)
        return n, sum(w * c for w, c in pairs) / n

    def halves(self, node):
        if "leaf" in node:
            held = sorted(node["leaf"], key=lambda e: e[1])
            return [{"leaf": held[: len(held) // 2]}, {"leaf": held[len(held) // 2 :]}]
        order = sorted(range(len(node["kids"])), key=lambda k: node["centre"][k])
        parts = []
        for half in (order[: len(order) // 2], order[len(order) // 2 :]):
            parts.append({"kids": [node["kids"][k] for k in half], "w": [node["w"][k] for k in half], "centre": [node["centre"][k] for k in half], "at": node["at"]})
        return parts

    def push(self, g):
        self.now += 1
        pair = self.insert(self.root, g, 1)
        if pair:
            sums = [self.summary(p) for p in pair]
            self.root = {"kids": pair, "w": [w for w, _ in sums], "centre": [c for _, c in sums], "at": self.now}


@pytest.mark.parametrize("h,height", [(40, 8), (300, 3), (20, 2)])
def test_tree_against_a_plain_one(spark, h, height):
    g = synth.synth(spark, 300)
    tree, want = PlainTree(height, math.log2(20) / h), ""
    for v in values_of(g):
        tree.push(v)
        want += "S" if v > two_means([(c, w) for w, c in tree.leaves(tree.root) if w > 1e-9]) else "C"
    got = marks(baselines.clustree(g, h, height))
    assert sum(a != b for a, b in zip(got, want)) <= 1 and want.count("S") > 10


def test_exact_macro_step_is_no_worse():
    rng = np.random.default_rng(3)
    for _ in range(50):
        c, w = rng.normal(0, 5, 12), rng.random(12) + 0.1

        def squares(bar):
            return sum(float((w[s] * (c[s] - np.average(c[s], weights=w[s])) ** 2).sum()) for s in (c <= bar, c > bar) if s.any())

        assert squares(baselines.macro_bar(c, w, "exact")) <= squares(baselines.macro_bar(c, w, "lloyd")) + 1e-9
        assert 1 <= baselines.macro_step(c, w)[1] <= 13


def test_lloyd_runs_until_stable(spark):
    g = synth.synth(spark, 200).select("sensor", "pos", (F.col("pos") % 97 * (F.col("pos") % 97) + 1).alias("gap"))
    rows = baselines.lloyd(g, 64, "first_two").orderBy("pos").collect()
    assert max(r["iters"] for r in rows) > 6
    for r in rows[::17]:
        if r["bar"] is not None:
            low, high = [x for x in r["win"] if x <= r["bar"]], [x for x in r["win"] if x > r["bar"]]
            assert (statistics.fmean(low) + statistics.fmean(high)) / 2 == pytest.approx(r["bar"])


def test_static_lloyd_is_stable(spark):
    g = synth.synth(spark, 900).select((F.col("pos") % 3).cast("string").alias("sensor"), "pos", "gap")
    for r in baselines.lloyd_static(g).collect():
        own = values_of(g.where(F.col("sensor") == r["sensor"]))
        low, high = [x for x in own if x <= r["bar"]], [x for x in own if x > r["bar"]]
        assert (statistics.fmean(low) + statistics.fmean(high)) / 2 == pytest.approx(r["bar"], abs=1e-5)


def plain_chart(values, k, h):
    s, total, out = 0, 0, ""
    for n, g in enumerate(values):
        step = (int(g) * n * 1000 // total if total else 1000) - int((1 + k) * 1000)
        s = max(0, s + step)
        out += "S" if s > h * 1000 else "C"
        s = 0 if s > h * 1000 else s
        total += int(g)
    return out


def test_chart_in_chunks_equals_the_plain_one(spark):
    g = synth.synth(spark, 500)
    want = plain_chart(values_of(g), 0.1, 0.5)
    assert want.count("S") > 5
    for places in (7, 100, 65_536):
        assert marks(baselines.cusum(g, 0.1, 0.5, places)) == want


def test_frames_in_chunks(spark):
    g = synth.synth(spark, 260).select("sensor", "pos", "gap")
    want = split.window_arrays(g, 9, 3).orderBy("pos").collect()
    for chunk in (4, 10, 50):
        assert split.window_arrays(g, 9, 3, chunk).orderBy("pos").collect() == want
        assert marks(baselines.running_mean(g, 1.3, chunk)) == marks(baselines.running_mean(g, 1.3))
    values = values_of(g)
    assert [r["win"] for r in want] == [[int(x) for x in values[max(0, p - 5) : p + 4]] for p in range(260)]


def test_quantiles_and_sums_by_slices(spark):
    rng = np.random.default_rng(4)
    rows = [("ab"[i % 2], i, int(x)) for i, x in enumerate(rng.integers(-50, 10_000, 501).tolist())]
    df = spark.createDataFrame(rows, "sensor string, pos bigint, gap bigint")
    got = {r["sensor"]: (r["low"], r["mid"]) for r in slices.quantiles(df, "gap", {"low": 0.1, "mid": 0.5}).collect()}
    for s in "ab":
        own = [g for k, _, g in rows if k == s]
        assert got[s] == pytest.approx(tuple(np.quantile(own, [0.1, 0.5])))
    parts = df.select("gap", slices.value_part("gap").alias("part")).orderBy("gap").collect()
    assert all(a["part"] <= b["part"] for a, b in zip(parts, parts[1:]))


def test_hot_sensor_is_many_tasks(spark):
    """No window over the bare sensor: a plan over one sensor keeps several partitions busy."""
    e = spark.range(40_000).select(F.lit("hot").alias("sensor"), F.col("id").alias("seq"), (F.col("id") * 7_000_000 + F.col("id") % 13 * 100_000).alias("start_us"))
    e = e.withColumn("finish_us", F.col("start_us"))
    spark.conf.set("spark.sql.adaptive.coalescePartitions.enabled", "false")
    try:
        g = gaps.events_to_gaps(e, slice_us=3_600_000_000)
        busy = g.groupBy(F.spark_partition_id()).count().count()
        cut = split.static_split(g).first()
        facts = groups.group_facts(groups.assign_groups(e, labels.static(g), 3_600_000_000))
        sizes = facts.agg(F.sum("size")).first()[0]
    finally:
        spark.conf.unset("spark.sql.adaptive.coalescePartitions.enabled")
    assert busy > 1 and sizes == 40_000
    values = np.sort(np.array(values_of(g)).astype(np.int64))
    assert (cut["cut"], cut["m"]) == split.best_cut_of(values)[:2]


def test_huge_gaps_dont_wrap():
    big = np.array([1, 2, 3, 1 << 50, (1 << 50) + 5], np.int64)
    assert split.best_cut_of(big)[:2] == (3, 3)
    ring = SortedRing(2000)
    series = np.concatenate([np.arange(1000), np.full(1000, 1 << 48)])
    for v in series.tolist():
        ring.push(v)
    assert ring.best()[:2] == (999, 1000)
    cut, m, _, _ = rolled(np.concatenate([np.arange(250), np.full(250, 1 << 52)]), 499, 500)
    assert (int(cut[-1]), int(m[-1])) == (249, 250)


def test_measures(spark):
    g = array_gaps(spark, [1, 9, 1]).withColumn("truth", F.when(F.col("gap") > 5, "S").otherwise("C"))
    assert metrics.accuracy(labels.static(g), g).first()["accuracy"] == 1.0
    got = metrics.throughput(g, 3)
    assert got["sensors"] == pytest.approx(got["per_second"] / 4)
