"""Worked values, the cut lemma by brute force, engine equality, edges."""

import itertools

import numpy as np
import pytest
from pyspark.sql import functions as F

from gapline.operators import baselines, gaps, groups, labels, rules, split, synth
from gapline.operators.kernels import SortedRing
from gapline.plans.registry import array_gaps, nine


def marks(df):
    return "".join(r["label"] for r in df.orderBy("pos").collect())


def test_worked_examples(spark):
    g = gaps.events_to_gaps(nine(spark))
    assert [r["gap"] for r in g.orderBy("pos").collect()] == [1, 2, 7, 2, 3, 9, 1, 3]
    assert marks(labels.static(g)) == "CCSCCSCC"
    cut = split.static_split(g).first()
    assert (cut["cut"], cut["mean_c"], cut["mean_s"]) == (3, 2.0, 8.0)
    sizes = groups.group_facts(groups.assign_groups(nine(spark), labels.static(g))).orderBy("group_id").collect()
    assert [r["size"] for r in sizes] == [3, 3, 3] and [r["open"] for r in sizes] == [False, False, True]
    for win in ([1, 1, 1, 8, 1, 1, 1, 4], [1, 1, 1, 4, 1, 1, 1, 1]):
        cut = split.best_cut_of(np.sort(win))[0]
        assert "".join("S" if x > cut else "C" for x in win) == "CCCSCCCC"
    last = labels.ladder(array_gaps(spark, [1, 1, 1, 8, 1, 1, 1, 4]), 8).orderBy(F.desc("pos")).first()
    assert (last["label"], last["votes_s"], last["votes_n"]) == ("S", 2, 3)


def test_cut_beats_every_partition():
    rnd = np.random.default_rng(1)
    for _ in range(60):
        v = rnd.integers(-5, 9, rnd.integers(2, 9))
        if len(set(v.tolist())) < 2:
            continue
        spread = lambda x: float(((x - x.mean()) ** 2).sum()) if len(x) else 0.0
        best = min(spread(v[np.array(m)]) + spread(v[~np.array(m)]) for m in itertools.product([False, True], repeat=len(v)))
        cut = split.best_cut_of(np.sort(v))[0]
        assert spread(v[v <= cut]) + spread(v[v > cut]) == pytest.approx(best)


def test_ties_and_flat(spark):
    assert split.best_cut_of(np.array([1, 2, 3]))[0] == 1
    assert marks(labels.simple(array_gaps(spark, [5, 5, 5, 5]), 4)) == "CCCC"
    assert labels.simple(array_gaps(spark, [1]).where("false"), 4).count() == 0
    with pytest.raises(ValueError):
        labels.ladder(array_gaps(spark, [1]), 1)


def test_engines_and_chunks_agree(spark):
    g = synth.synth(spark, 600).select("sensor", "pos", "gap")
    want = split.sliding_split(g, 20).orderBy("pos").collect()
    for other in (split.sliding_split(g, 20, "kernel", 7), split.sliding_split(g, 20, "kernel", 100), split.sliding_split(g, 20, "join")):
        assert other.orderBy("pos").collect() == want
    assert labels.ladder(g, 20, engine="kernel", chunk=50).orderBy("pos").collect() == labels.ladder(g, 20, engine="array").orderBy("pos").collect()


def test_ring_expires_in_order():
    ring = SortedRing(3)
    for g in (5, 1, 4, 2):
        ring.push(g)
    assert ring.values[:3].tolist() == [1, 2, 4]


def test_global_split_equals_plain(spark):
    g = synth.synth(spark, 3000)
    a, b = split.static_split(g).drop("sensor").first(), split.static_split_global(g, 5).drop("series").first()
    assert a == b


def test_rules_keep_forced_gaps_out(spark):
    g = array_gaps(spark, [1, 100, 1, 9, 100, 1])
    out = {r["pos"]: (r["kpos"], r["forced"], r["label"]) for r in rules.apply_rules(g, [rules.Rule(F.col("gap") > 50)], lambda k: labels.simple(k, 4)).collect()}
    assert out[2] == (None, True, "S") and out[4] == (3, False, "S") and out[6] == (4, False, "C")


def test_baselines_on_generated_truth(spark):
    g = synth.synth(spark, 1500)
    score = lambda df: df.join(g.select("pos", "truth"), "pos").agg(F.avg((F.col("label") == F.col("truth")).cast("int"))).first()[0]
    assert score(labels.constant(g)) == pytest.approx(0.9)
    assert score(labels.ladder(g, 64)) > 0.9
    assert score(baselines.mean_shift(g, 64, 0.1, "normal")) > 0.95


def test_overlap_policies(spark):
    e = spark.createDataFrame([("x", 1, 0, 10), ("x", 2, 5, 7), ("x", 3, 20, 21)], "sensor string, seq bigint, start_us bigint, finish_us bigint")
    got = {p: [r["gap"] for r in gaps.events_to_gaps(e, p).orderBy("pos").collect()] for p in ("clamp", "drop", "merge")}
    assert got == {"clamp": [0, 13], "drop": [10], "merge": [10]}
    with pytest.raises(Exception, match="overlap"):
        gaps.events_to_gaps(e).collect()
