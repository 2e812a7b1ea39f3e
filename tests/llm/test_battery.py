"""The randomness battery's tails against enumeration, and the step-up rule against its definition."""

import itertools
import math
import random
from collections import Counter

import numpy as np
import pytest

from gapline.llm import secrets


@pytest.mark.parametrize("n,k", [(3, 2), (6, 3), (5, 4), (8, 2)])
def test_uniformity_against_all_strings(n, k):
    seen = Counter(sum(x * x for x in Counter(s).values()) for s in itertools.product(range(k), repeat=n))
    for squares in range(1, n * n + 1):
        want = sum(c for s, c in seen.items() if s >= squares) / k**n
        assert abs(secrets.uniformity(n, k, squares) - want) < 1e-10


def test_uniformity_of_draws_has_its_level():
    rng = np.random.default_rng(4)
    for n, k in ((24, 64), (60, 36), (128, 16), (200, 64)):
        p = [secrets.uniformity(n, k, int((np.bincount(rng.integers(0, k, n)) ** 2).sum())) for _ in range(4000)]
        for level in (0.01, 0.05, 0.2):
            assert np.mean(np.array(p) <= level) <= level + 3.5 * math.sqrt(level / 4000)


@pytest.mark.parametrize("a,b", [(1, 1), (2, 3), (4, 4), (1, 6)])
def test_runs_against_all_orders(a, b):
    orders = [np.isin(np.arange(a + b), c) for c in itertools.combinations(range(a + b), a)]
    runs = [1 + int((o[1:] != o[:-1]).sum()) for o in orders]
    for o, r in zip(orders, runs):
        few, many = np.mean(np.array(runs) <= r), np.mean(np.array(runs) >= r)
        assert abs(secrets.run_test(o) - min(1, 2 * min(few, many))) < 1e-12


def test_serial_moments_against_all_orders():
    v = np.array([1.0, 5, 2, 2, 9, 0])
    sums = [secrets.serial_moments(np.array(p))[0] for p in itertools.permutations(v)]
    _, mean, variance = secrets.serial_moments(v)
    assert abs(np.mean(sums) - mean) < 1e-9 and abs(np.var(sums) - variance) < 1e-8


def test_step_up_rule():
    rnd = random.Random(6)
    for _ in range(30):
        ps = [10 ** (-secrets.P_BIN * rnd.randrange(0, rnd.choice((20, 200)))) for _ in range(rnd.randint(1, 60))]
        order = sorted(ps)
        level = 0.1
        kept = [k for k, p in enumerate(order, 1) if p <= level * k / len(ps) + 1e-15]
        want = set(order[: max(kept, default=0)])
        bins = Counter(round(-math.log10(p) / secrets.P_BIN) for p in ps)
        cut = secrets.rejections([sorted(bins.items())], level)[0]
        assert {p for p in ps if round(-math.log10(p) / secrets.P_BIN) >= cut} == want


def test_no_candidates_no_rejections(spark):
    df = spark.createDataFrame([(1, "plain words only"), (2, None), (3, "")], "doc_id bigint, text string")
    assert [r["spans"] for r in secrets.scan(df).orderBy("doc_id").collect()] == ["", "", ""]


def test_candidates_keep_off_base_spans():
    key = "Zq8" * 10
    text = f"token={key} {key}x AKIA{'A1' * 10} {key}"
    base = secrets.base_spans(text)
    found, tests = secrets.candidates(text, base)
    assert [text[s:e] for s, e, *_ in found] == [key + "x", key] and len(tests) == 2
