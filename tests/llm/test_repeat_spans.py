"""Spans of repeated passages against brute force, to the word, and in every way that a group is settled."""

import random
from collections import defaultdict

import numpy as np
import pyarrow as pa
import pytest

from gapline.llm import repeats

LEAST = repeats.LEAST


def spans(words):
    text, out = sorted(words), []
    for x in text:
        if out and out[-1][1] == x:
            out[-1][1] = x + 1
        else:
            out.append([x, x + 1])
    return ",".join(f"{a}:{b}" for a, b in out)


def brute(texts):
    """(repeated words, words to drop) of each document."""
    words, seen = {i: (t or "").lower().split() for i, t in texts.items()}, defaultdict(list)
    for i in sorted(words):
        for k in range(len(words[i]) - LEAST + 1):
            seen[tuple(words[i][k : k + LEAST])].append((i, k))
    out = {}
    for i, w in words.items():
        every, drop = set(), set()
        for k in range(len(w) - LEAST + 1):
            at = seen[tuple(w[k : k + LEAST])]
            if len(at) > 1:
                every |= set(range(k, k + LEAST))
                if (i, k) != at[0]:
                    drop |= set(range(k, k + LEAST))
        out[i] = (spans(every), spans(drop))
    return out


def check(spark, texts):
    df = spark.createDataFrame(list(texts.items()), "doc_id bigint, text string").repartition(3)
    got = {r["doc_id"]: (r["repeat_spans"], r["drop_spans"]) for r in repeats.passages(df).collect()}
    assert got == brute(texts)


def neighbours_with_shifted_stretch():
    """Documents i and i + 1 share a stretch at places p + 1 and p, too short to count."""
    rnd, texts, shared = random.Random(3), {}, [f"s{k}" for k in range(40)]
    for i in range(80):
        p = 10 + (80 - i) % 80 if i % 2 else 11 + (80 - i) % 80
        texts[i] = " ".join([f"a{i}x{rnd.randrange(10**9)}" for _ in range(p)] + shared + [f"z{i}x{rnd.randrange(10**9)}" for _ in range(rnd.randrange(5, 30))])
    return texts


def test_shifted_stretches_of_neighbouring_ids_are_no_repeats(spark):
    texts = neighbours_with_shifted_stretch()
    assert all(a == "" for a, _ in brute(texts).values())
    check(spark, texts)


def mixed(seed):
    """Passages cut at all lengths around the least, copies, variants, cut-off beginnings and ends, and hot stretches."""
    rnd = random.Random(seed)
    word = lambda: f"w{rnd.randrange(4000)}"
    passages = [[word() for _ in range(rnd.choice((49, 50, 51, 60, 75, 76, 77, 120, 300)))] for _ in range(8)]
    texts = {0: None, 1: "", 2: "one two"}
    for i in range(3, 120):
        body = []
        for _ in range(rnd.randint(1, 3)):
            p = rnd.choice(passages)
            a = rnd.choice((0, 0, rnd.randrange(30)))
            body += [word() for _ in range(rnd.choice((0, 5, 60)))] + p[a : len(p) - rnd.choice((0, 0, rnd.randrange(30)))]
        texts[i] = " ".join(body + [word() for _ in range(rnd.choice((0, 3, 40)))])
    for i in range(120, 130):
        texts[i] = texts[i - 50]
    return texts


@pytest.mark.parametrize("seed", [1, 2])
def test_spans_to_the_word(spark, seed):
    check(spark, mixed(seed))


def test_crowded_groups_are_counted_and_give_the_same(spark, monkeypatch):
    monkeypatch.setattr(repeats, "CROWD", 3)
    check(spark, mixed(4))


def test_groups_are_settled_in_parts(monkeypatch):
    rng = np.random.default_rng(1)
    n, names = 400, ["key", "who", "pos", "low", "high", "near"]
    near = rng.integers(0, 2, (n, 2 * repeats.HEAD)).astype(np.uint64) * (rng.random((n, 2 * repeats.HEAD)) < 0.05)
    key, who, pos = np.sort(rng.integers(0, 40, n)), rng.integers(0, 90, n), rng.integers(30, 300, n)
    rows = [pa.array(key), pa.array(who), pa.array(pos), pa.array(np.zeros(n, np.int32)), pa.array(np.full(n, repeats.HEAD, np.int32)), pa.array([x.tobytes() for x in near], pa.binary())]
    whole = pa.RecordBatch.from_arrays(rows, names)
    got = []
    for step, least in ((n, 10**6), (13, 7)):
        monkeypatch.setattr(repeats, "ROWS", least)
        got.append(sorted(tuple(r.values()) for b in repeats._settle([whole.slice(k, step) for k in range(0, n, step)]) for r in b.to_pylist()))
    assert got[0] == got[1] and got[0]
