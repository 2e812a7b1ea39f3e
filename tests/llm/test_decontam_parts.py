"""Decontamination against brute force with one and several benchmark parts, repeated and null items; the index's own parts."""

import hashlib
import random
import re
from collections import defaultdict

import numpy as np
import pytest

from gapline.llm import decontam

WINDOW = 13


def split(text):
    return re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", re.sub("[A-Z]", lambda m: m[0].lower(), text or ""))


def brute(docs, items):
    windows = defaultdict(set)
    for i, t in items:
        w = split(t)
        for k in range(max(1, len(w) - WINDOW + 1) if w else 0):
            windows[tuple(w[k : k + WINDOW])].add("" if i is None else str(i))
    sizes, out = {len(x) for x in windows}, []
    for i, t in docs:
        w, hit, found = split(t), set(), set()
        for n in sizes:
            for k in range(len(w) - n + 1):
                if (x := windows.get(tuple(w[k : k + n]))) is not None:
                    found |= x
                    hit |= set(range(k, k + n))
        out.append((i, len(w), len(hit), len(found), hashlib.sha256(",".join(sorted(found)).encode()).hexdigest(), bool(hit) and 20 * len(hit) >= len(w)))
    return sorted(out, key=str)


def tables(seed):
    rnd = random.Random(seed)
    word = lambda: rnd.choice(["Alpha", "beta9", "Ça", "and", "of", "x"] + [f"v{k}" for k in range(60)])
    line = lambda n: rnd.choice(" \n-").join(word() for _ in range(n))
    items = [(k, line(rnd.choice((1, 5, 12, 13, 14, 40)))) for k in range(40)]
    items += [(3, items[3][1]), (4, line(20)), (None, line(16)), (None, "and of"), (90, None), (91, ""), (92, "  -- ")]
    docs = [(0, None), (1, ""), (2, "!! --")]
    for k in range(3, 60):
        t = items[rnd.randrange(len(items))][1] or "none"
        docs.append((k, " ".join((line(rnd.randint(0, 200)), t, line(rnd.choice((0, 1, 300)))))))
    return docs + [docs[5], (None, docs[6][1]), (None, None)], items


@pytest.mark.parametrize("part_bytes", [1 << 20, 300])
def test_against_brute_force(spark, part_bytes):
    docs, items = tables(part_bytes)
    d = spark.createDataFrame([(*r, "c", "r") for r in docs], "doc_id bigint, text string, spans string, row string").repartition(3)
    b = spark.createDataFrame(items, "item_id bigint, text string")
    got = [tuple(r)[:6] for r in decontam.scan(d, b, part_bytes).collect()]
    want = brute(docs, items)
    assert sorted(got, key=str) == want
    clean = decontam.clean(d, b, part_bytes)
    assert clean.columns == d.columns and sorted((str(r["doc_id"]), r["text"] or "") for r in clean.collect()) == sorted(
        (str(i), t or "") for (i, t), bad in ((x, brute([x], items)[0][5]) for x in docs) if not bad
    )


def test_suffix_array_search_and_locate():
    rng = np.random.default_rng(2)
    runs = [rng.integers(1, 4, n) for n in (1, 2, 50, 300, 300)] + [np.ones(200, np.int64)]
    runs.append(runs[3])
    text = np.concatenate([np.append(r, 0) for r in runs])
    index = decontam.FMIndex(runs, 5)
    for n in (1, 2, 3, 13):
        patterns = np.unique(np.lib.stride_tricks.sliding_window_view(text, n), axis=0)
        patterns = np.concatenate([patterns[(patterns > 0).all(1)], rng.integers(1, 6, (5, n))])
        lo, hi = index.search(patterns)
        for p, a, b in zip(patterns, lo, hi):
            want = [k for k in range(len(text) - n + 1) if (text[k : k + n] == p).all()]
            assert sorted(index.locate(np.arange(a, max(a, b))).tolist()) == want


def test_phrases_of_each_length():
    items = [(k, t) for k, t in tables(9)[1]]
    phrases, want = decontam.Phrases(items), defaultdict(set)
    back = {v: k for k, v in phrases.ids.items()}
    for i, t in items:
        w = decontam.words_of(t)
        for k in range(max(1, len(w) - WINDOW + 1) if w else 0):
            want[tuple(w[k : k + WINDOW])].add("" if i is None else str(i))
    got = {}
    for n, (_, item, ends) in phrases.by_length.items():
        for k, row in enumerate(phrases.patterns(n).tolist()):
            got[tuple(back[x] for x in row)] = {phrases.items[x] for x in item[ends[k] : ends[k + 1]]}
    assert got == want
