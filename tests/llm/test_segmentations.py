"""The forward sums of the language model against all segmentations, and languages taken in groups."""

import itertools
import math
import random

import numpy as np
import pytest

from gapline.llm import langid

PIECES = ["▁", "a", "b", "ab", "▁a", "▁ab", "ba", "bab", "é", "aé"]


def ways(word, p, unknown):
    """(probability, pieces) of every segmentation; characters that are no piece stand alone."""
    if not word:
        yield 1.0, []
        return
    for n in range(1, len(word) + 1):
        piece = word[:n]
        if piece in p or (n == 1 and piece not in p):
            for rest, found in ways(word[n:], p, unknown):
                yield rest * p.get(piece, unknown), [piece, *found]


def words(n):
    rnd = random.Random(n)
    return ["▁" + "".join(rnd.choice("abéz") for _ in range(rnd.randint(0, 7))) for _ in range(n)]


def test_forward_and_expected_uses_against_enumeration():
    rng, trie, some = np.random.default_rng(1), langid.Pieces(PIECES), list(dict.fromkeys(words(60)))
    p = rng.random((len(PIECES) + 1, 3))
    p[-1] = 0.01
    lattice = langid.Lattice(trie, some)
    totals = lattice.totals(lattice.forward(p))
    weight = rng.integers(0, 4, (len(some), 3)).astype(float)
    uses, want = lattice.expected(p, weight), np.zeros_like(p)
    for i, word in enumerate(some):
        for k in range(3):
            each = list(ways(word, dict(zip(PIECES, p[:-1, k])), p[-1, k]))
            total = sum(x for x, _ in each)
            assert totals[i, k] == pytest.approx(total, rel=1e-12)
            for x, found in each:
                for piece in found:
                    want[PIECES.index(piece) if piece in PIECES else -1, k] += weight[i, k] * x / total
    assert np.allclose(uses, want, rtol=1e-9)


def samples():
    rnd = random.Random(2)
    return {f"l{k}": [" ".join("".join(rnd.choice("ab" * (k + 1) + "é" + "cdefg"[k]) for _ in range(5)) for _ in range(30)) for _ in range(4)] for k in range(5)}


def test_scores_are_sums_over_words_and_groups_change_nothing(monkeypatch):
    texts = [" ".join(x) for x in itertools.islice(itertools.product(["abab", "Ébba", "cc-dd", "x9y", "eeé."], repeat=3), 40)] + ["", "12 .", "a" * 100, None]
    whole = langid.Scorer(langid.Model.fit(PIECES, samples()))
    first = whole.predict(texts)
    p = [dict(zip(PIECES, whole.model.probabilities(k, k + 1)[:-1, 0])) for k in range(5)]
    for text, lang, score in zip(texts[:20], *first):
        logs = [sum(math.log(sum(x for x, _ in ways("▁" + w, q, langid.FLOOR))) for w in text.lower().replace("-", " ").replace("9", " ").replace(".", " ").split()) for q in p]
        assert lang == whole.model.languages[int(np.argmax(logs))]
        assert score == pytest.approx(1 / sum(math.exp(x - max(logs)) for x in logs))
    assert first[0][-4:-2] == ["und", "und"] and first[0][-1] == "und"
    monkeypatch.setattr(langid, "GROUP", 2)
    monkeypatch.setattr(langid, "CELLS", 500)
    again = langid.Scorer(langid.Model.fit(PIECES, samples())).predict(texts)
    assert again[0] == first[0] and np.allclose(again[1], first[1])


def test_every_label_is_learned_within_the_bounds(spark):
    rnd, rows = random.Random(3), []
    for i in range(400):
        lang = f"l{i % 20}"
        rows.append((i, " ".join("".join(rnd.choice("abcdefghijklmnopqrst"[i % 20] + "ae") for _ in range(4)) for _ in range(9)), lang))
    rows += [(5, "zz " * 3, "l5")] * 50
    df = spark.createDataFrame(rows, "doc_id bigint, text string, lang string")
    model = langid.fit(df, sample=5, chars=100)
    assert model.languages == sorted({f"l{k}" for k in range(20)}) and all(len(at) for at, _ in model.uses)


def test_without_labels_texts_with_letters_stay(spark):
    df = spark.createDataFrame([(1, "abc", None, 1), (2, "12", None, 2), (3, None, None, 3)], "doc_id bigint, text string, lang string, score int")
    kept = langid.accepted(df, langid.fit(df))
    assert kept.columns == df.columns and [r["doc_id"] for r in kept.collect()] == [1]
