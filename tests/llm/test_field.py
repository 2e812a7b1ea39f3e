"""The semi-Markov field against all segmentations of short lines, its gradient, and what it finds in lines it hasn't seen."""

import itertools
import math
import random
import time

import numpy as np

from gapline.llm import privacy

SHORT = ["tel 555-1234", "a@b.co", "10.0.0.1 x", "1.2", "(12) 3", "+1 2", "x 4111 1111"]


def ways(line, j, field):
    """(score, entities) of every segmentation of the first j tokens."""
    if not j:
        yield 0.0, []
        return
    for score, found in ways(line, j - 1, field):
        yield score, found
    for i, kind, score in field.segments(line, j):
        for rest, found in ways(line, i, field):
            yield rest + score, [*found, (i, j, kind)]


def weights(lattice, seed):
    rng = np.random.default_rng(seed)
    return rng.normal(0, 1, len(lattice.names))


def test_sums_and_decoder_against_all_segmentations():
    for seed, text in itertools.product(range(3), SHORT):
        lattice = privacy.Lattices([(text, [])])
        w = weights(lattice, seed)
        field = privacy.Field(dict(zip(lattice.names, w.tolist())))
        whole, back, _ = lattice.sums(w)
        for k, (a, b) in enumerate(privacy.stretches(text)):
            line = privacy.Line(text, a, b)
            every = list(ways(line, len(line.tokens), field))
            want = math.log(sum(math.exp(s) for s, _ in every))
            assert abs(whole[lattice.last[k]] - want) < 1e-9 and abs(back[lattice.begin[k]] - want) < 1e-9
            best = max(s for s, _ in every)
            found = field.decode(line)
            assert abs(next(s for s, f in every if f == found) - best) < 1e-9


def test_gradient_against_differences():
    lattice = privacy.Lattices(privacy.training_lines(12, 3))
    w = weights(lattice, 1) * 0.3
    _, g = lattice.likelihood(w)
    for k in random.Random(1).sample(range(len(w)), 25):
        step = np.zeros(len(w))
        step[k] = 1e-5
        slope = (lattice.likelihood(w + step)[0] - lattice.likelihood(w - step)[0]) / 2e-5
        assert abs(slope - g[k]) < 1e-4


def test_unseen_lines_are_found():
    field, right, wrong, missed = privacy.trained(), 0, 0, 0
    for text, spans in privacy.training_lines(300, 991):
        base = privacy.base_spans(text)
        got = {(a, b, privacy.KINDS[k]) for k, found in enumerate(base) for a, b in found}
        got |= {(a, b, privacy.KINDS[k]) for k, a, b in privacy.added_spans(text, base, field)}
        right, wrong, missed = right + len(got & set(spans)), wrong + len(got - set(spans)), missed + len(set(spans) - got)
    assert right / (right + missed) >= 0.95 and right / (right + wrong) >= 0.95


def test_written_forms_beside_the_patterns():
    field = privacy.trained()
    for text, kind in (("call (555) 123-4567 now", "phone"), ("tel 555-123-4567 or", "phone"), ("and 555.123.4567,", "phone")):
        assert [privacy.KINDS[k] for k, _, _ in privacy.added_spans(text, privacy.base_spans(text), field)] == [kind], text
    for text in ("on 2024-01-02 it", "at 12:30 for $3,500.00", "version 1.2.3 has 17% more", "chapter 12 of 300"):
        assert not privacy.added_spans(text, privacy.base_spans(text), field), text


def test_long_number_texts_cost_in_proportion():
    field, seconds = privacy.trained(), []
    for n in (400, 1600):
        text = " ".join("12 345-67 1.2.3.4 a@b.co" for _ in range(n // 4))
        base, began = privacy.base_spans(text), time.process_time()
        privacy.added_spans(text, base, field)
        seconds.append(time.process_time() - began)
    assert seconds[1] < 9 * seconds[0] + 0.05
    digits = "7" * 300_000
    assert privacy.added_spans(digits, privacy.base_spans(digits), field) == []
