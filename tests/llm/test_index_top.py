"""Windows whose words lie above a shard's largest word id hit nothing."""

import random

from gapline.llm import decontam


def hits(items, texts):
    phrases = decontam.Phrases(items, 3)
    return decontam.shard_hits([phrases.runs(decontam.words_of(t)) for t in texts], phrases)


def test_first_id_beyond_a_full_matrix():
    assert hits([(1, "x y z"), (2, "w")], ["x y z"]) == [(3, [(0, 3)], {0})]


def test_every_largest_id():
    rnd = random.Random(2)
    for top in range(1, 20):
        items = [(0, " ".join(f"w{i}" for i in range(top)))] + [(k, f"w{top + k - 1}") for k in range(1, 4)]
        items += [(9, f"w{rnd.randrange(top)} w{top}")]
        for text in (items[0][1], items[0][1] + " " + items[0][1]):
            words = text.split()
            n, spans, found = hits(items, [text])[0]
            assert (n, found) == (len(words), {0})
            assert spans[0][0] == 0 and spans[-1][1] == len(words)
