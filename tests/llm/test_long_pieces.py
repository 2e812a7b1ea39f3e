"""Token counts of very long pieces against the library, with stretches whose entry state is guessed wrong."""

import random

from gapline import _tokenizer_assets
import pytest
from tokenizers import Tokenizer

from gapline.llm import tokencount

PATH = _tokenizer_assets.path(tokencount.VOCABULARY)


@pytest.fixture(scope="module")
def library():
    return Tokenizer.from_file(PATH)


def texts():
    rnd = random.Random(1)
    out = ["a" * 50_000, "ab" * 30_001, "." * 40_000, "=-" * 20_011, "7" * 33_333, "é" * 9000, "漢" * 7001, "the" * 9000 + " x", " " * 30_000 + "x"]
    out += ["".join(rnd.choice(a) for _ in range(30_000)) for a in ("ab", "aeiourstn", "abcdefghijklmnopqrstuvwxyz", "!?.-=_*")]
    return [*out, "".join(out), "", "x"]


@pytest.mark.parametrize("stretch,warm", [(2048, 64), (97, 1), (50, 0)])
def test_long_pieces(library, monkeypatch, stretch, warm):
    monkeypatch.setattr(tokencount, "LONG", max(200, stretch))
    monkeypatch.setattr(tokencount, "STRETCH", stretch)
    monkeypatch.setattr(tokencount, "WARM", warm)
    machine = tokencount.Counter(PATH, tokencount.counter(tokencount.VOCABULARY).classes)
    some = texts() if stretch == 2048 else [t[:6000] for t in texts()]
    assert machine.count(some) == [len(library.encode(t, add_special_tokens=False).ids) for t in some]
