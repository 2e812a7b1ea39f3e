"""Random keys of every usual encoding pass the battery at every length."""

import random

import pytest

from gapline.llm import secrets

LOWER, UPPER, DIGITS = "abcdefghijklmnopqrstuvwxyz", "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "0123456789"
KEYS = {
    "base 32": UPPER + "234567",
    "lower base 32": LOWER + "234567",
    "lower base 32, digits first": DIGITS + LOWER[:22],
    "upper base 32, no I L O U": DIGITS + "".join(c for c in UPPER if c not in "ILOU"),
    "lower base 36": LOWER + DIGITS,
    "upper base 36": UPPER + DIGITS,
    "base 58": "".join(c for c in UPPER + LOWER + DIGITS if c not in "0OIl"),
    "letters and digits": UPPER + LOWER + DIGITS,
    "base 64": UPPER + LOWER + DIGITS + "+/",
}


@pytest.mark.parametrize("name", KEYS)
@pytest.mark.parametrize("n", [24, 32, 40, 48, 64, 128])
def test_planted_keys_are_candidates(name, n):
    rnd = random.Random(f"{name} {n}")
    keys = ["".join(rnd.choice(KEYS[name]) for _ in range(n)) for _ in range(200)]
    found = [secrets.candidates(f"see {k} there", [])[0] for k in keys]
    assert sum(len(f) == 1 and f[0][4] > secrets.REJECT for f in found) >= 0.96 * len(keys)


def test_planted_keys_are_found(spark):
    rnd = random.Random(3)
    rows = [(i, "the others of them ran again " * 40 + "".join(rnd.choice(a) for _ in range(96))) for i, a in enumerate(KEYS.values())]
    df = spark.createDataFrame([*rows, (100, "there they ran " * 9 + "thandbleshaningtionntanddernestly")], "doc_id bigint, text string")
    got = {r["doc_id"]: r["n_random"] for r in secrets.scan(df).collect()}
    assert got == {**{i: 1 for i in range(len(KEYS))}, 100: 0}
