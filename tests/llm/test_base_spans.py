"""Base spans and their digests against plain regular expressions, on strings near the patterns and on the given documents."""

import hashlib
import random
import re

import pytest

from gapline.llm import privacy, secrets

RND = random.Random(11)
PRIVATE_BITS = ["a", "Z9", "é", "@", ".", ".co", "-", "_%", "+", "+1", " ", "(", ")", "7", "255", "256", "10", "4111111111111111", "4111 1111 1111 1111", "5500-0000-0000-0004", "\n", "０", "x"]
SECRET_BITS = ["password", "PassWd", "secret", "TOKEN", "api_key", "apikey", '"', "'", " ", "=", ":", "==", "abc123", "A/b+c_d", "AKIA", "ABCDEF0123", "0123456789abcdef", "deadbeef", "\n", "ſ", "K", "-", "é"]


def mixed(bits, n=4000):
    return ["".join(RND.choice(bits) for _ in range(RND.randint(0, 14))) for _ in range(n)]


def luhn(s):
    digits = [int(c) for c in s if c in "0123456789"]
    total = sum(d if i % 2 == 0 else sum(divmod(2 * d, 10)) for i, d in enumerate(reversed(digits)))
    return 13 <= len(digits) <= 19 and total % 10 == 0


def count(s):
    return sum(c in "0123456789" for c in s)


PRIVATE = {
    "email": (r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", lambda m: True),
    "ip": (r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", lambda m: all(int(p) <= 255 for p in m[0].split("."))),
    "card": (r"[0-9]([\x20-]?[0-9])+", lambda m: luhn(m[0])),
    "phone": (r"\+[0-9][\x20().0-9-]+[0-9]", lambda m: 9 <= count(m[0]) <= 15),
}
SECRET = {
    "assign": (r"""([Pp][Aa][Ss][Ss][Ww][Oo][Rr][Dd]|[Pp][Aa][Ss][Ss][Ww][Dd]|[Ss][Ee][Cc][Rr][Ee][Tt]|[Tt][Oo][Kk][Ee][Nn]|[Aa][Pp][Ii]_?[Kk][Ee][Yy])["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", lambda m: len(m[2]) >= 6),
    "access": (r"AKIA[A-Z0-9]+", lambda m: len(m[0]) >= 20),
    "hex": (r"[0-9a-f]+", lambda m: len(m[0]) >= 24),
}


def plain(text, kinds):
    return [[m.span() for m in re.finditer(p, text) if good(m)] for p, good in kinds.values()]


def private_digest(spans):
    return hashlib.sha256(",".join(f"{k}:{a}:{b}" for k, each in zip(PRIVATE, spans, strict=True) for a, b in each).encode()).hexdigest()


def secret_digest(spans):
    order = sorted((a, i, b) for i, each in enumerate(spans) for a, b in each)
    return hashlib.sha256(",".join(f"{list(SECRET)[i]}:{a}:{b}" for a, i, b in order).encode()).hexdigest()


def test_private_spans_follow_the_patterns():
    for text in mixed(PRIVATE_BITS):
        assert [list(x) for x in privacy.base_spans(text)] == plain(text, PRIVATE), text


def named_rows(df):
    return {r["doc_id"]: r.asDict() for r in df.collect()}


@pytest.mark.parametrize("case", ["private", "secret"])
def test_digests_on_drawn_and_given_texts(spark, case):
    bits, op, kinds, digest, columns = {
        "private": (PRIVATE_BITS, privacy.scan, PRIVATE, private_digest, ("n_email", "n_ip", "n_card", "n_phone")),
        "secret": (SECRET_BITS, secrets.scan, SECRET, secret_digest, ("n_assign", "n_access", "n_hex")),
    }[case]
    texts = dict(enumerate(mixed(bits, 1500))) | {2000: None, 2001: ""}
    given = {10_000 + r["doc_id"]: r["text"] for r in spark.read.parquet("/root/testdata/sf0.001/documents.parquet").select("doc_id", "text").collect()}
    docs = spark.createDataFrame(list((texts | given).items()), "doc_id bigint, text string").repartition(3)
    got = named_rows(op(docs))
    assert len(got) == len(texts) + len(given)
    for i, t in (texts | given).items():
        spans = plain(t or "", kinds)
        assert [got[i][c] for c in columns] == [len(s) for s in spans], t
        assert got[i]["base_sha256"] == digest(spans), t
        said = set((got[i]["spans"] or "").split(","))
        assert {f"{k}:{a}:{b}" for k, each in zip(kinds, spans, strict=True) for a, b in each} <= said, t
