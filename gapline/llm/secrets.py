"""Secret scans: fixed patterns, and a randomness test battery with false-discovery control.

Patterns give the base spans. Beside them every run of at least ``LEAST`` signs of the usual key
alphabets is a candidate. Its encoding is inferred (hexadecimal, base 32 in its usual forms, base 36,
base 58, letters and digits, base 64 or its URL form), the smallest that holds it, and three tests ask
whether its signs could be uniform draws from that alphabet: chi-squared uniformity (exact tail up to
``EXACT`` signs, Wilson and Hilferty's cube root above), runs above and below the middle (exact tails of
the number of runs up to ``EXACT`` signs, normal above), and serial correlation (normal, with the exact
moments over all orders of the signs). Three times the least p-value is the battery's.

Two controls follow, both by length class. First, candidates are declared not random by the step-up rule
at level ``REJECT`` on the battery's p-values: of those thrown out at most that share are true uniform
draws, and one such draw is lost with at most that chance. Second, what is left is weighed against
ordinary text: the ratio of its probability under uniform draws to that under the corpus' own sign
frequencies, divided by the number of alphabets, is an e-value (its mean is at most one) for signs drawn
independently by those frequencies; in a class the largest set is kept whose least ratio reaches tests /
(level * size). The second rate holds for that model of ordinary text, whatever the dependence between
candidates; real words aren't drawn sign by sign, so it is a yardstick there, no guarantee. p-values and
ratios are counted in bins and rounded to the cautious side, so what goes to the driver is bounded.

Edge cases: null and empty texts have no spans; offsets are code points, ends exclusive; candidates
that touch a base span are dropped, base spans always stay; repeated rows repeat their spans but each
counts as a test; an empty table gives an empty result.
"""

from __future__ import annotations

import hashlib
import math
import re
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import pick, stored

KINDS = ("assign", "access", "hex", "random")
_ASSIGN = re.compile(r"""(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", re.I | re.A)
_ACCESS = re.compile(r"AKIA[A-Z0-9]+")
_HEX = re.compile(r"[0-9a-f]{24,}")
LEAST, LEVEL, REJECT = 20, 0.01, 0.01
#: Longest candidate whose tails are exact; decimal digits of a bin of p-values.
EXACT, P_BIN = 128, 0.05
_CANDIDATE = re.compile(r"[A-Za-z0-9+/_-]{%d,}=*" % LEAST)
SIGNS = "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789+/_-"
#: Smallest first.
ALPHABETS = (
    ("hex", "0123456789abcdef"),
    ("HEX", "0123456789ABCDEF"),
    ("base32", "ABCDEFGHIJKLMNOPQRSTUVWXYZ234567"),
    ("lower base32", "abcdefghijklmnopqrstuvwxyz234567"),
    ("base32hex", "0123456789ABCDEFGHIJKLMNOPQRSTUV"),
    ("lower base32hex", "0123456789abcdefghijklmnopqrstuv"),
    ("plain base32", "0123456789ABCDEFGHJKMNPQRSTVWXYZ"),
    ("lower plain base32", "0123456789abcdefghjkmnpqrstvwxyz"),
    ("base36", "0123456789ABCDEFGHIJKLMNOPQRSTUVWXYZ"),
    ("lower base36", "0123456789abcdefghijklmnopqrstuvwxyz"),
    ("base58", "123456789ABCDEFGHJKLMNPQRSTUVWXYZabcdefghijkmnopqrstuvwxyz"),
    ("alnum", SIGNS[:62]),
    ("base64", SIGNS[:64]),
    ("base64url", SIGNS[:62] + "-_"),
)
#: Length classes: up to 31, 47, 79 signs, and above; and the share of the level each has.
CLASSES, SHARES = (32, 48, 80), (0.25, 0.25, 0.25, 0.25)
BIN = 0.25


def base_spans(text: str) -> list[tuple[int, int, int]]:
    """(start, kind, end) of the pattern matches, in order."""
    out = [(m.start(), 0, m.end()) for m in _ASSIGN.finditer(text) if m.end(2) - m.start(2) >= 6]
    out += [(m.start(), 1, m.end()) for m in _ACCESS.finditer(text) if m.end() - m.start() >= 20]
    out += [(m.start(), 2, m.end()) for m in _HEX.finditer(text)]
    return sorted(out)


def encoding(token: str) -> str | None:
    """The smallest alphabet that holds the token; None if it is digits or letters of one case, which are words or numbers."""
    if token.isdigit() or (token.isalpha() and (token.islower() or token.isupper())):
        return None
    have = set(token)
    return next((alphabet for _, alphabet in ALPHABETS if have.issubset(alphabet)), None)


def _two_sided(z: float) -> float:
    return math.erfc(abs(z) / math.sqrt(2))


@lru_cache(512)
def uneven(n: int, k: int) -> np.ndarray:
    """For each s: the chance that n uniform draws from k signs have counts whose squares sum to s or more.

    Counts are independent Poisson numbers on condition of their sum; the chances come from the k-th power of
    one count's transform in (count, square), on a grid wide enough that what wraps around is negligible.
    """
    wide, high = int(n + 12 * math.sqrt(n) + 50), int(4 * (n + n * (n - 1) / k) + 200)
    c = np.arange(min(wide, math.isqrt(high - 1) + 1))
    one = np.zeros((wide, high))
    one[c, c * c] = np.exp(-n / k + c * math.log(n / k) - np.array([math.lgamma(x + 1) for x in c]))
    whole = np.fft.rfft2(one) ** k
    turn = np.exp(2j * np.pi * np.arange(wide) * n / wide)
    chance = np.maximum(np.fft.irfft((whole * turn[:, None]).sum(0), high), 0)
    return np.cumsum((chance / chance.sum())[::-1])[::-1]


def uniformity(n: int, k: int, squares: int) -> float:
    """Chance of counts at least as uneven."""
    if n <= EXACT:
        tail = uneven(n, k)
        return float(tail[squares]) if squares < len(tail) else 0.0
    x = (squares * k / n - n) / (k - 1)  # chi-squared over its degrees of freedom
    off = 2 / (9 * (k - 1))
    return 0.5 * math.erfc((x ** (1 / 3) - (1 - off)) / math.sqrt(2 * off))


@lru_cache(4096)
def run_tails(a: int, b: int) -> list[tuple[float, float]]:
    """For each number of runs of a things and b others in random order: chance of so few, and of so many."""
    ways = [0] * (a + b + 1)
    for m in range(1, min(a, b) + 1):
        ways[2 * m] = 2 * math.comb(a - 1, m - 1) * math.comb(b - 1, m - 1)
        if 2 * m + 1 <= a + b:
            ways[2 * m + 1] = math.comb(a - 1, m) * math.comb(b - 1, m - 1) + math.comb(a - 1, m - 1) * math.comb(b - 1, m)
    out, few, total = [], 0, math.comb(a + b, a)
    for w in ways:
        out.append(((few + w) / total, (total - few) / total))
        few += w
    return out


def run_test(above: np.ndarray) -> float:
    a, b = int(above.sum()), int((~above).sum())
    n = a + b
    if not a or not b:
        return 2 * 0.5**n
    seen = 1 + int((above[1:] != above[:-1]).sum())
    if n <= EXACT:
        return min(1.0, 2 * min(run_tails(a, b)[seen]))
    spread = 2 * a * b * (2 * a * b - n) / (n * n * (n - 1))
    return _two_sided((seen - 1 - 2 * a * b / n) / math.sqrt(spread)) if spread > 0 else 0.0


def serial_moments(v: np.ndarray) -> tuple[float, float, float]:
    """The sum of products of neighbours' deviations, and its mean and variance over all orders of the values."""
    d, n = v - v.mean(), len(v)
    two, four = float((d**2).sum()), float((d**4).sum())
    mean = -two / n
    square = (two * two - four) / n + 2 * (2 * four - two * two) / (n * (n - 1)) + (3 * two * two - 6 * four) / (n * (n - 1))
    return float((d[1:] * d[:-1]).sum()), mean, square - mean * mean


def battery(token: str, alphabet: str) -> tuple[float, float, float]:
    """p-values of uniformity (too uneven only), of runs and of serial correlation."""
    place = {c: i for i, c in enumerate(alphabet)}
    v = np.array([place[c] for c in token], np.float64)
    n, k = len(v), len(alphabet)
    count = np.bincount(v.astype(np.int64), minlength=k)
    seen, mean, variance = serial_moments(v)
    serial = _two_sided((seen - mean) / math.sqrt(variance)) if variance > 1e-9 else 0.0
    return uniformity(n, k, int((count * count).sum())), run_test(v >= k / 2), serial


def candidates(text: str, base: list[tuple[int, int, int]]) -> tuple[list[tuple[int, int, str, int, float]], list[int]]:
    """(start, end, token, alphabet size, p) of each candidate with an encoding, and the length class of each candidate at all."""
    out, tests, taken, k = [], [], [], 0
    for s, _, e in sorted(base):
        if taken and s < taken[-1][1]:
            taken[-1] = (taken[-1][0], max(e, taken[-1][1]))
        else:
            taken.append((s, e))
    for m in _CANDIDATE.finditer(text):
        start, end = m.span()
        while k < len(taken) and taken[k][1] <= start:
            k += 1
        if k < len(taken) and taken[k][0] < end:
            continue
        token = m[0].rstrip("=")
        tests.append(sum(len(token) >= c for c in CLASSES))
        if alphabet := encoding(token):
            out.append((start, end, token, len(alphabet), min(1.0, 3 * min(battery(token, alphabet)))))
    return out, tests


_FOUND = "doc_id {kind}, base array<struct<start:bigint,kind:int,end:bigint>>, base_sha256 string, found array<struct<start:bigint,end:bigint,token:string,size:int,p:double>>, signs array<bigint>, tests array<bigint>"
_SPAN = pa.struct([("start", pa.int64()), ("kind", pa.int32()), ("end", pa.int64())])
_CAND = pa.struct([("start", pa.int64()), ("end", pa.int64()), ("token", pa.string()), ("size", pa.int32()), ("p", pa.float64())])


def named(spans) -> str:
    return ",".join(f"{KINDS[k]}:{s}:{e}" for s, k, e in sorted(spans))


def _scan(batches):
    """A row per document; the first row of a batch also carries the batch's sign counts and numbers of tests."""
    codes = np.array([ord(c) for c in SIGNS])
    for batch in batches:
        cols: list[list] = [[], [], []]
        signs, tests = np.zeros(256, np.int64), np.zeros(len(CLASSES) + 1, np.int64)
        for text in batch.column(1):
            text = text.as_py() or ""
            base = base_spans(text)
            found, classes = candidates(text, base)
            signs += np.bincount(np.frombuffer(text.encode(), np.uint8), minlength=256)
            for c in classes:
                tests[c] += 1
            cols[0].append([{"start": s, "kind": k, "end": e} for s, k, e in base])
            cols[1].append(hashlib.sha256(named(base).encode()).hexdigest())
            cols[2].append([{"start": s, "end": e, "token": t, "size": n, "p": p} for s, e, t, n, p in found])
        extra = [[x.tolist(), *[None] * (batch.num_rows - 1)][: batch.num_rows] for x in (signs[codes], tests)]
        yield pa.RecordBatch.from_arrays(
            [batch.column(0), pa.array(cols[0], pa.list_(_SPAN)), pa.array(cols[1], pa.string()), pa.array(cols[2], pa.list_(_CAND)), *(pa.array(x, pa.list_(pa.int64())) for x in extra)],
            ["doc_id", "base", "base_sha256", "found", "signs", "tests"],
        )


def _totals(scanned: DataFrame, name: str, n: int) -> list[int]:
    sums = scanned.select(*(F.sum(F.col(name)[i]) for i in range(n))).first()
    return [int(x or 0) for x in sums]


def p_bin(p):
    """The bin of a p-value; all in it are taken for its upper end, 10 ** (-P_BIN * bin)."""
    return F.least(F.floor(-F.log10(F.greatest(p, F.lit(1e-16))) / P_BIN), F.lit(16 / P_BIN).cast("bigint"))


def rejections(counts: list[list[tuple[int, int]]], level: float) -> list[float]:
    """For each class of (bin, count): the least bin that the step-up rule rejects, infinity if none."""
    out = []
    for bins in counts:
        total, seen, cut = sum(n for _, n in bins), 0, math.inf
        for b, n in sorted(bins, reverse=True):
            seen += n
            if 10 ** (-P_BIN * b) <= level * seen / total:
                cut = b
        out.append(float(cut))
    return out


def thresholds(weighed: DataFrame, tests: list[int], level: float) -> list[float]:
    """The least log ratio kept in each length class."""
    bins = weighed.groupBy("class", F.floor(F.col("ratio") / BIN).alias("bin")).count().collect()
    out = []
    for c, m in enumerate(tests):
        kept, cut = 0, math.inf
        for b, n in sorted(((r["bin"], r["count"]) for r in bins if r["class"] == c), reverse=True):
            kept += n
            if b * BIN >= math.log(max(m, 1) / (level * SHARES[c] * len(tests) * kept)):
                cut = b * BIN
        out.append(cut)
    return out


def scan(docs: DataFrame, level: float = LEVEL) -> DataFrame:
    """doc_id, n_assign, n_access, n_hex, base_sha256, spans, n_random."""
    rows = pick(docs, "doc_id", "text")
    kind = rows.schema["doc_id"].dataType.simpleString()
    scanned = stored(rows.mapInArrow(_scan, _FOUND.format(kind=kind)), "secret-spans")
    signs, tests = _totals(scanned, "signs", len(SIGNS)), _totals(scanned, "tests", len(CLASSES) + 1)
    whole = sum(signs) + len(signs)
    cost = {c: -math.log((n + 1) / whole) for c, n in zip(SIGNS, signs, strict=True)}
    price = F.create_map(*(F.lit(x) for kv in cost.items() for x in kv))
    length = lambda x: F.length(x["token"])
    ordinary = lambda x: F.aggregate(F.split(x["token"], ""), F.lit(0.0), lambda s, c: s + F.coalesce(F.try_element_at(price, c), F.lit(0.0)))
    ratio = lambda x: ordinary(x) - length(x) * F.log(x["size"].cast("double")) - math.log(len(ALPHABETS))
    of_class = lambda x: sum(((length(x) >= c).cast("int") for c in CLASSES), F.lit(0))
    weigh = lambda x: F.struct(x["start"].alias("start"), x["end"].alias("end"), of_class(x).alias("class"), ratio(x).alias("ratio"))
    some = scanned.where(F.size("found") > 0)
    binned = some.select(F.explode(F.transform("found", lambda x: F.struct(of_class(x).alias("class"), p_bin(x["p"]).alias("bin")))).alias("b")).groupBy("b.class", "b.bin").count().collect()
    bars = F.array(*(F.lit(x) for x in rejections([[(r["bin"], r["count"]) for r in binned if r["class"] == c] for c in range(len(CLASSES) + 1)], REJECT)))
    random = F.filter("found", lambda x: p_bin(x["p"]) < F.get(bars, of_class(x)))
    weighed = some.select(F.explode(F.transform(random, weigh)).alias("w")).select("w.*")
    cuts = F.array(*(F.lit(x) for x in thresholds(weighed, tests, level)))
    kept = F.filter(F.transform(random, weigh), lambda w: w["ratio"] >= F.get(cuts, w["class"]))
    added = F.transform(kept, lambda w: F.struct(w["start"].alias("start"), F.lit(KINDS.index("random")).alias("kind"), w["end"].alias("end")))
    names = F.array(*(F.lit(k) for k in KINDS))
    every = F.array_sort(F.concat("base", added))
    text = F.array_join(F.transform(every, lambda s: F.concat_ws(":", F.get(names, s["kind"]), s["start"].cast("string"), s["end"].cast("string"))), ",")
    n = lambda k: F.size(F.filter("base", lambda s: s["kind"] == k)).cast("long")
    return scanned.select("doc_id", n(0).alias("n_assign"), n(1).alias("n_access"), n(2).alias("n_hex"), "base_sha256", text.alias("spans"), F.size(kept).cast("long").alias("n_random"))


def op5_secrets(spark, sf_dir):
    return scan(spark.read.parquet(f"{sf_dir}/documents.parquet"))
