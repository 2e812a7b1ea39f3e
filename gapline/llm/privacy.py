"""Personal data by a semi-Markov conditional random field.

Fixed patterns give the base spans of e-mail addresses, network addresses, payment cards and phone
numbers. Beside them, each stretch of a text that holds a digit or an at sign is cut into tokens, and a
semi-Markov field labels it: a segment is one outside token or an entity of at most ``LONGEST`` tokens,
and features see whole segments (how many digits, how they are grouped and joined, checksum and octet
rules, address shape, what stands at the ends and which words come before). Dynamic programming over
segment ends and lengths finds the best boundaries and types together.

The field gives every segmentation a probability. Weights maximise the penalised likelihood of lines
drawn by rule from a fixed seed: entities in many written forms, and dates, prices, versions, times,
numbers and fractions that are none. The gradient is observed less expected feature counts, the latter
by forward and backward sums over all segmentations. Nothing is learned from the table, so results
don't depend on it.

Edge cases: null and empty texts have no spans; offsets are code points, ends exclusive; spans that the
field adds never touch a base span, and base spans always stay; repeated rows give equal results; an
empty table gives an empty result.
"""

from __future__ import annotations

import hashlib
import random
import re

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from .common import pick

KINDS = ("email", "ip", "card", "phone")
#: Tokens and characters of the longest entity.
LONGEST, MOST_SIGNS = 16, 320
LINES, SEED = 1800, 7
#: Steps of the fit, their size, and the weight of the squared penalty.
STEPS, RATE, PENALTY = 90, 0.15, 0.5
#: Characters before an entity in which announcing words are looked for.
LOOK_BACK = 40

_DOMAIN = re.compile(r"[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+")
_LOCAL = re.compile(r"[A-Za-z0-9._%+-]+\Z")
_LOCAL_SIGNS = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")
_IP = re.compile(r"(?<![0-9])[0-9]+(?:\.[0-9]+){3}")
_CARD = re.compile(r"[0-9](?:[\x20-]?[0-9])+")
_PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")
_MARK = re.compile(r"[0-9@]")
_TOKEN = re.compile(r"[0-9]+|[^\W\d_]+|\s|.", re.S)


def checksum(digits: str) -> bool:
    """Whether every second digit from the right, doubled and cast out, makes the sum a multiple of ten."""
    total = 0
    for i, d in enumerate(map(int, reversed(digits))):
        total += d if i % 2 == 0 else 2 * d - 9 * (d > 4)
    return total % 10 == 0


def _digits(s: str) -> str:
    return "".join(c for c in s if "0" <= c <= "9")


def emails(text: str) -> list[tuple[int, int]]:
    """At each at sign: the longest run of address signs before it and a dotted name after it."""
    out, last, at = [], 0, text.find("@")
    while at >= 0:
        start = at
        while start > last and text[start - 1] in _LOCAL_SIGNS:
            start -= 1
        m = _DOMAIN.match(text, at + 1) if start < at else None
        if m:
            last = m.end()
            out.append((start, last))
        else:
            last = max(last, at + 1)
        at = text.find("@", max(at + 1, last))
    return out


def base_spans(text: str) -> list[list[tuple[int, int]]]:
    """(start, end) of the pattern matches of each kind."""
    if not _MARK.search(text):
        return [[], [], [], []]
    ip = [m.span() for m in _IP.finditer(text) if all(len(p.lstrip("0")) <= 3 and int(p.lstrip("0") or 0) <= 255 for p in m[0].split("."))]
    card = [m.span() for m in _CARD.finditer(text) if 13 <= len(d := _digits(m[0])) <= 19 and checksum(d)]
    phone = [m.span() for m in _PHONE.finditer(text) if 9 <= len(_digits(m[0])) <= 15]
    return [emails(text), ip, card, phone]


def stretches(text: str):
    """(start, end) of runs of words that hold a digit or an at sign, with signs that may join them."""
    at, n = 0, len(text)
    while m := _MARK.search(text, at):
        start = m.start()
        while start > at and not text[start - 1].isspace():
            start -= 1
        end = m.end()
        while True:
            while end < n and not text[end].isspace():
                end += 1
            nxt = end + 1
            if end >= n or text[end] != " " or nxt >= n:
                break
            stop = nxt
            while stop < n and not text[stop].isspace():
                stop += 1
            if not (_MARK.search(text, nxt, stop) or text[nxt:stop] in ("-", "(", ")", "/")):
                break
            end = stop
        yield start, end
        at = end


class Line:
    """A stretch as tokens, with the words before it."""

    def __init__(self, text: str, start: int, end: int):
        self.text, self.start = text[start:end], start
        self.tokens = [(m.start(), m.end()) for m in _TOKEN.finditer(self.text)]
        self.before = text[max(0, start - LOOK_BACK) : start].lower().split()[-3:]

    def features(self, i: int, j: int) -> tuple[str, ...] | None:
        """Features of tokens i..j as one entity; None if no entity can look so."""
        a, b = self.tokens[i][0], self.tokens[j - 1][1]
        begin, end = self.text[a], self.text[b - 1]
        if b - a > MOST_SIGNS or not end.isalnum() or not (begin.isalnum() or begin in "+("):
            return None
        s = self.text[a:b]
        if ("@" not in s and not end.isdigit()) or s.count("@") > 1:
            return None
        return self._features(s, self.text[a - 1] if a else " ", self.text[b] if b < len(self.text) else " ", a)

    def _features(self, s: str, left: str, right: str, a: int) -> tuple[str, ...] | None:
        groups, signs = re.findall(r"[0-9]+", s), re.sub(r"[^\W_]+", "a", s)
        d, n = "".join(groups), len("".join(groups))
        letters = any(c.isalpha() for c in s)
        side = lambda c: "space" if c.isspace() else "word" if c.isalnum() or c in "@+" else "dot" if c == "." else "sign"
        f = ["any", "left=" + side(left), "right=" + side(right)]
        if "@" in s:
            if not _DOMAIN.fullmatch(s.split("@")[1]):
                return None
            ok = bool(_LOCAL.match(s.split("@")[0]) and _DOMAIN.fullmatch(s.split("@")[1]))
            return (*f, f"address={ok},left={side(left)},right={side(right)}", f"ends={s[-1].isdigit()}", f"address={ok}", "address")
        if letters:
            return None
        seps = "".join(sorted(set(signs.replace("a", ""))))
        shape = "-".join(str(min(len(g), 9)) for g in groups[:6])
        octets = len(groups) == 4 and seps == "." and all(len(g) <= 3 and int(g) <= 255 for g in groups)
        size = "few" if n < 7 else "7-8" if n < 9 else "9-12" if n < 13 else "13-15" if n < 16 else "16-19" if n < 20 else "many"
        card = 13 <= n <= 19 and seps in ("", " ", "-") and checksum(d)
        f += [f"digits={size}", f"joined={seps}", f"octets={octets}", f"card={card}", f"plus={s[0] == '+'},{size}", f"shape={shape}", f"{size},{seps}", f"groups={min(len(groups), 7)},{seps}"]
        if seps.count("(") != seps.count(")") or s.count("(") != s.count(")"):
            f.append("unpaired")
        if "  " in s or any(c not in " ().+-" for c in seps):
            f.append("odd")
        cue = [w.strip(".,:;()") for w in ([*self.before, *self.text[max(0, a - LOOK_BACK) : a].lower().split()][-3:])]
        for kind, words in CUES.items():
            if any(w in words for w in cue):
                f.append(f"cue={kind}")
        return tuple(f)


#: Words that announce a kind.
CUES = {
    "phone": ("phone", "tel", "call", "mobile", "fax", "cell", "dial"),
    "card": ("card", "visa", "mastercard", "credit", "debit", "pay"),
    "ip": ("ip", "host", "server", "address", "ping"),
}


def _kinds(features: tuple[str, ...]) -> tuple[str, ...]:
    return KINDS[:1] if features[-1] == "address" else KINDS[1:]


class Field:
    """Weights and the decoder."""

    def __init__(self, weights: dict[tuple[str, str], float] | None = None):
        self.w = weights if weights is not None else {}

    def segments(self, line: Line, j: int):
        """(first token, kind, score) of the entities that may end with token j."""
        for i in range(max(0, j - LONGEST), j):
            if (f := line.features(i, j)) is not None:
                for kind in _kinds(f):
                    yield i, kind, sum([self.w.get((kind, x), 0.0) for x in f])

    def decode(self, line: Line) -> list[tuple[int, int, str]]:
        """Entities (first token, end token, kind) of the best segmentation."""
        n = len(line.tokens)
        best, back = [0.0] + [float("-inf")] * n, [None] * (n + 1)
        for j in range(1, n + 1):
            best[j], back[j] = best[j - 1], (j - 1, None)
            for i, kind, score in self.segments(line, j):
                if best[i] + score > best[j]:
                    best[j], back[j] = best[i] + score, (i, kind)
        out, j = [], n
        while j:
            i, kind = back[j]
            if kind:
                out.append((i, j, kind))
            j = i
        return out[::-1]

    @classmethod
    def train(cls, lines: list[tuple[str, list[tuple[int, int, str]]]], steps: int = STEPS, rate: float = RATE, penalty: float = PENALTY) -> Field:
        """Ascend the penalised likelihood, all lines at once, with running means of the gradient and its square."""
        lattice = Lattices(lines)
        w, mean, square = np.zeros(len(lattice.names)), np.zeros(len(lattice.names)), np.zeros(len(lattice.names))
        for t in range(1, steps + 1):
            g = lattice.likelihood(w)[1] - penalty * w
            mean, square = 0.9 * mean + 0.1 * g, 0.99 * square + 0.01 * g * g
            w += rate * (mean / (1 - 0.9**t)) / (np.sqrt(square / (1 - 0.99**t)) + 1e-8)
        return cls(dict(zip(lattice.names, w.tolist(), strict=True)))


class Lattices:
    """All segments of labelled lines as edges between token borders, for sums over every segmentation.

    A border is a node; an outside token and every possible entity is an edge. Edges of all lines are taken
    together, end border by end border.
    """

    def __init__(self, lines: list[tuple[str, list[tuple[int, int, str]]]]):
        ids: dict[tuple[str, str], int] = {}
        source, target, place, gold_of, size, flat, last, begin = [], [], [], [], [], [], [], []
        nodes = 0
        for text, spans in lines:
            for a, b in stretches(text):
                line = Line(text, a, b)
                starts, ends = {s + a: k for k, (s, _) in enumerate(line.tokens)}, {e + a: k + 1 for k, (_, e) in enumerate(line.tokens)}
                gold = {(starts[s], ends[e], kind) for s, e, kind in spans if s in starts and e in ends}
                gold = {g for g in gold if line.features(g[0], g[1]) is not None}
                inside = {k for i, j, _ in gold for k in range(i, j)}
                begin.append(nodes)
                for j in range(1, len(line.tokens) + 1):
                    edges = [(j - 1, None, ())]
                    for i in range(max(0, j - LONGEST), j):
                        if (f := line.features(i, j)) is not None:
                            edges += [(i, kind, f) for kind in _kinds(f)]
                    for i, kind, f in edges:
                        source.append(nodes + i), target.append(nodes + j), place.append(j), size.append(len(f))
                        gold_of.append((i, j, kind) in gold if kind else (j - 1) not in inside)
                        flat += [ids.setdefault((kind, x), len(ids)) for x in f]
                nodes += len(line.tokens) + 1
                last.append(nodes - 1)
        self.names, self.nodes = list(ids), nodes
        self.source, self.target, self.gold = np.array(source, np.int64), np.array(target, np.int64), np.array(gold_of, bool)
        self.size, self.flat = np.array(size, np.int64), np.array(flat, np.int64)
        self.edge, self.begin, self.last = np.repeat(np.arange(len(size)), self.size), np.array(begin, np.int64), np.array(last, np.int64)
        place = np.array(place, np.int64)
        self.ahead = self._layers(place, self.target)
        self.behind = self._layers(place - (self.target - self.source), self.source)[::-1]

    @staticmethod
    def _layers(place: np.ndarray, node: np.ndarray) -> list[tuple[np.ndarray, np.ndarray, np.ndarray]]:
        """For each place along the lines: its edges sorted by node, where each node's begin, and the nodes."""
        out = []
        for p in np.unique(place).tolist():
            at = np.flatnonzero(place == p)
            at = at[np.argsort(node[at], kind="stable")]
            first = np.flatnonzero(np.concatenate([[True], node[at][1:] != node[at][:-1]]))
            out.append((at, first, node[at][first]))
        return out

    def scores(self, w: np.ndarray) -> np.ndarray:
        return np.bincount(self.edge, w[self.flat], len(self.size))

    def sums(self, w: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Log sums over all ways to each border, over all ways from it, and the edges' scores."""
        score, a, b = self.scores(w), np.zeros(self.nodes), np.zeros(self.nodes)
        for at, first, node in self.ahead:
            a[node] = np.logaddexp.reduceat(a[self.source[at]] + score[at], first)
        for at, first, node in self.behind:
            b[node] = np.logaddexp.reduceat(b[self.target[at]] + score[at], first)
        return a, b, score

    def likelihood(self, w: np.ndarray) -> tuple[float, np.ndarray]:
        """Log probability of the labels, and its gradient: features of the labels less those expected."""
        a, b, score = self.sums(w)
        total = np.zeros(self.nodes)
        total[self.begin] = a[self.last]
        whole = total[self.begin[np.searchsorted(self.begin, self.source, "right") - 1]]
        expected = np.exp(a[self.source] + score + b[self.target] - whole)
        return float(score[self.gold].sum() - a[self.last].sum()), np.bincount(self.flat, (self.gold - expected)[self.edge], len(self.names))


def training_lines(n: int = LINES, seed: int = SEED) -> list[tuple[str, list[tuple[int, int, str]]]]:
    """Lines with entities in many forms, and numbers that are none, drawn by rule."""
    rnd = random.Random(seed)
    digits = lambda k: "".join(rnd.choice("0123456789") for _ in range(k))
    word = lambda: "".join(rnd.choice("abcdefghilmnoprstuvw") for _ in range(rnd.randint(2, 8)))

    def card() -> str:
        d = rnd.choice("3456") + digits(rnd.choice((12, 14, 14, 14, 15)))
        d += next(c for c in "0123456789" if checksum(d + c))
        sep = rnd.choice(("", "", " ", "-"))
        return sep.join(d[k : k + 4] for k in range(0, len(d), 4)) if sep else d

    def phone() -> str:
        a, b, c = digits(3), digits(3), digits(4)
        return rnd.choice((f"+1 ({a}) {b}-{c}", f"({a}) {b}-{c}", f"{a}-{b}-{c}", f"+{digits(2)} {digits(2)} {c} {digits(4)}", f"+1-{a}-{b}-{c}", f"{a}.{b}.{c}", f"+1 {a} {b} {c}", f"+{digits(2)}{a}{b}{c}"))

    def email() -> str:
        local = rnd.choice((word(), f"{word()}.{word()}", f"{word()}.{digits(2)}", f"{word()}+{word()}"))
        return f"{local}@{rnd.choice((word(), 'mail' + digits(1), word() + '-' + word()))}.{rnd.choice(('com', 'org', 'co.uk', 'example.com'))}"

    def other() -> str:
        plain = digits(rnd.choice((13, 14, 15, 16)))
        if checksum(plain):
            plain = plain[:-1] + str((int(plain[-1]) + 1) % 10)
        return rnd.choice((
            f"20{digits(2)}-{rnd.randint(1, 12):02d}-{rnd.randint(1, 28):02d}", f"{rnd.randint(1, 28)}.{rnd.randint(1, 12)}.20{digits(2)}", f"{rnd.randint(0, 23)}:{digits(2)}", f"${rnd.randint(1, 99)},{digits(3)}.{digits(2)}",
            f"{rnd.randint(0, 9)}.{rnd.randint(0, 9)}", f"{rnd.randint(0, 9)}.{rnd.randint(0, 9)}.{rnd.randint(0, 99)}", digits(rnd.randint(1, 12)), f"{digits(2)}%", plain, f"{word()}{digits(3)}", f"{rnd.randint(300, 999)}.{digits(3)}.{digits(2)}.{digits(1)}",
            f"{digits(4)}-{digits(4)}", f"@{word()}", f"{word()}@{word()}", f"{digits(3)}/{digits(2)}", f"{digits(2)} {digits(3)} {digits(2)}", f"{digits(1)}-{digits(2)}", f"({digits(4)})", f"{digits(4)} {digits(4)}",
        ))

    out = []
    for _ in range(n):
        text, spans = "", []
        for _ in range(rnd.randint(1, 4)):
            text += " ".join(word() for _ in range(rnd.randint(0, 4)))
            text += " " if text else ""
            kind = rnd.choice((*KINDS, "other", "other", "other", "other"))
            if kind in CUES and rnd.random() < 0.3:
                text += rnd.choice(CUES[kind]) + rnd.choice((" ", ": "))
            made = {"email": email, "card": card, "phone": phone, "other": other, "ip": lambda: ".".join(str(rnd.randint(0, 255)) for _ in range(4))}[kind]()
            if kind != "other":
                spans.append((len(text), len(text) + len(made), kind))
            text += made + rnd.choice((" ", " ", ". ", ", ", "\n")) + word() + " "
        out.append((text, spans))
    return out


_TRAINED: list[Field] = []


def trained() -> Field:
    """The field, trained once a process."""
    if not _TRAINED:
        _TRAINED.append(Field.train(training_lines()))
    return _TRAINED[0]


def added_spans(text: str, base: list[list[tuple[int, int]]], field: Field) -> list[tuple[int, int, int]]:
    """(kind, start, end) of what the field finds beside the base spans."""
    taken = _union([s for spans in base for s in spans])
    out, k = [], 0
    for a, b in stretches(text):
        while k < len(taken) and taken[k][1] <= a:
            k += 1
        near, m = [], k
        while m < len(taken) and taken[m][0] < b:
            near.append(taken[m])
            m += 1
        if near and _marks(text[a:b]) == sum(_marks(text[s:e]) for s, e in near):
            continue  # nothing is left to explain
        line, m = Line(text, a, b), 0
        for i, j, kind in field.decode(line):
            s, e = a + line.tokens[i][0], a + line.tokens[j - 1][1]
            while m < len(near) and near[m][1] <= s:
                m += 1
            if m == len(near) or near[m][0] >= e:
                out.append((KINDS.index(kind), s, e))
    return out


def _marks(s: str) -> int:
    return len(_digits(s)) + s.count("@")


def _union(spans: list[tuple[int, int]]) -> list[tuple[int, int]]:
    out: list[list[int]] = []
    for a, b in sorted(spans):
        if out and a < out[-1][1]:
            out[-1][1] = max(out[-1][1], b)
        else:
            out.append([a, b])
    return [(a, b) for a, b in out]


def named(spans) -> str:
    return ",".join(f"{KINDS[k]}:{s}:{e}" for k, s, e in sorted(spans))


def _kernel(field_in):
    def run(batches):
        field = field_in.value
        for batch in batches:
            cols: list[list] = [[] for _ in range(8)]
            for text in batch.column(1):
                text = text.as_py() or ""
                base = base_spans(text)
                own = [(k, s, e) for k, spans in enumerate(base) for s, e in spans]
                more = added_spans(text, base, field) if _MARK.search(text) else []
                row = (*map(len, base), hashlib.sha256(named(own).encode()).hexdigest(), named(own + more), len(more), len(own) + len(more))
                for c, v in zip(cols, row, strict=True):
                    c.append(v)
            kinds = (pa.int64(),) * 4 + (pa.string(), pa.string(), pa.int64(), pa.int64())
            names = ["doc_id", "n_email", "n_ip", "n_card", "n_phone", "base_sha256", "spans", "n_added", "n_spans"]
            yield pa.RecordBatch.from_arrays([batch.column(0), *(pa.array(c, k) for c, k in zip(cols, kinds, strict=True))], names)

    return run


def scan(docs: DataFrame) -> DataFrame:
    """doc_id, n_email, n_ip, n_card, n_phone, base_sha256, spans, n_added (spans beside the patterns'), n_spans (all)."""
    rows = pick(docs, "doc_id", "text")
    kind = rows.schema["doc_id"].dataType.simpleString()
    field = docs.sparkSession.sparkContext.broadcast(trained())
    return rows.mapInArrow(_kernel(field), f"doc_id {kind}, n_email bigint, n_ip bigint, n_card bigint, n_phone bigint, base_sha256 string, spans string, n_added bigint, n_spans bigint")


def op10_privacy(spark, sf_dir):
    return scan(spark.read.parquet(f"{sf_dir}/documents.parquet"))
