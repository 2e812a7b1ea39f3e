"""Token counts by a compiled finite-state tokenizer.

Two deterministic machines count what a byte-level pair-merge vocabulary would emit.

The splitter reads characters by class and says where pieces begin (with one character of delay for
white space and contractions). A stream of documents is cut into chunks that run in parallel: the
splitter's transition monoid gives each chunk's state map as one id, maps are composed by a parallel
prefix scan, and a second run from the now known entry states marks the borders.

The merger reads the bytes of a piece. Its state holds, for every suffix that may still grow into a
vocabulary entry, the place in the vocabulary's trie, the token before it, and the token count there
relative to now; a transition carries the change of the count. Encodings are chains of tokens that
agree pairwise, so exactly one suffix closes at each byte. States are compiled when first reached and
kept in flat tables, up to ``MAX_STATES``, then compiled anew. All pieces of a block run in lockstep. A
piece above ``LONG`` bytes is cut into stretches that run side by side as well, and their maps are
composed: a map is evaluated at the state that the bytes before the stretch lead to, and again where
that guess was wrong.

Edge cases: null and empty texts have 0 bytes and 0 tokens; the vocabulary's special strings inside a
text count one token each and split it, as the library does by default; texts of any length are
counted whole; an empty table gives an empty result.
"""

from __future__ import annotations

import json

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from .common import pick

VOCABULARY = "byte_bpe_50k.json"
LIMIT = 512
#: Characters of one block of documents, and of one chunk of it.
BLOCK, CHUNK = 1_500_000, 256
MAX_STATES = 150_000
#: Pieces above so many bytes are run in stretches side by side, each from a guess reached over the bytes before it.
LONG, STRETCH, WARM = 8192, 2048, 64

# character classes of the splitter
LETTER, E, L, R, V, STMD, NUMBER, OTHER, APOSTROPHE, SPACE, WHITE, BORDER = range(12)
CLASSES = 12
_LETTERS = {LETTER, E, L, R, V, STMD}
# its states
NEW, WORD, DIGITS, SIGNS, QUOTE, QUOTE_R, QUOTE_V, QUOTE_L, ONE_SPACE, ONE_WHITE, RUN_SPACE, RUN_WHITE = range(12)
STATES = 12
#: A piece begins at this character; at the one before it.
HERE, BEFORE = 1, 2


def _begin(kind: int) -> int:
    if kind in _LETTERS:
        return WORD
    return {NUMBER: DIGITS, OTHER: SIGNS, APOSTROPHE: QUOTE, SPACE: ONE_SPACE, WHITE: ONE_WHITE, BORDER: NEW}[kind]


def _step(state: int, kind: int) -> tuple[int, int]:
    """Next state and marks."""
    fresh = (_begin(kind), HERE)
    white = kind in (SPACE, WHITE)
    if state in (QUOTE_R, QUOTE_V, QUOTE_L):
        if (state, kind) in ((QUOTE_R, E), (QUOTE_V, E), (QUOTE_L, L)):
            return NEW, 0
        return (WORD, BEFORE) if kind in _LETTERS else (fresh[0], HERE | BEFORE)
    if kind == BORDER:
        return NEW, HERE
    if state == WORD and kind in _LETTERS:
        return WORD, 0
    if state == DIGITS and kind == NUMBER:
        return DIGITS, 0
    if state == SIGNS and kind in (OTHER, APOSTROPHE):
        return SIGNS, 0
    if state == QUOTE:
        if kind == STMD:
            return NEW, 0
        if kind in (R, V, L):
            return {R: QUOTE_R, V: QUOTE_V, L: QUOTE_L}[kind], 0
        return (SIGNS, 0) if kind in (OTHER, APOSTROPHE) else fresh
    if state in (ONE_SPACE, ONE_WHITE, RUN_SPACE, RUN_WHITE) and white:
        return (RUN_SPACE if kind == SPACE else RUN_WHITE), 0
    joined = SIGNS if kind == APOSTROPHE else fresh[0]
    if state == ONE_SPACE:
        return joined, 0
    if state == RUN_SPACE:
        return joined, BEFORE
    if state == RUN_WHITE:
        return fresh[0], HERE | BEFORE
    return fresh


class Splitter:
    """The splitter's tables: next state, marks, and its transition monoid."""

    def __init__(self):
        self.next = np.array([[_step(s, k)[0] for k in range(CLASSES)] for s in range(STATES)], np.uint8)
        self.mark = np.array([[_step(s, k)[1] for k in range(CLASSES)] for s in range(STATES)], np.uint8)
        unit = tuple(range(STATES))
        ids, table, queue = {unit: 0}, [], [unit]
        for m in queue:  # grows while it is read
            row = []
            for k in range(CLASSES):
                to = tuple(int(self.next[s, k]) for s in m)
                if to not in ids:
                    ids[to] = len(ids)
                    queue.append(to)
                row.append(ids[to])
            table.append(row)
        self.monoid = np.array(table, np.int32).reshape(-1)
        self.maps = np.array(queue, np.uint8)

    def borders(self, kinds: np.ndarray) -> np.ndarray:
        """True where a piece begins. ``kinds``: classes of a stream that begins in state NEW."""
        n = len(kinds)
        chunks = -(-n // CHUNK)
        lanes = np.full(chunks * CHUNK, BORDER, np.uint8)
        lanes[:n] = kinds
        lanes = np.ascontiguousarray(lanes.reshape(chunks, CHUNK).T)
        m = np.zeros(chunks, np.int32)
        for row in lanes:
            m = self.monoid[m * CLASSES + row]
        maps, d = self.maps[m], 1
        while d < chunks:
            maps = np.concatenate([maps[:d], np.take_along_axis(maps[d:], maps[:-d], 1)])
            d *= 2
        state = np.concatenate([[NEW], maps[:-1, NEW]]).astype(np.int32)
        flat_next, flat_mark = self.next.reshape(-1).astype(np.int32), self.mark.reshape(-1)
        marks = np.empty((CHUNK, chunks), np.uint8)
        for k, row in enumerate(lanes):
            at = state * CLASSES + row
            marks[k], state = flat_mark[at], flat_next[at]
        marks = np.ascontiguousarray(marks.T).reshape(-1)[:n]
        begin = (marks & HERE) > 0
        begin[:-1] |= (marks[1:] & BEFORE) > 0
        return begin


def character_classes(tok) -> np.ndarray:
    """The class of every code point, by asking the library's own splitter; the entry after the last is the border."""
    split = tok.pre_tokenizer.pre_tokenize_str
    table = np.full(0x110001, WHITE, np.uint8)
    for low in range(0, 0x110000, 1 << 14):
        points = [c for c in range(low, low + (1 << 14)) if not 0xD800 <= c < 0xE000]
        if not points:
            continue
        where = np.array(points)
        for lead, kind in (("!a", LETTER), ("!1", NUMBER), ("a!", OTHER)):
            line = "".join(lead + chr(c) for c in points)
            cut = np.zeros(len(line) + 1, bool)
            cut[[span[0] for _, span in split(line)]] = True
            table[where[~cut[2 : 3 * len(points) : 3]]] = kind
    for chars, kind in (("e", E), ("l", L), ("r", R), ("v", V), ("stmd", STMD), ("'", APOSTROPHE), (" ", SPACE)):
        for c in chars:
            table[ord(c)] = kind
    table[-1] = BORDER
    return table


def byte_letters() -> list[str]:
    """The printable stand-in of each byte in byte-level vocabularies: itself if printable, else the next unused character from 256 on."""
    own = [*range(33, 127), *range(161, 173), *range(174, 256)]
    spare = iter(range(256, 512))
    return [chr(b) if b in own else chr(next(spare)) for b in range(256)]


class Merger:
    """Lazily compiled transducer from bytes of a piece to changes of its token count."""

    def __init__(self, tok):
        self.model = tok.model
        letters = byte_letters()
        byte_of = {c: b for b, c in enumerate(letters)}
        special = {t.content for t in tok.get_added_tokens_decoder().values()}
        self.child: dict[int, int] = {}
        self.token_at: dict[int, int] = {}
        self.text: dict[int, str] = {}
        inner, nodes = set(), 1
        for text, token in tok.get_vocab(with_added_tokens=True).items():
            if text in special:
                continue
            node = 0
            for c in text:
                inner.add(node)
                key = node * 256 + byte_of[c]
                if key not in self.child:
                    self.child[key] = nodes
                    nodes += 1
                node = self.child[key]
            self.token_at[node] = token
            self.text[token] = text
        self.inner = inner
        self.agreeing: dict[tuple[int, int], bool] = {}
        self._clear()

    def _clear(self):
        self.ids: dict[tuple, int] = {((0, -1, 0),): 0}
        self.open: list[tuple] = [((0, -1, 0),)]
        self.column = np.zeros(256, np.int64)  # table columns of the bytes met so far
        self.byte_of: list[int] = []
        self.next = np.full((1024, 64), -1, np.int32)
        self.delta = np.zeros((1024, 64), np.int16)
        self.met = np.zeros(256, bool)

    def _columns(self, data: np.ndarray) -> np.ndarray:
        """Table columns of a block's bytes; new bytes get new columns."""
        for b in np.flatnonzero(np.bincount(data, minlength=256).astype(bool) & ~self.met).tolist():
            self.column[b], self.met[b] = len(self.byte_of), True
            self.byte_of.append(b)
        while len(self.byte_of) > self.next.shape[1]:
            self.next = np.pad(self.next, ((0, 0), (0, 64)), constant_values=-1)
            self.delta = np.pad(self.delta, ((0, 0), (0, 64)))
        return self.column[data]

    def _agree(self, a: int, b: int) -> bool:
        """Whether two tokens stay as they are when they meet."""
        if a < 0:
            return True
        if (found := self.agreeing.get((a, b))) is None:
            if len(self.agreeing) > 2_000_000:
                self.agreeing.clear()
            got = [t.id for t in self.model.tokenize(self.text[a] + self.text[b])]
            found = self.agreeing[a, b] = got == [a, b]
        return found

    def _compile(self, key: int):
        state, column = divmod(key, self.next.shape[1])
        byte = self.byte_of[column]
        grown, closed = [], None
        for node, before, back in self.open[state]:
            to = self.child.get(node * 256 + byte)
            if to is None:
                continue
            token = self.token_at.get(to)
            if closed is None and token is not None and self._agree(before, token):
                closed = (token, 1 - back)
            if to in self.inner:
                grown.append((to, before, back))
        token, change = closed
        new = (*((n, b, back + change) for n, b, back in grown), (0, token, 0))
        if (to := self.ids.get(new)) is None:
            to = self.ids[new] = len(self.open)
            self.open.append(new)
            if to >= len(self.next):
                more = len(self.next) // 2
                self.next = np.pad(self.next, ((0, more), (0, 0)), constant_values=-1)
                self.delta = np.pad(self.delta, ((0, more), (0, 0)))
        self.next[state, column], self.delta[state, column] = to, change

    def _lockstep(self, columns: np.ndarray, start: np.ndarray, size: np.ndarray, snap: int | None = None):
        """Token counts and last states of columns[start : start + size], all run byte by byte together, longest first.

        snap: also the counts and states after so many bytes.
        """
        width = self.next.shape[1]
        state, count = np.zeros(len(start), np.int64), np.zeros(len(start), np.int64)
        left = np.searchsorted(-size, -np.arange(1, (int(size[0]) if len(size) else 0) + 1), "right")  # pieces of at least so many bytes
        taken = None
        for k, n in enumerate(left.tolist()):
            if k == snap:
                taken = count.copy(), state.copy()
            key = state[:n] * width + columns[start[:n] + k]
            to = self.next.reshape(-1)[key]
            if (missing := to < 0).any():
                for x in np.unique(key[missing]).tolist():
                    self._compile(x)
                to = self.next.reshape(-1)[key]
            state[:n] = to
            count[:n] += self.delta.reshape(-1)[key]
        return count, state, taken

    def _walk(self, columns: np.ndarray, state: int) -> tuple[int, int]:
        """Tokens and last state of one stretch from a known state."""
        count, width = 0, self.next.shape[1]
        for c in columns.tolist():
            if self.next[state, c] < 0:
                self._compile(state * width + c)
            count += int(self.delta[state, c])
            state = int(self.next[state, c])
        return count, state

    def _long(self, columns: np.ndarray, start: int, size: int) -> int:
        """Tokens of one long piece. Its chunks run side by side, each from a guess of its entry state, reached over the
        bytes before it; the chunks' maps are then composed in turn, and one whose guess was wrong is run again."""
        at = np.arange(0, size, STRETCH)
        ahead = np.where(at > 0, WARM, 0)
        length = np.minimum(at + STRETCH, size) - at + ahead
        order = np.argsort(-length, kind="stable")
        count, state, taken = self._lockstep(columns, (start + at - ahead)[order], length[order], WARM)
        back = np.argsort(order)
        count, state = count[back], state[back]
        before, entry = (x[back] for x in taken) if taken else (count * 0, state * 0)
        total, now = int(count[0]), int(state[0])
        for k in range(1, len(at)):
            if int(entry[k]) == now:
                total, now = total + int(count[k] - before[k]), int(state[k])
            else:
                more, now = self._walk(columns[start + at[k] : start + min(at[k] + STRETCH, size)], now)
                total += more
        return total

    def counts(self, data: np.ndarray, start: np.ndarray, size: np.ndarray) -> np.ndarray:
        """Tokens of each piece data[start : start + size]."""
        if len(self.open) > MAX_STATES:
            self._clear()
        columns, out = self._columns(data), np.zeros(len(start), np.int64)
        order = np.argsort(-size, kind="stable")
        long = int(np.searchsorted(-size[order], -LONG))  # pieces above LONG bytes come first
        for i in order[:long].tolist():
            out[i] = self._long(columns, int(start[i]), int(size[i]))
        rest = order[long:]
        out[rest] = self._lockstep(columns, start[rest], size[rest])[0]
        return out


class Counter:
    """Counts for texts, by both machines."""

    def __init__(self, path: str, classes: np.ndarray | None = None):
        from tokenizers import Tokenizer

        tok = Tokenizer.from_file(path)
        spec = json.loads(tok.to_str())
        ahead = spec["pre_tokenizer"]
        if spec["model"]["type"] != "BPE" or ahead["type"] != "ByteLevel" or ahead["add_prefix_space"] or spec["normalizer"]:
            raise ValueError("only plain byte-level pair-merge vocabularies can be compiled")
        self.classes = character_classes(tok) if classes is None else classes
        self.special = [t["content"] for t in spec["added_tokens"]]
        self.splitter, self.merger = Splitter(), Merger(tok)

    def count(self, texts: list[str]) -> list[int]:
        """Tokens of each text; the texts make one stream with borders between them."""
        border = np.array([0x110000], np.uint32)
        extra, points, owner = [0] * len(texts), [], []
        for i, t in enumerate(texts):
            parts = [t]
            for s in self.special:
                if s in t:
                    extra[i] += t.count(s)
                    parts = [q for p in parts for q in p.split(s)]
            for p in parts:
                points += [np.frombuffer(p.encode("utf-32-le"), np.uint32), border]
                owner.append(len(p) + 1)
        of_part = np.repeat(np.arange(len(texts)), [t.count(self.special[0]) + 1 if self.special and len(self.special) == 1 else self._parts(t) for t in texts])
        points = np.concatenate(points) if points else np.empty(0, np.uint32)
        begin = np.flatnonzero(self.splitter.borders(self.classes[points]))
        width = (1 + (points >= 0x80) + (points >= 0x800) + (points >= 0x10000)).astype(np.int64)
        width[points == 0x110000] = 0
        at = np.concatenate([[0], np.cumsum(width)])
        data = np.frombuffer("".join(p for t in texts for p in self._split(t)).encode(), np.uint8)
        start = at[begin]
        size = np.diff(np.concatenate([start, at[-1:]]))
        counts = self.merger.counts(data, start, size) if len(begin) else np.empty(0, np.int64)
        ends = np.cumsum(owner)
        text_of = of_part[np.searchsorted(ends, begin, "right")]
        total = np.bincount(text_of, counts, len(texts)).astype(np.int64) if len(begin) else np.zeros(len(texts), np.int64)
        return (total + np.array(extra, np.int64)).tolist()

    def _split(self, t: str) -> list[str]:
        parts = [t]
        for s in self.special:
            if s in t:
                parts = [q for p in parts for q in p.split(s)]
        return parts

    def _parts(self, t: str) -> int:
        return len(self._split(t))


_COUNTERS: dict[str, Counter] = {}


def counter(name: str, classes: np.ndarray | None = None) -> Counter:
    """One counter for each process and vocabulary; name: of a public vocabulary file, or a path."""
    if name not in _COUNTERS:
        from gapline import _tokenizer_assets

        _COUNTERS[name] = Counter(name if "/" in name else _tokenizer_assets.path(name), classes)
    return _COUNTERS[name]


def _kernel(name: str, classes_in, limit: int):
    def run(batches):
        machine = counter(name, classes_in.value)
        for batch in batches:
            texts, n_tokens, n_bytes, held, size = batch.column(1), [], [], [], 0
            for i in range(batch.num_rows):
                text = texts[i].as_py() or ""
                held.append(text)
                size += len(text)
                if size >= BLOCK or i == batch.num_rows - 1:
                    n_tokens += machine.count(held)
                    n_bytes += [len(t.encode()) for t in held]
                    held, size = [], 0
            over = [n > limit for n in n_tokens]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(n_bytes, pa.int64()), pa.array(n_tokens, pa.int64()), pa.array(over, pa.bool_())], ["doc_id", "n_bytes", "n_tokens", "over_limit"])

    return run


def token_counts(docs: DataFrame, vocabulary: str = VOCABULARY, limit: int = LIMIT) -> DataFrame:
    """doc_id, n_bytes, n_tokens, over_limit. What is broadcast is the class table, 1.1 MB."""
    rows = pick(docs, "doc_id", "text")
    kind = rows.schema["doc_id"].dataType.simpleString()
    classes = docs.sparkSession.sparkContext.broadcast(counter(vocabulary).classes)
    return rows.mapInArrow(_kernel(vocabulary, classes, limit), f"doc_id {kind}, n_bytes bigint, n_tokens bigint, over_limit boolean")


def op8_token_counts(spark, sf_dir):
    return token_counts(spark.read.parquet(f"{sf_dir}/documents.parquet"))
