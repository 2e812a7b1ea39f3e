"""Language identification by unigrams summed over all segmentations.

A word is a lower-cased run of letters (Unicode) with a leading word mark. It is written with pieces of a fixed
public vocabulary; a language gives each piece a probability, and a word's probability is the sum over
all ways to cut it into pieces, by a forward pass along the word. A text's score in a language is the
sum of its words' logarithms; the answer is the language with the largest, the score its share among
the languages when each starts equal.

Piece probabilities are learned by expectation steps of the same forward pass run in both directions,
on a bounded sample of labelled rows: of every label the ``SAMPLE`` rows of least hash, as far as they
stay within ``SAMPLE_CHARS`` characters (the first is cut there if it alone is longer). Languages are
learned and scored ``GROUP`` at a time and words in lists whose lattices fit ``CELLS`` numbers, so memory
depends neither on how many labels nor on how many words there are. Runs of letters longer than
``SPAN`` are scored in stretches of that length, so that all of a text counts and nothing underflows.

Edge cases: null texts and texts without a letter are ``und`` with score 0; without a usable label all
texts are (and ``accepted`` then keeps every text with a letter); rows with a null doc_id are never
learned from and count as not held out; ties go to the language that sorts first; repeated rows get
equal results; an empty table gives an empty result.
"""

from __future__ import annotations

import re

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import kept_rows, pick, resident, stored

VOCABULARY = "piece_bpe_32k.model"
UNKNOWN = "und"
FOLDS, HELD_OUT = 3, 1
#: Rows and characters learned from at most, of each language.
SAMPLE, SAMPLE_CHARS = 300, 1_000_000
ROUNDS, SMOOTHING, FLOOR = 3, 0.05, 1e-8
SPAN = 32
MARK = "▁"
#: Words a worker remembers at a time; characters scored at a time.
MEMO, BLOCK = 400_000, 300_000
#: Languages taken together, and numbers held by a lattice's or a table's array.
GROUP, CELLS = 64, 4_000_000
_APART = r"[^\p{L}]+"
_SPACE = re.compile(r"\s")


class Pieces:
    """A vocabulary as a trie over code points, held in an open-addressing table that arrays of lanes can walk."""

    def __init__(self, pieces: list[str]):
        self.n = len(pieces)
        child: dict[tuple[int, int], int] = {}
        piece_at, inner = [-1], [False]
        for i, p in enumerate(pieces):
            node = 0
            for c in map(ord, p):
                if (node, c) not in child:
                    child[node, c] = len(piece_at)
                    piece_at.append(-1)
                    inner.append(False)
                    inner[node] = True
                node = child[node, c]
            piece_at[node] = i
        self.piece_at, self.inner = np.array(piece_at, np.int32), np.array(inner)
        self.bits = max(4, (4 * len(child)).bit_length())
        self.key, self.to = np.full(1 << self.bits, -1, np.int64), np.full(1 << self.bits, -1, np.int32)
        keys = np.array([(a << 21) | c for a, c in child], np.int64)
        nodes = np.array(list(child.values()), np.int32)
        slot = self._slot(keys)
        while len(keys):  # each round places one key a free slot, the rest move on
            free = np.flatnonzero(self.key[slot] < 0)
            _, first = np.unique(slot[free], return_index=True)
            put = free[first]
            self.key[slot[put]], self.to[slot[put]] = keys[put], nodes[put]
            left = np.ones(len(keys), bool)
            left[put] = False
            keys, nodes, slot = keys[left], nodes[left], (slot[left] + 1) & ((1 << self.bits) - 1)

    def _slot(self, keys: np.ndarray) -> np.ndarray:
        with np.errstate(over="ignore"):
            h = keys.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)
        return (h >> np.uint64(64 - self.bits)).astype(np.int64)

    def walk(self, node: np.ndarray, char: np.ndarray) -> np.ndarray:
        """Children, -1 where there is none."""
        keys = (node.astype(np.int64) << 21) | char
        slot, out = self._slot(keys), np.full(len(keys), -1, np.int32)
        open_ = np.arange(len(keys))
        while len(open_):
            held = self.key[slot[open_]]
            same = held == keys[open_]
            out[open_[same]] = self.to[slot[open_[same]]]
            open_ = open_[~same & (held >= 0)]
            slot[open_] = (slot[open_] + 1) & ((1 << self.bits) - 1)
        return out


class Lattice:
    """All pieces inside a list of words: for each edge its word, its ends and its piece (n: an unknown character)."""

    def __init__(self, pieces: Pieces, words: list[str]):
        size = np.array([len(w) for w in words], np.int64)
        chars = np.frombuffer("".join(words).encode("utf-32-le"), np.uint32).astype(np.int64)
        base = np.concatenate([[0], np.cumsum(size)])
        self.size, self.n = size, len(words)
        lane = np.repeat(np.arange(len(words)), size)
        begin = np.arange(len(chars)) - base[lane]
        node, at, live = np.zeros(len(chars), np.int32), np.arange(len(chars)), np.arange(len(chars))
        word, left, right, piece, step = [], [], [], [], 0
        single = np.zeros(len(chars), bool)
        while len(live):
            node[live] = pieces.walk(node[live], chars[at[live] + step])
            live = live[node[live] >= 0]
            step += 1
            full = live[pieces.piece_at[node[live]] >= 0]
            if step == 1:
                single[full] = True
            word.append(lane[full]), left.append(begin[full]), right.append(begin[full] + step), piece.append(pieces.piece_at[node[full]])
            live = live[pieces.inner[node[live]] & (begin[live] + step < size[lane[live]])]
        alone = np.flatnonzero(~single)
        word.append(lane[alone]), left.append(begin[alone]), right.append(begin[alone] + 1), piece.append(np.full(len(alone), pieces.n))
        cat = [np.concatenate(x) if x else np.empty(0, np.int64) for x in (word, left, right, piece)]
        order = np.argsort(cat[1] * 64 + (cat[2] - cat[1]), kind="stable")
        self.word, self.left, self.right, self.piece = (x[order].astype(np.int32) for x in cat)
        key = self.left * 64 + (self.right - self.left)
        self.cuts = np.flatnonzero(np.concatenate([[True], key[1:] != key[:-1]])) if len(key) else np.empty(0, np.int64)

    def groups(self):
        """Slices of edges with the same ends; a word occurs in each once at most, and left ends ascend."""
        return list(zip(self.cuts.tolist(), [*self.cuts[1:].tolist(), len(self.word)], strict=True))

    def forward(self, p: np.ndarray) -> np.ndarray:
        """Sums over all segmentations of the first so many characters: [word, length + 1, language]."""
        top = int(self.size.max(initial=0)) + 1
        a = np.zeros((top, self.n, p.shape[1]))
        a[0] = 1.0
        for s, e in self.groups():
            w = self.word[s:e]
            a[self.right[s], w] += a[self.left[s], w] * p[self.piece[s:e]]
        return a

    def totals(self, a: np.ndarray) -> np.ndarray:
        return a[self.size, np.arange(self.n)]

    def expected(self, p: np.ndarray, weight: np.ndarray) -> np.ndarray:
        """Expected uses of each piece: [piece, language], words weighted by ``weight`` [word, language]."""
        a = self.forward(p)
        b = np.zeros_like(a)
        b[self.size, np.arange(self.n)] = weight / self.totals(a)
        out = np.zeros_like(p)
        for s, e in reversed(self.groups()):
            w, piece = self.word[s:e], self.piece[s:e]
            through = p[piece] * b[self.right[s], w]
            b[self.left[s], w] += through
            np.add.at(out, piece, a[self.left[s], w] * through)
        return out


def marked(run: str) -> list[str]:
    """A run of letters with its word mark, in stretches of at most SPAN characters."""
    run = MARK + run
    return [run[k : k + SPAN] for k in range(0, len(run), SPAN)]


def letter_runs(parts: list[str]) -> tuple[np.ndarray, list[str], np.ndarray]:
    """Lower-cased runs of letters of some texts: ends of the texts' lists, the different runs, and which run stands where.

    A list may begin or end with an empty run.
    """
    lists = pc.split_pattern_regex(pc.utf8_lower(pa.array(parts, pa.large_string())), _APART)
    coded = lists.flatten().dictionary_encode()
    return lists.offsets.to_numpy(), coded.dictionary.to_pylist(), coded.indices.to_numpy()


def blocks(text: str, size: int = BLOCK):
    """A text in parts of about ``size`` characters, cut at white space."""
    at = 0
    while len(text) - at > size:
        m = _SPACE.search(text, at + size)
        if not m:
            break
        yield text[at : m.start()]
        at = m.end()
    yield text[at:]


def slices(n: int, languages: int) -> list[slice]:
    """Cuts of a list of words whose lattices stay within ``CELLS``."""
    step = max(64, CELLS // ((SPAN + 1) * max(1, languages)))
    return [slice(k, k + step) for k in range(0, n, step)]


class Model:
    """Languages and the expected uses of the pieces in each; pieces without any have the smoothing share."""

    def __init__(self, pieces: list[str], languages: list[str], uses: list[tuple[np.ndarray, np.ndarray]]):
        self.pieces, self.languages, self.uses = pieces, languages, uses

    def probabilities(self, low: int, high: int) -> np.ndarray:
        """[piece, language] of a run of languages; the last row is the unknown character."""
        p = np.full((len(self.pieces) + 1, high - low), SMOOTHING)
        for k in range(low, high):
            at, uses = self.uses[k]
            p[at, k - low] += uses
        p[:-1] /= p[:-1].sum(0)
        p[-1] = FLOOR
        return p

    @staticmethod
    def learned(trie: Pieces, samples: list[list[str]]) -> list[tuple[np.ndarray, np.ndarray]]:
        """Piece uses of a few languages, by expectation steps over their words."""
        n, seen = len(samples), {}
        for k, texts in enumerate(samples):
            for text in texts:
                _, runs, at = letter_runs([text])
                for run, count in zip(runs, np.bincount(at, minlength=len(runs)).tolist(), strict=True):
                    for w in marked(run) if run else ():
                        if w not in seen:
                            seen[w] = np.zeros(n, np.float32)
                        seen[w][k] += count
        words, p, uses = list(seen), np.full((trie.n + 1, n), 1.0 / max(1, trie.n)), np.zeros((trie.n + 1, n))
        p[-1] = FLOOR
        parts = [(Lattice(trie, words[s]), np.array([seen[w] for w in words[s]], np.float64)) for s in slices(len(words), n)]
        for _ in range(ROUNDS if words else 0):
            uses = sum(lattice.expected(p, weight) for lattice, weight in parts)
            p[:-1] = uses[:-1] + SMOOTHING
            p[:-1] /= p[:-1].sum(0)
        return [((at := np.flatnonzero(uses[:-1, k] > 0)).astype(np.int32), uses[at, k]) for k in range(n)]

    @classmethod
    def fit(cls, pieces: list[str], samples: dict[str, list[str]]) -> Model:
        return cls.fit_groups(pieces, sorted(samples), lambda some: {x: samples[x] for x in some})

    @classmethod
    def fit_groups(cls, pieces: list[str], languages: list[str], sample_of) -> Model:
        """``sample_of`` gives the sampled texts of some languages; only ``GROUP`` languages' texts are held at a time."""
        trie, uses = Pieces(pieces), []
        for k in range(0, len(languages), GROUP):
            some = languages[k : k + GROUP]
            texts = sample_of(some)
            uses += cls.learned(trie, [texts.get(x, []) for x in some])
        return cls(pieces, languages, uses)


class Scorer:
    """Scores texts; remembers tokens up to a bound."""

    def __init__(self, model: Model):
        self.model, self.trie, self.n = model, Pieces(model.pieces), len(model.languages)
        self.whole = model.probabilities(0, self.n) if 0 < self.n <= GROUP else None
        self.most = min(MEMO, max(1000, CELLS // (self.n + 1)))
        self._clear()

    def _clear(self):
        self.memo: dict[str, int] = {}
        self.table = np.zeros((0, self.n + 1))

    def _logs(self, words: list[str]) -> np.ndarray:
        """Log probability of each word in each language."""
        out = np.empty((len(words), self.n))
        for low in range(0, self.n, GROUP):
            high = min(self.n, low + GROUP)
            p = self.whole if self.whole is not None else self.model.probabilities(low, high)
            for s in slices(len(words), high - low):
                lattice = Lattice(self.trie, words[s])
                out[s, low:high] = np.log(lattice.totals(lattice.forward(p)))
        return out

    def rows(self, runs: list[str]) -> np.ndarray:
        """For each run of letters: log probability in each language, and 1; zeros for the empty run."""
        words, of = [], []
        for i, run in enumerate(runs):
            for w in marked(run) if run else ():
                words.append(w), of.append(i)
        out, of, step = np.zeros((len(runs), self.n + 1)), np.array(of, np.int64), max(1, CELLS // (self.n + 1))
        for k in range(0, len(words), step):
            np.add.at(out[:, :-1], of[k : k + step], self._logs(words[k : k + step]))
        out[of, -1] = 1.0
        return out

    def sums(self, texts: list[str]) -> np.ndarray:
        """Row sums over each text's tokens."""
        out = np.zeros((len(texts), self.n + 1))
        held, size, owner = [], 0, []
        for i, text in enumerate(texts):
            for part in blocks(text):
                held.append(part)
                owner.append(i)
                size += len(part)
                if size >= BLOCK:
                    self._add(out, held, owner)
                    held, size, owner = [], 0, []
        if held:
            self._add(out, held, owner)
        return out

    def _add(self, out: np.ndarray, held: list[str], owner: list[int]) -> None:
        """Runs are told apart in one columnar pass, so that Python meets each of a block's runs once."""
        ends, runs, at = letter_runs(held)
        which, of = self._places(runs)[at], np.repeat(np.array(owner), np.diff(ends))
        step = max(1, CELLS // (self.n + 1))
        for k in range(0, len(which), step):
            part = of[k : k + step]
            first = np.flatnonzero(np.concatenate([[True], part[1:] != part[:-1]]))
            np.add.at(out, part[first], np.add.reduceat(self.table[which[k : k + step]], first, axis=0))

    def _places(self, runs: list[str]) -> np.ndarray:
        """Table rows of the runs, all of them remembered from here on."""
        if len(self.memo) > self.most:
            self._clear()
        memo, n = self.memo, len(self.memo)
        found = [*map(memo.get, runs)]
        if None in found:
            new = [r for r, f in zip(runs, found, strict=True) if f is None]
            while len(self.table) < n + len(new):
                self.table = np.concatenate([self.table, np.zeros((max(4096, len(self.table) // 2), self.n + 1))])
            self.table[n : n + len(new)] = self.rows(new)
            memo.update(zip(new, range(n, n + len(new)), strict=True))
            found = [*map(memo.__getitem__, runs)]
        return np.array(found, np.int64)

    def predict(self, texts: list[str | None]) -> tuple[list[str], list[float]]:
        sums = self.sums([t or "" for t in texts])
        langs, scores = [], []
        for row in sums:
            if not self.n or not row[-1]:
                langs.append(UNKNOWN), scores.append(0.0)
                continue
            best = int(np.argmax(row[:-1]))
            langs.append(self.model.languages[best])
            scores.append(float(1.0 / np.exp(row[:-1] - row[best]).sum()))
        return langs, scores


def fold(doc_id: Column) -> Column:
    return F.crc32(doc_id.cast("string").cast("binary")) % FOLDS


def public_pieces(vocabulary: str = VOCABULARY) -> list[str]:
    from gapline import _tokenizer_assets
    import sentencepiece

    sp = sentencepiece.SentencePieceProcessor(model_file=vocabulary if "/" in vocabulary else _tokenizer_assets.path(vocabulary))
    return [sp.id_to_piece(i) for i in range(sp.get_piece_size()) if not (sp.is_control(i) or sp.is_unknown(i) or sp.is_byte(i) or sp.is_unused(i))]


def fit(docs: DataFrame, vocabulary: str = VOCABULARY, sample: int = SAMPLE, chars: int = SAMPLE_CHARS, keep: Column | None = None) -> Model:
    """Learn every label from its rows of least hash: at most ``sample`` rows and ``chars`` characters of each."""
    rows = pick(docs, "doc_id", "text", "lang").where("lang is not null and text is not null and doc_id is not null")
    rows = rows.where(fold(F.col("doc_id")) != HELD_OUT if keep is None else keep)
    known = {r["lang"]: r["count"] for r in rows.groupBy("lang").count().collect()}
    if not known:
        return Model.fit(public_pieces(vocabulary), {})
    draw = F.pmod(F.xxhash64("doc_id", "text"), F.lit(1 << 20))
    # a first cut by a chance twice that needed, so that the windows below sort few rows
    below = F.create_map(*(F.lit(x) for kv in known.items() for x in (kv[0], int(min(1.0, (2 * sample + 20) / kv[1]) * (1 << 20)) + 1)))
    order = Window.partitionBy("lang").orderBy("draw", "doc_id", "text")
    drawn = rows.withColumn("draw", draw).where(F.col("draw") < F.element_at(below, F.col("lang"))).dropDuplicates(["lang", "doc_id", "text"])
    drawn = drawn.select("lang", "text", F.row_number().over(order).alias("place"), F.sum(F.length("text")).over(order.rowsBetween(Window.unboundedPreceding, 0)).alias("size"))
    drawn = drawn.where((F.col("place") <= sample) & ((F.col("size") <= chars) | (F.col("place") == 1)))
    drawn = stored(drawn.select("lang", "place", F.substring("text", 1, chars).alias("text")), "language-sample")

    def sample_of(some: list[str]) -> dict[str, list[str]]:
        got: dict[str, list[str]] = {}
        for r in drawn.where(F.col("lang").isin(some)).orderBy("lang", "place").toLocalIterator():
            got.setdefault(r["lang"], []).append(r["text"])
        return got

    return Model.fit_groups(public_pieces(vocabulary), sorted(known), sample_of)


def scorer(model_in) -> Scorer:
    """One scorer for each worker and broadcast model."""
    model = model_in.value
    return resident(("languages", id(model)), lambda: Scorer(model))


def _kernel(model_in):
    def run(batches):
        judge = scorer(model_in)
        for batch in batches:
            last = batch.num_columns - 1
            for at in range(0, batch.num_rows, 256):
                part = batch.slice(at, 256)
                langs, scores = judge.predict(part.column(last).to_pylist())
                yield pa.RecordBatch.from_arrays([*(part.column(i) for i in range(last)), pa.array(langs, pa.string()), pa.array(scores, pa.float64())], [*part.schema.names[:-1], "lang_pred", "score"])

    return run


def predict(docs: DataFrame, model: Model) -> DataFrame:
    """doc_id, held_out, lang_pred, score. What is broadcast is the model: the pieces each language uses."""
    held_out = F.coalesce(fold(F.col("doc_id")) == HELD_OUT, F.lit(False))
    rows = pick(docs, "doc_id", "text").select("doc_id", held_out.alias("held_out"), "text")
    kind = rows.schema["doc_id"].dataType.simpleString()
    model_in = docs.sparkSession.sparkContext.broadcast(model)
    return rows.mapInArrow(_kernel(model_in), f"doc_id {kind}, held_out boolean, lang_pred string, score double")


def accepted(docs: DataFrame, model: Model, least: float = 0.5) -> DataFrame:
    """All documents but those without a letter and those whose best language has a share below ``least``.

    The share is among the learned languages, so a long text in another language is kept under one of
    theirs; if no language was learned, every document with a letter is kept.
    """
    model_in = docs.sparkSession.sparkContext.broadcast(model)

    def keep(texts):
        judge = scorer(model_in)
        if not judge.n:
            return [any(map(str.isalpha, t or "")) for t in texts.to_pylist()]
        langs, scores = judge.predict(texts.to_pylist())
        return [lang != UNKNOWN and score >= least for lang, score in zip(langs, scores, strict=True)]

    return kept_rows(docs, keep)


def op9_language_id(spark, sf_dir):
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    return predict(docs, fit(docs))
