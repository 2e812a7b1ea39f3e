"""Benchmark decontamination with an FM-index per shard of documents.

Words are maximal runs of ASCII letters and digits or non-ASCII characters, A-Z lowered. A test phrase
(window) is 13 consecutive words of a benchmark item; an item of fewer words is one window. Each task
takes its documents in shards. A shard's text is all its words as ids of the benchmark's vocabulary;
words outside of it, which no phrase can hold, and ends of documents stand as borders, and stretches
between borders shorter than the shortest phrase are left out. Over that text: suffix array by packed
multiplication of the sorted depth, its last column in a wavelet matrix, backward search of all windows
at once by rank queries, occurrences located by walking with the matrix to sampled suffix positions, of
which alone the values are kept, and removal spans merged from them.

The phrases are broadcast. They are packed in arrays, and a benchmark above ``PART_BYTES`` of text is
split into parts by item, each of which has a pass over the documents; spans and items found in the
passes are united by document and text, so neither driver nor tasks hold more than one part.

Edge cases: null and empty texts have no words and aren't contaminated; items without words have no
window; an empty benchmark hits nothing; repeated documents give repeated results; items with equal
words all count; benchmark rows that repeat an item_id are that one item, hit where any of them is;
rows with a null item_id are one item, named by the empty string; an empty table gives an empty result.
"""

from __future__ import annotations

from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import kept_rows, pick, resident, stored, trim

WINDOW = 13
#: A document is contaminated if hit words times this reach its words.
TIMES = 20
#: Benchmark text of one pass.
PART_BYTES = 16 << 20
#: A shard is closed at this many kept words or this many documents.
SHARD_WORDS, SHARD_DOCS = 500_000, 4096
#: Every such text position keeps its suffix array value.
SAMPLE = 16

_FOLD = bytes(b if b >= 128 or 48 <= b <= 57 or 97 <= b <= 122 else b + 32 if 65 <= b <= 90 else 32 for b in range(256))


def words_of(text: str | None) -> list[bytes]:
    return (text or "").encode("utf-8", "surrogatepass").translate(_FOLD).split()


class Phrases:
    """Windows of a benchmark: word ids of its texts on end, the places of the different windows, and the items of each."""

    def __init__(self, items: list[tuple[object, str | None]], window: int = WINDOW):
        self.ids: dict[bytes, int] = {}
        names: dict[str, int] = {}
        texts, of = [], []
        for item, text in items:
            words = words_of(text)
            if words:
                of.append(names.setdefault("" if item is None else str(item), len(names)))
                texts.append(np.array([self.ids.setdefault(w, len(self.ids) + 1) for w in words], np.int32))
        self.items = list(names)
        self.text = np.concatenate(texts) if texts else np.zeros(0, np.int32)
        size = np.array([len(t) for t in texts], np.int64)
        begin = np.cumsum(size) - size
        self.by_length = {}
        for n in np.unique(np.minimum(size, window)).tolist():
            whole = np.flatnonzero(np.minimum(size, window) == n)
            count = size[whole] - n + 1
            at = np.repeat(begin[whole] - np.cumsum(count) + count, count) + np.arange(count.sum())
            item = np.repeat(np.array(of, np.int32)[whole], count)
            name = self._names(at, n)
            order = np.lexsort((item, name))
            at, item, name = at[order], item[order], name[order]
            new = np.concatenate([[True], name[1:] != name[:-1]])
            fresh = new | np.concatenate([[True], item[1:] != item[:-1]])
            which = np.cumsum(new) - 1
            ends = np.searchsorted(which[fresh], np.arange(which[-1] + 2)).astype(np.int64)
            self.by_length[n] = (at[new].astype(np.int64), item[fresh], ends)
        self.shortest = min(self.by_length, default=0)

    def _names(self, at: np.ndarray, n: int) -> np.ndarray:
        """Equal numbers for equal stretches of n words, by doubling."""
        whole, have = self.text.astype(np.int64), 1
        while have < n:
            step = min(have, n - have)
            then = np.zeros_like(whole)
            then[: len(whole) - step] = whole[step:]
            whole = np.unique(whole * (int(whole.max()) + 1) + then, return_inverse=True)[1]
            have += step
        return whole[at]

    def patterns(self, n: int) -> np.ndarray:
        """Word ids of the windows of n words, a row each."""
        return self.text[self.by_length[n][0][:, None] + np.arange(n)]

    def runs(self, words: list[bytes]) -> list[tuple[int, np.ndarray]]:
        """Stretches of a document in the benchmark's vocabulary that can hold a window: (first word, ids)."""
        if not self.shortest or len(words) < self.shortest:
            return []
        get = self.ids.get
        ids = np.fromiter((get(w, 0) for w in words), np.int32, len(words))
        edge = np.diff(np.concatenate([[0], (ids > 0).view(np.int8), [0]]))
        start, stop = np.flatnonzero(edge == 1), np.flatnonzero(edge == -1)
        keep = stop - start >= self.shortest
        return [(int(a), ids[a:b]) for a, b in zip(start[keep], stop[keep], strict=True)]


class WaveletMatrix:
    """Rank of any symbol up to any position, and the symbol at a position, by one bit vector's running counts a level."""

    def __init__(self, seq: np.ndarray, top: int):
        self.levels = []
        for bit in reversed(range(max(1, int(top).bit_length()))):
            ones = (seq >> bit & 1).astype(bool)
            count = np.zeros(len(seq) + 1, np.int32)
            np.cumsum(ones, out=count[1:])
            self.levels.append((bit, len(seq) - int(count[-1]), count))
            seq = np.concatenate([seq[~ones], seq[ones]])

    def rank(self, symbol: np.ndarray, at: np.ndarray) -> np.ndarray:
        start = np.zeros_like(at)
        for bit, zeros, count in self.levels:
            one = symbol >> bit & 1 == 1
            at = np.where(one, zeros + count[at], at - count[at])
            start = np.where(one, zeros + count[start], start - count[start])
        return at - start

    def access(self, at: np.ndarray) -> np.ndarray:
        symbol = np.zeros(len(at), np.int64)
        for bit, zeros, count in self.levels:
            before = count[at]
            one = count[at + 1] > before
            symbol |= one.astype(np.int64) << bit
            at = np.where(one, zeros + before, at - before)
        return symbol


def suffix_array(symbols: np.ndarray) -> np.ndarray:
    """Order of all suffixes of a text that ends with a symbol of its own.

    Symbols are packed into one integer as far as they fit; from then on only suffixes that still tie are
    sorted again, by the ranks of the two stretches behind the one that is sorted.
    """
    n = len(symbols)
    bits = int(symbols.max() + 1).bit_length()
    depth = max(1, 63 // bits)
    key, padded = np.zeros(n, np.int64), np.concatenate([symbols + 1, np.zeros(depth, np.int64)])
    for k in range(depth):
        key = key << bits | padded[k : k + n]
    order = np.argsort(key)
    key = key[order]
    new = np.concatenate([[True], key[1:] != key[:-1]])
    rank, bits = np.zeros(n, np.int64), (n + 1).bit_length()
    rank[order] = np.maximum.accumulate(np.where(new, np.arange(n), 0))  # the first place of its class
    while not new.all():
        tied = np.flatnonzero(~(new & np.append(new[1:], True)))
        at = order[tied]
        key = rank[at]
        for k in (depth, 2 * depth):
            to = at + k
            key = key << bits | np.where(to < n, rank[np.minimum(to, n - 1)] + 1, 0)
        by = np.argsort(key)
        key, at = key[by], at[by]
        order[tied] = at
        new[tied] = np.concatenate([[True], key[1:] != key[:-1]])
        rank[at] = np.maximum.accumulate(np.where(new[tied], tied, 0))
        depth *= 3
    return order


class FMIndex:
    """Runs of word ids, each closed by a border; borders differ from each other, so no match crosses one."""

    def __init__(self, runs: list[np.ndarray], sample: int = SAMPLE):
        n_runs = len(runs)
        text = np.zeros(sum(map(len, runs)) + n_runs, np.int64)
        begin = 0
        for r in runs:
            text[begin : begin + len(r)] = r
            begin += len(r) + 1
        border = text == 0
        symbols = text + n_runs
        symbols[border] = np.arange(n_runs)
        suffix = suffix_array(symbols)
        last = text[suffix - 1]  # before position 0 stands the closing border
        self.n = len(text)
        self.wavelet = WaveletMatrix(last, int(text.max()))
        self.first = np.concatenate([[0], np.cumsum(np.bincount(text, minlength=int(text.max()) + 2))])
        kept = (suffix % sample == 0) | (last == 0)
        self.kept = np.concatenate([[0], np.cumsum(kept)]).astype(np.int32)
        self.value = suffix[kept].astype(np.int32)

    def search(self, patterns: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Suffix array interval of each pattern (rows of ids, one length), by backward search."""
        lo, hi = np.zeros(len(patterns), np.int64), np.full(len(patterns), self.n, np.int64)
        at = np.flatnonzero((patterns < len(self.first) - 2).all(1))  # ids up to the text's largest; the wavelet matrix has no bits for more
        hi[:] = 0
        hi[at] = self.n
        for k in reversed(range(patterns.shape[1])):
            at = at[lo[at] < hi[at]]
            if not len(at):
                break
            c = patterns[at, k].astype(np.int64)
            if k == patterns.shape[1] - 1:
                lo[at], hi[at] = self.first[c], self.first[c + 1]
                continue
            lo[at] = self.first[c] + self.wavelet.rank(c, lo[at])
            hi[at] = self.first[c] + self.wavelet.rank(c, hi[at])
        return lo, hi

    def locate(self, rows: np.ndarray) -> np.ndarray:
        """Text positions of suffix array rows: step back until a sampled one."""
        rows, steps, out = rows.copy(), 0, np.full(len(rows), -1, np.int64)
        open_ = np.arange(len(rows))
        while len(open_):
            at = rows[open_]
            place = self.kept[at]
            done = self.kept[at + 1] > place
            out[open_[done]] = self.value[place[done]] + steps
            open_, at = open_[~done], at[~done]
            c = self.wavelet.access(at)
            rows[open_] = self.first[c] + self.wavelet.rank(c, at)
            steps += 1
        return out


def shard_hits(docs: list[list[tuple[int, np.ndarray]]], phrases: Phrases) -> list[tuple[int, list[tuple[int, int]], set[int]]]:
    """For each document's runs: hit words, merged word spans, items found."""
    out: list = [(0, [], set()) for _ in docs]
    where = [(d, first, ids) for d, runs in enumerate(docs) for first, ids in runs]
    if not where:
        return out
    index = FMIndex([w[2] for w in where])
    begin = np.concatenate([[0], np.cumsum([len(w[2]) + 1 for w in where])])
    cover, pairs = np.zeros(begin[-1] + 1, np.int64), []
    for n, (_, item, ends) in phrases.by_length.items():
        lo, hi = index.search(phrases.patterns(n))
        count = np.maximum(hi - lo, 0)
        total = int(count.sum())
        if not total:
            continue
        rows = np.repeat(lo - np.concatenate([[0], np.cumsum(count)[:-1]]), count) + np.arange(total)
        at = index.locate(rows)
        cover += np.bincount(at, minlength=len(cover)) - np.bincount(at + n, minlength=len(cover))
        run = np.searchsorted(begin, at, "right") - 1
        window = np.repeat(np.arange(len(count)), count)
        pairs.append((run, window, item, ends))
    hit = np.concatenate([[0], np.cumsum(cover[:-1]) > 0, [0]]).astype(np.int8)
    edge = np.diff(hit)
    for a, b in zip(np.flatnonzero(edge == 1).tolist(), np.flatnonzero(edge == -1).tolist(), strict=True):
        run = int(np.searchsorted(begin, a, "right")) - 1
        d, first, _ = where[run]
        n, spans, items = out[d]
        spans.append((first + a - int(begin[run]), first + b - int(begin[run])))
        out[d] = (n + b - a, spans, items)
    for run, window, item, ends in pairs:
        met = np.unique(np.array([w[0] for w in where])[run] * (len(ends) + 1) + window)
        for d, w in zip((met // (len(ends) + 1)).tolist(), (met % (len(ends) + 1)).tolist(), strict=True):
            out[d][2].update(item[ends[w] : ends[w + 1]].tolist())
    return out


FOUND = "n_words bigint, spans array<struct<a:bigint,b:bigint>>, items array<string>"
_SPAN = pa.struct([("a", pa.int64()), ("b", pa.int64())])


def scanner(phrases_in):
    """A task's kernel: batches (key columns..., text last) to (key columns..., words, hit word spans, items found)."""

    def scan(batches):
        phrases = phrases_in.value
        resident("phrases", dict)
        for batch in batches:
            text = batch.column(batch.num_columns - 1)
            words, docs, kept, start = [], [], 0, 0
            for i in range(batch.num_rows + 1):
                if i == batch.num_rows or kept >= SHARD_WORDS or len(docs) >= SHARD_DOCS:
                    if docs:
                        found = shard_hits(docs, phrases)
                        spans = pa.array([[{"a": a, "b": b} for a, b in f[1]] for f in found], pa.list_(_SPAN))
                        items = pa.array([sorted(phrases.items[x] for x in f[2]) for f in found], pa.list_(pa.string()))
                        keys = [batch.column(c).slice(start, len(docs)) for c in range(batch.num_columns - 1)]
                        yield pa.RecordBatch.from_arrays([*keys, pa.array(words, pa.int64()), spans, items], [*batch.schema.names[:-1], "n_words", "spans", "items"])
                    words, docs, kept, start = [], [], 0, i
                if i < batch.num_rows:
                    w = words_of(text[i].as_py())
                    runs = phrases.runs(w)
                    words.append(len(w))
                    docs.append(runs)
                    kept += sum(len(r[1]) for r in runs)
        trim()

    return scan


def parts_of(benchmark: DataFrame, part_bytes: int = PART_BYTES) -> list[Column]:
    """Conditions that cut a benchmark into parts of about ``part_bytes`` of text; rows of one item stay together."""
    size = benchmark.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    n = max(1, -(-size // part_bytes))
    return [F.pmod(F.xxhash64("item_id"), F.lit(n)) == k for k in range(n)]


def phrase_table(benchmark: DataFrame, part: Column, window: int = WINDOW):
    """The windows of one part as a broadcast variable."""
    rows = benchmark.where(part).select("item_id", "text").toLocalIterator()
    return benchmark.sparkSession.sparkContext.broadcast(Phrases([(r[0], r[1]) for r in rows], window))


def _united(batches):
    """Spans of several passes merged."""
    for batch in batches:
        out = []
        for row in batch.column(2).to_pylist():
            merged: list[dict] = []
            for s in sorted(row, key=lambda s: (s["a"], s["b"])):
                if merged and s["a"] <= merged[-1]["b"]:
                    merged[-1]["b"] = max(merged[-1]["b"], s["b"])
                else:
                    merged.append(dict(s))
            out.append(merged)
        yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(out, pa.list_(_SPAN)), batch.column(3)], batch.schema.names)


def _named(doc_id: Column, text: Column) -> Column:
    """What names a row: rows of one doc_id and text have one result."""
    return F.struct(doc_id.cast("string").alias("id"), F.xxhash64(text).alias("h"), F.crc32(text.cast("binary")).alias("c"))


def passes(docs: DataFrame, bench: DataFrame, parts: list[Column]) -> DataFrame:
    """row, n_words, spans, items of every different row, from a pass over the documents for each part of the benchmark."""
    keyed = docs.select(_named(F.col("doc_id"), F.col("text")).alias("row"), "text")
    each = []
    for part in parts:
        phrases = phrase_table(bench, part)
        each.append(stored(keyed.mapInArrow(scanner(phrases), f"row struct<id:string,h:bigint,c:bigint>, {FOUND}"), "benchmark-pass"))
        phrases.destroy()
    rows = reduce(DataFrame.unionByName, each).groupBy("row").agg(F.first("n_words").alias("n_words"), F.flatten(F.collect_set("spans")).alias("spans"), F.flatten(F.collect_set("items")).alias("items"))
    rows = rows.withColumn("items", F.array_sort(F.array_distinct("items")))
    return stored(rows.mapInArrow(_united, rows.schema), "benchmark-hits")


def found(docs: DataFrame, benchmark: DataFrame, part_bytes: int = PART_BYTES) -> DataFrame:
    """doc_id, n_words, spans, items of every row."""
    rows, bench = pick(docs, "doc_id", "text"), pick(benchmark, "item_id", "text")
    parts = parts_of(bench, part_bytes)
    if len(parts) == 1:
        return rows.mapInArrow(scanner(phrase_table(bench, parts[0])), f"doc_id {rows.schema['doc_id'].dataType.simpleString()}, {FOUND}")
    here = rows.select("doc_id", _named(F.col("doc_id"), F.col("text")).alias("here"))
    return here.join(passes(rows, bench, parts), F.col("here").eqNullSafe(F.col("row"))).select("doc_id", "n_words", "spans", "items")


def hit_words(spans: str = "spans") -> Column:
    return F.aggregate(spans, F.lit(0).cast("bigint"), lambda t, s: t + s["b"] - s["a"])


def scan(docs: DataFrame, benchmark: DataFrame, part_bytes: int = PART_BYTES) -> DataFrame:
    """doc_id and what was found in each document."""
    text = F.array_join(F.transform("spans", lambda s: F.concat_ws(":", s["a"].cast("string"), s["b"].cast("string"))), ",")
    rows = found(docs, benchmark, part_bytes).withColumn("n_hit", hit_words())
    bad = (F.col("n_hit") > 0) & (F.col("n_hit") * TIMES >= F.col("n_words"))
    return rows.select("doc_id", "n_words", "n_hit", F.size("items").cast("bigint").alias("n_items"), F.sha2(F.array_join("items", ","), 256).alias("items_sha256"), bad.alias("contaminated"), text.alias("removal_spans"))


def clean(docs: DataFrame, benchmark: DataFrame, part_bytes: int = PART_BYTES) -> DataFrame:
    """The documents that aren't contaminated, with all their columns."""
    bench = pick(benchmark, "item_id", "text")
    parts = parts_of(bench, part_bytes)
    if len(parts) > 1:
        bare = docs.toDF(*(f"_{i}" for i in range(len(docs.columns))))
        id_, text = (F.col(f"_{docs.columns.index(c)}") for c in ("doc_id", "text"))
        bad = passes(pick(docs, "doc_id", "text"), bench, parts).withColumn("n_hit", hit_words()).where((F.col("n_hit") > 0) & (F.col("n_hit") * TIMES >= F.col("n_words")))
        return bare.join(bad.select("row"), _named(id_, text).eqNullSafe(F.col("row")), "left_anti").toDF(*docs.columns)
    judge = scanner(phrase_table(bench, parts[0]))

    def keep(texts):
        out = []
        for part in judge([pa.RecordBatch.from_arrays([texts], ["text"])]):
            for n, spans in zip(part.column("n_words").to_pylist(), part.column("spans").to_pylist(), strict=True):
                hit = sum(s["b"] - s["a"] for s in spans)
                out.append(not (hit > 0 and TIMES * hit >= n))
        return out

    return kept_rows(docs, keep, SHARD_DOCS)


def op2_decontamination(spark, sf_dir):
    return scan(spark.read.parquet(f"{sf_dir}/documents.parquet"), spark.read.parquet(f"{sf_dir}/benchmark.parquet"))
