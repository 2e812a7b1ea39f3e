"""Repeated passages by a sparse suffix array.

Words are runs of anything but ASCII white space, A-Z lowered; texts are compared as sequences of their
words' 64-bit hashes. Suffixes are kept where the rolling hash of ``GRAM`` words is least among
``SPREAD`` in a row, so equal stretches of text keep suffixes at equal places. A repeated window of
``LEAST`` words holds such a place at most ``SPREAD`` - 1 words after its start, so the ``TAIL`` words
from there on are equal as well, and so are up to ``HEAD`` words on both sides of those.

Sorting goes in two steps. All suffixes are sorted by a name (hash) of their first ``TAIL`` words, then
by a name of their whole context, ``HEAD`` words to the left and ``LEAST`` to the right; neighbours are
compared, and a suffix without an equal neighbour is done with. The sort is by ranges that end with
document and place, so a passage that millions share is spread over tasks, and only the ends of ranges
are compared on the driver. A group of one name whose contexts are all whole and all equal (two names,
128 bits) repeats as far as the context reaches. In any other group the suffixes are sorted word by word
to the right, and once more word by word to the left; the common prefix of neighbours in each order
gives the extension both ways, and a window of ``LEAST`` words repeats where the two, taken together,
hold an equal suffix of another place. A group above ``CROWD`` members isn't gathered: its windows are
counted by their hash, which needs no group in one place and finds the same.

A passage's first occurrence is that of least document, then place; ``drop_spans`` leaves it out.

Edge cases: null, empty and short texts have no spans; rows that repeat a doc_id count as one document;
rows with a null doc_id are told apart by their text; spans are word offsets, ends exclusive, and merge
when they touch; an empty table gives an empty result.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import bounded, parts_for, pick, stored

LEAST, GRAM, SPREAD = 50, 8, 27
TAIL, HEAD = LEAST - SPREAD + 1, SPREAD - 1
#: Members of a group that one task sorts; rows that a task gives out or sorts at a time.
CROWD, ROWS = 20_000, 20_000
#: Open groups up to this number are broadcast; beyond it the planner joins by shuffle, and splits a hot group.
OPEN_BROADCAST = 500_000
#: Words whose hashes a worker remembers at a time.
MEMO = 500_000
_BASE = np.uint64(0x9E3779B97F4A7C15)
_BACK = np.uint64(pow(0x9E3779B97F4A7C15, -1, 1 << 64))
_WORDS: dict[bytes, int] = {}


def word_hashes(text: str | None) -> np.ndarray:
    words = (text or "").encode("utf-8", "surrogatepass").lower().split()
    if len(_WORDS) > MEMO:
        _WORDS.clear()
    get, digest = _WORDS.get, xxhash.xxh64_intdigest
    out = [*map(get, words)]
    if None in out:
        for i, h in enumerate(out):
            if h is None:
                out[i] = _WORDS[words[i]] = digest(words[i])
    return np.array(out, np.uint64)


def _scatter(x: np.ndarray) -> np.ndarray:
    with np.errstate(over="ignore"):
        x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
        x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


class Rolling:
    """Hashes of any stretch of a document's words, from one running sum."""

    def __init__(self, h: np.ndarray):
        with np.errstate(over="ignore"):
            self.power = np.concatenate([[np.uint64(1)], np.cumprod(np.full(len(h), _BASE))])
            self.undo = np.concatenate([[np.uint64(1)], np.cumprod(np.full(len(h), _BACK))])
            self.sum = np.concatenate([[np.uint64(0)], np.cumsum(h * self.power[:-1])])

    def of(self, start: np.ndarray, size: int) -> np.ndarray:
        with np.errstate(over="ignore"):
            return _scatter((self.sum[start + size] - self.sum[start]) * self.undo[start] + np.uint64(size))


def places(roll: Rolling, n: int) -> np.ndarray:
    """For each word, the place in the stretch beginning there at which a suffix is kept; never decreasing."""
    grams = roll.of(np.arange(n - GRAM + 1), GRAM)
    return np.lib.stride_tricks.sliding_window_view(grams, SPREAD).argmin(1) + np.arange(len(grams) - SPREAD + 1)


def _blocks(parts, names: list[str], rows: int):
    """Record batches of at least ``rows`` rows from a stream of tuples of arrays."""
    held: list[tuple] = []
    size = 0
    for part in parts:
        held.append(part)
        size += len(part[0])
        if size >= rows:
            yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(c)) for c in zip(*held, strict=True)], names)
            held, size = [], 0
    if size:
        yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(c)) for c in zip(*held, strict=True)], names)


def _suffixes_of(who: int, text: str | None) -> tuple[np.ndarray, ...] | None:
    h = word_hashes(text)
    if len(h) < LEAST:
        return None
    roll = Rolling(h)
    at = np.unique(places(roll, len(h)))
    at = at[at + TAIL <= len(h)]
    whole = (at >= HEAD) & (at + LEAST <= len(h))
    full = np.zeros(len(at), np.uint64)
    full[whole] = roll.of(at[whole] - HEAD, HEAD + LEAST)
    return roll.of(at, TAIL).view(np.int64), full.view(np.int64), whole, np.full(len(at), who), at.astype(np.int32)


def _suffixes(batches):
    texts = ((int(who), text.as_py()) for batch in batches for who, text in zip(batch.column(0).to_numpy(zero_copy_only=False), batch.column(1), strict=True))
    found = (x for x in (_suffixes_of(*t) for t in texts) if x is not None)
    yield from _blocks(found, ["key", "full", "whole", "who", "pos"], 10 * ROWS)


SUFFIX = ("key", "full", "whole", "who", "pos")
ORDER = ("key", "whole", "full", "who", "pos")


def _neighbours(batches):
    """Rows sorted by key, whole, full, who, pos: those whose key a neighbour has; the ends of the range have ``edge`` set.

    ``wide``: a neighbour's whole context is equal; ``lead``: none before has it.
    """
    held, first = None, True

    def judged(t: dict, n: int, edge_first: bool, edge_last: bool):
        key, full, whole, who, pos = (t[c] for c in SUFFIX)
        other = (who[1:] != who[:-1]) | (pos[1:] != pos[:-1])
        same = (key[1:] == key[:-1]) & other
        deep = same & (full[1:] == full[:-1]) & whole[1:] & whole[:-1]
        no = np.array([False])
        matched = np.concatenate([no, same]) | np.concatenate([same, no])
        wide = np.concatenate([no, deep]) | np.concatenate([deep, no])
        lead = ~np.concatenate([no, deep])
        edge = np.zeros(len(key), np.int32)
        edge[0] += edge_first
        edge[-1] += 2 * edge_last
        keep = np.arange(len(key)) < n
        keep &= matched | (edge > 0)
        cols = (key, full, whole, who, pos, matched, wide, lead, edge)
        return pa.RecordBatch.from_arrays([pa.array(c[keep]) for c in cols], [*SUFFIX, "matched", "wide", "lead", "edge"])

    # each round judges all rows but the last two, which wait for what follows; two rows before them give context
    back = 0
    for batch in batches:
        t = {c: batch.column(i).to_numpy(zero_copy_only=False) for i, c in enumerate(batch.schema.names)}
        if held is not None:
            t = {c: np.concatenate([held[c], t[c]]) for c in t}
        n = len(t["key"])
        if n < 2:
            held = t if n else held
            continue
        out = judged(t, n - 1, first, False)
        if back:
            out = _without(out, held, back)
        yield out
        first, back = False, 1
        held = {c: v[-2:] for c, v in t.items()}
    if held is not None and len(held["key"]):
        out = judged(held, len(held["key"]), first, True)
        yield _without(out, held, back) if back else out


def _without(out: pa.RecordBatch, held: dict, back: int) -> pa.RecordBatch:
    """Without the row of context, which has been judged before."""
    if not out.num_rows:
        return out
    same = all(out.column(i)[0].as_py() == held[c][0] for i, c in enumerate(SUFFIX))
    return out.slice(1) if same else out


MATCH = "key bigint, full bigint, whole boolean, who bigint, pos int, matched boolean, wide boolean, lead boolean, edge int"


def _mend(matches: DataFrame) -> DataFrame:
    """Matches with the ends of ranges compared to each other; two rows a range go to the driver."""
    ends = [r.asDict() for r in matches.where("edge > 0").orderBy(*ORDER).collect()]
    for a, b in zip(ends, ends[1:]):
        if a["edge"] & 2 and b["edge"] & 1 and a["key"] == b["key"] and (a["who"], a["pos"]) != (b["who"], b["pos"]):
            a["matched"] = b["matched"] = True
            if a["whole"] and b["whole"] and a["full"] == b["full"]:
                a["wide"] = b["wide"] = True
                b["lead"] = False
    mended = matches.sparkSession.createDataFrame([tuple(x.values()) for x in ends], MATCH)
    return matches.where("edge = 0").unionByName(mended).where("matched").select("key", "full", "who", "pos", "wide", "lead")


def _lists(column) -> tuple[np.ndarray, dict[str, np.ndarray]]:
    """Row offsets and the fields of an array-of-structs column."""
    offsets, flat = column.offsets.to_numpy(), column.flatten()
    return offsets - offsets[0], {flat.type[i].name: x.to_numpy(zero_copy_only=False) for i, x in enumerate(flat.flatten())}


#: What ``_extend`` gives: whole spans; places with the words around them; windows to be counted.
EXTENDED = "who bigint, start bigint, stop bigint, lead boolean, key bigint, low int, high int, near binary, window bigint"
_EXTENDED = [c.split()[0] for c in EXTENDED.split(", ")]
#: Words of a place's ``near``: to the left, nearest first, then to the right of the first ``TAIL``.
_NEAR = np.concatenate([-1 - np.arange(HEAD), TAIL + np.arange(HEAD)])
SURE, SORTED, COUNTED = 0, 1, 2


def _extend(batches):
    """Documents with their matched places (and how each is settled) to the rows of ``EXTENDED``."""
    for batch in batches:
        held, size = [], 0
        offsets, marks = _lists(batch.column(2))
        for k, (who, text) in enumerate(zip(batch.column(0).to_numpy(zero_copy_only=False), batch.column(1), strict=True)):
            h = word_hashes(text.as_py())
            if len(h) < LEAST:
                continue
            own = {n: x[offsets[k] : offsets[k + 1]] for n, x in marks.items()}
            roll, order = Rolling(h), np.argsort(own["pos"], kind="stable")
            own = {n: x[order] for n, x in own.items()}
            pos = own["pos"].astype(np.int64)
            real = pos + TAIL <= len(h)  # rows may repeat a doc_id with other texts
            real[real] = roll.of(pos[real], TAIL).view(np.int64) == own["key"][real]
            own, pos = {n: x[real] for n, x in own.items()}, pos[real]
            held.append(_sure(who, pos[own["way"] == SURE], own["lead"][own["way"] == SURE], len(h)))
            least = places(roll, len(h))[: len(h) - LEAST + 1]
            there = own["way"] == SORTED
            held.append(_around(who, h, pos[there], own["key"][there], least))
            start = np.flatnonzero(np.isin(least, pos[own["way"] == COUNTED]))  # windows that keep a place of a crowd
            held.append(_windows(who, start, roll.of(start, LEAST).view(np.int64)))
            size += sum(len(x[0]) for x in held[-3:])
            if size >= ROWS:
                yield _extended(held)
                held, size = [], 0
        if size:
            yield _extended(held)


def _extended(held: list[tuple]) -> pa.RecordBatch:
    cols = [pa.concat_arrays([x[c] for x in held]) for c in range(len(_EXTENDED))]
    return pa.RecordBatch.from_arrays(cols, _EXTENDED)


def _rows(who: int, n: int, **cols) -> tuple:
    kinds = (pa.int64(), pa.int64(), pa.int64(), pa.bool_(), pa.int64(), pa.int32(), pa.int32(), pa.binary(), pa.int64())
    return tuple(pa.array(np.full(n, who)) if name == "who" else cols[name].cast(kind) if name in cols else pa.nulls(n, kind) for name, kind in zip(_EXTENDED, kinds, strict=True))


def _sure(who: int, pos: np.ndarray, lead: np.ndarray, size: int) -> tuple:
    return _rows(who, len(pos), start=pa.array(np.maximum(pos - HEAD, 0)), stop=pa.array(np.minimum(pos + LEAST, size)), lead=pa.array(lead.astype(bool)))


def _around(who: int, h: np.ndarray, pos: np.ndarray, key: np.ndarray, least: np.ndarray) -> tuple:
    """Places with the words around them; low and high: how far after a window's start they are kept."""
    low, high = pos - np.searchsorted(least, pos, "right") + 1, pos - np.searchsorted(least, pos)
    some = low <= high
    pos, key, low, high = pos[some], key[some], low[some], high[some]
    padded = np.concatenate([np.zeros(HEAD, np.uint64), h, np.zeros(LEAST, np.uint64)])
    near = np.ascontiguousarray(padded[pos[:, None] + HEAD + _NEAR])
    ends = pa.py_buffer((np.arange(len(pos) + 1) * 16 * HEAD).astype(np.int32))
    near = pa.Array.from_buffers(pa.binary(), len(pos), [None, ends, pa.py_buffer(near)])
    return _rows(who, len(pos), start=pa.array(pos), key=pa.array(key), low=pa.array(low), high=pa.array(high), near=near)


def _windows(who: int, start: np.ndarray, window: np.ndarray) -> tuple:
    return _rows(who, len(start), start=pa.array(start), window=pa.array(window))


def _classes(group: np.ndarray, words: np.ndarray) -> np.ndarray:
    """[row, n]: rows of one group share a class where their first n words are equal.

    Rows are put in order of group and words; a class ends where the common prefix with the next row is shorter than n.
    """
    order = np.lexsort((*words.T[::-1], group))
    g, w = group[order], words[order]
    same = np.logical_and.accumulate(np.concatenate([(g[1:] == g[:-1])[:, None], w[1:] == w[:-1]], axis=1), axis=1)
    out = np.zeros((len(group), words.shape[1] + 1), np.int64)
    out[order[1:]] = np.cumsum(~same, axis=0)
    return out


def settled(key: np.ndarray, who: np.ndarray, pos: np.ndarray, low: np.ndarray, high: np.ndarray, near: np.ndarray) -> tuple[np.ndarray, ...]:
    """who, start, stop, first of the stretches of repeated windows around the places of some whole groups."""
    n = len(key)
    group, place = np.unique(key, return_inverse=True)[1], np.zeros(n, np.int64)
    order = np.lexsort((pos, who))
    place[order[1:]] = np.cumsum((who[order[1:]] != who[order[:-1]]) | (pos[order[1:]] != pos[order[:-1]]))
    left, right = _classes(group, near[:, :HEAD]), _classes(group, near[:, HEAD:])
    found, first = np.zeros((n, HEAD + 3), bool), np.zeros((n, HEAD + 3), bool)
    for ahead in range(HEAD + 1):  # the window begins so many words before the place
        at = np.flatnonzero((low <= ahead) & (ahead <= high))
        both = left[at, ahead] * n + right[at, HEAD - ahead]
        by = np.lexsort((place[at], both))
        at, both = at[by], both[by]
        new = np.concatenate([[True], both[1:] != both[:-1]])[: len(at)]
        begin = np.flatnonzero(new)
        size = np.diff(np.append(begin, len(at)))
        least, most = np.repeat(place[at[begin]], size), np.repeat(place[at[begin + size - 1]], size)
        found[at, ahead + 1], first[at, ahead + 1] = least != most, place[at] == least
    cols: list[list] = [[], [], [], []]
    for flag in (False, True):
        edge = np.diff((found & (first == flag)).astype(np.int8), axis=1)
        row, begin = np.nonzero(edge == 1)
        end = np.nonzero(edge == -1)[1]
        for c, v in zip(cols, (who[row], pos[row] - end + 1, pos[row] - begin + LEAST, np.full(len(row), flag)), strict=True):
            c.append(v)
    return tuple(map(np.concatenate, cols))


def _settle(batches):
    """Places sorted by key to their stretches; whole groups are settled many at a time."""
    held = None

    def out(t: dict) -> pa.RecordBatch:
        return pa.RecordBatch.from_arrays([pa.array(c) for c in settled(**t)], ["who", "start", "stop", "first"])

    for batch in batches:
        t = {c: batch.column(i).to_numpy() for i, c in enumerate(("key", "who", "pos", "low", "high"))}
        column = batch.column(5)
        ends = np.frombuffer(column.buffers()[1], np.int32)[column.offset : column.offset + batch.num_rows + 1]
        t["near"] = np.frombuffer(column.buffers()[2], np.uint64)[ends[0] // 8 : ends[-1] // 8].reshape(-1, 2 * HEAD) if len(ends) > 1 else np.zeros((0, 2 * HEAD), np.uint64)
        held = t if held is None else {c: np.concatenate([held[c], t[c]]) for c in t}
        cut = int(np.searchsorted(held["key"], held["key"][-1])) if len(held["key"]) else 0  # the last group may go on
        if cut >= ROWS:
            yield out({c: x[:cut] for c, x in held.items()})
            held = {c: x[cut:] for c, x in held.items()}
    if held is not None and len(held["key"]):
        yield out(held)


def _union(start: np.ndarray, stop: np.ndarray) -> tuple[str, int]:
    """Spans merged where they touch, as text, and the words they hold."""
    if not len(start):
        return "", 0
    order = np.argsort(start, kind="stable")
    start, reach = start[order], np.maximum.accumulate(stop[order])
    new = np.concatenate([[True], start[1:] > reach[:-1]])
    a, b = start[new], reach[np.concatenate([np.flatnonzero(new)[1:] - 1, [len(reach) - 1]])]
    return ",".join(f"{x}:{y}" for x, y in zip(a.tolist(), b.tolist(), strict=True)), int((b - a).sum())


def _merge(batches):
    """who and its spans (start, stop, first) to merged lists."""
    for batch in batches:
        offsets, spans = _lists(batch.column(1))
        later, cols = ~spans["first"].astype(bool), [[], [], []]
        for a, b in zip(offsets[:-1].tolist(), offsets[1:].tolist(), strict=True):
            start, stop, drop = spans["start"][a:b], spans["stop"][a:b], later[a:b]
            every, n = _union(start, stop)
            for c, v in zip(cols, (n, every, _union(start[drop], stop[drop])[0]), strict=True):
                c.append(v)
        yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(cols[0], pa.int64()), pa.array(cols[1], pa.string()), pa.array(cols[2], pa.string())], ["of", "n_repeated", "repeat_spans", "drop_spans"])


def passages(docs: DataFrame) -> DataFrame:
    """doc_id, n_repeated, repeat_spans, drop_spans for every document."""
    rows = pick(docs, "doc_id", "text")
    own = F.when(F.col("doc_id").isNull(), F.xxhash64("text")).otherwise(F.col("doc_id").cast("bigint"))
    rows = rows.select("doc_id", own.alias("who"), "text")
    suffixes = stored(rows.select("who", "text").mapInArrow(_suffixes, "key bigint, full bigint, whole boolean, who bigint, pos int"), "suffixes")
    ordered = suffixes.repartitionByRange(parts_for(suffixes, 32), *ORDER).sortWithinPartitions(*ORDER)
    matches = stored(_mend(stored(ordered.mapInArrow(_neighbours, MATCH), "compared")), "matches")
    groups = matches.groupBy("key").agg(F.count(F.lit(1)).alias("n"), F.bool_and("wide").alias("wide"), F.min("full").alias("a"), F.max("full").alias("b"))
    open_ = stored(groups.where("not wide or a != b").select(F.col("key").alias("of_key"), F.when(F.col("n") > CROWD, COUNTED).otherwise(SORTED).alias("way")), "open-groups")
    marked = matches.join(bounded(open_, OPEN_BROADCAST), F.col("key") == F.col("of_key"), "left").select("who", F.struct("key", "pos", "lead", F.coalesce("way", F.lit(SURE)).alias("way")).alias("mark"))
    of_doc = stored(marked.groupBy("who").agg(F.collect_set("mark").alias("marks")), "marks").withColumnRenamed("who", "of")
    held = rows.select("who", "text").join(of_doc, F.col("who") == F.col("of")).select("who", "text", "marks")
    extended = stored(held.mapInArrow(_extend, EXTENDED), "extended")
    sure = extended.where("stop is not null").select("who", "start", "stop", F.col("lead").alias("first"))
    around = extended.where("near is not null").select("key", "who", F.col("start").alias("pos"), "low", "high", "near")
    compared = around.repartition("key").sortWithinPartitions("key").mapInArrow(_settle, "who bigint, start bigint, stop bigint, first boolean")
    place, windows = F.struct("who", "start"), extended.where("window is not null").select("who", "start", "window")
    counted = windows.groupBy("window").agg(F.min(place).alias("least"), F.max(place).alias("most")).where("least != most")
    counted = stored(counted.select(F.col("window").alias("w"), "least"), "repeated-windows")
    found = windows.join(counted, F.col("window") == F.col("w")).select("who", "start", (F.col("start") + LEAST).alias("stop"), (place == F.col("least")).alias("first"))
    spans = found.unionByName(compared).unionByName(sure).groupBy("who").agg(F.collect_list(F.struct("start", "stop", "first")).alias("spans"))
    lists = stored(spans.mapInArrow(_merge, "of bigint, n_repeated bigint, repeat_spans string, drop_spans string"), "passages")
    out = rows.select("doc_id", "who").join(lists, F.col("who") == F.col("of"), "left")
    return out.select("doc_id", F.coalesce("n_repeated", F.lit(0)).alias("n_repeated"), F.coalesce("repeat_spans", F.lit("")).alias("repeat_spans"), F.coalesce("drop_spans", F.lit("")).alias("drop_spans"))


def op1_repeats(spark, sf_dir):
    return passages(spark.read.parquet(f"{sf_dir}/documents.parquet"))
