"""Near duplicates by bit-majority fingerprints, linked through a segment-popcount embedding.

Words are runs of anything but ASCII white space, letters A-Z lowered; shingles are 3 words in order,
repeats included. A fingerprint bit is 1 if it is set in over half of the shingles' XXH64 values.

Linking: a fingerprint is cut into 32 segments of 2 bits and mapped to the bit count of each. The
Manhattan distance of two such vectors never exceeds the Hamming distance of the fingerprints, so a
range join in that grid finds every link. The axes form 6 groups; within distance 3 at least 3 groups
agree exactly, so points meet in the cells of the 20 three-group projections. Cells are read in
blocks of bounded size; a crowded cell is cut into chunks, each pair of chunks being one block. In a
block the Manhattan bound drops pairs, the exact distance decides, and only a spanning forest leaves
it, so neither a cell's pairs nor a group's pairs are ever written. Forests are joined by contraction
rounds whose tables go to the shared folder.

Edge cases: null and empty texts and texts of white space have fingerprint zero and link like any
other; a text of one or two words is one shingle; rows may repeat; a null doc_id never names a
component unless all its members are null; an empty table gives an empty result.
"""

from __future__ import annotations

import contextlib
from itertools import combinations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.errors import AnalysisException
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import pick, resident, stored, trim

SHINGLE = 3
MAX_BITS = 3
SEED = 42
#: Rows of one chunk of a crowded cell; a block holds two chunks at most.
CHUNK = 256
#: Axis groups of the grid as bit ranges of the 64-bit embedding (2 bits an axis).
GROUPS = ((0, 10), (10, 20), (20, 30), (30, 40), (40, 52), (52, 64))
_LOW = np.uint64(0x5555555555555555)


def shingle_hashes(text: str | None, size: int = SHINGLE) -> np.ndarray:
    words = (text or "").encode("utf-8", "surrogatepass").lower().split()
    if not words:
        return np.empty(0, np.uint64)
    line, digest = b" ".join(words), xxhash.xxh64_intdigest
    if len(words) <= size:
        return np.array([digest(line, SEED)], np.uint64)
    ends = np.cumsum(np.fromiter(map(len, words), np.int64, len(words)) + 1)
    begin = [0, *ends[: len(words) - size].tolist()]
    stop = (ends[size - 1 :] - 1).tolist()
    return np.array([digest(line[a:b], SEED) for a, b in zip(begin, stop, strict=True)], np.uint64)


def majority(hashes: np.ndarray) -> int:
    """Bits set in over half of the values; blocks bound the memory of a long text."""
    counts = np.zeros(64, np.int64)
    for k in range(0, len(hashes), 1 << 16):
        block = hashes[k : k + (1 << 16)]
        counts += np.unpackbits(block.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(0, dtype=np.int64)
    return int.from_bytes(np.packbits(2 * counts > len(hashes), bitorder="little").tobytes(), "little")


def fingerprint(text: str | None) -> int:
    return majority(shingle_hashes(text))


def mix(x: np.ndarray) -> np.ndarray:
    """A bijection of 64-bit values that scatters their order; contraction needs unordered node ids."""
    with np.errstate(over="ignore"):
        x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
        x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def unary(x: np.ndarray) -> np.ndarray:
    """Each 2-bit segment's bit count in unary: the Hamming distance of these codes is the Manhattan distance of the counts."""
    a, b = x & _LOW, (x >> np.uint64(1)) & _LOW
    return (a | b) | ((a & b) << np.uint64(1))


def fingerprint_column(text: Column) -> Column:
    """The fingerprint as a signed long. Only texts go to the workers; other columns wait in the executor."""

    def run(columns):
        resident("fingerprints", dict)
        for texts in columns:
            yield pa.array(np.fromiter((fingerprint(t.as_py()) for t in texts), np.uint64, len(texts)).view(np.int64))
        trim()

    return F.arrow_udf(run, "bigint", F.ArrowUDFType.SCALAR_ITER)(text)


def _nodes(batches):
    for batch in batches:
        fp = batch.column(0).to_numpy(zero_copy_only=False).view(np.uint64)
        yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(mix(fp).view(np.int64)), batch.column(1)], ["fp", "node", "least"])


def fingerprints(docs: DataFrame) -> DataFrame:
    """doc_id, fp (the fingerprint as a signed long)."""
    return pick(docs, "doc_id", "text").select("doc_id", fingerprint_column(F.col("text")).alias("fp"))


def cells(distinct: DataFrame) -> DataFrame:
    """A row for each fingerprint and three-group projection of its grid point: cell, fp."""
    low, fp = F.lit(0x5555555555555555), F.col("fp")
    one, two = fp.bitwiseAND(low), F.shiftrightunsigned(fp, 1).bitwiseAND(low)
    code = one.bitwiseOR(two).bitwiseOR(F.shiftleft(one.bitwiseAND(two), 1))
    keys = []
    for i, chosen in enumerate(combinations(GROUPS, len(GROUPS) - MAX_BITS)):
        bits = sum(((1 << (b - a)) - 1) << a for a, b in chosen)
        keys.append(F.xxhash64(F.lit(i), code.bitwiseAND(F.lit(bits - (1 << 64) if bits >> 63 else bits))))
    return distinct.select("fp", F.explode(F.array(*keys)).alias("cell"))


def _forest(fp: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Spanning forest of the links among one block's fingerprints: (root, member)."""
    code, n = unary(fp), len(fp)
    near = np.bitwise_count(code[:, None] ^ code[None, :]) <= MAX_BITS
    i, j = np.nonzero(np.triu(near, 1))
    exact = np.bitwise_count(fp[i] ^ fp[j]) <= MAX_BITS
    i, j = i[exact], j[exact]
    label = np.arange(n)
    while len(i):
        low = np.minimum(label[i], label[j])
        new = label.copy()
        np.minimum.at(new, i, low)
        np.minimum.at(new, j, low)
        new = new[new]
        if (new == label).all():
            break
        label = new
    own = np.flatnonzero(label != np.arange(n))
    return fp[label[own]], fp[own]


def _linked(batches):
    """Rows come sorted by block: (block, part, fp). Emits forest edges; a block never exceeds two chunks."""

    def edges(block, fp):
        cut = np.flatnonzero(block[1:] != block[:-1]) + 1
        start, stop = np.concatenate([[0], cut]), np.concatenate([cut, [len(block)]])
        size = stop - start
        two = start[size == 2]
        a, b = fp[two], fp[two + 1]
        ok = (np.bitwise_count(unary(a) ^ unary(b)) <= MAX_BITS) & (np.bitwise_count(a ^ b) <= MAX_BITS) & (a != b)
        found = [(a[ok], b[ok])]
        for s, e in zip(start[size > 2], stop[size > 2], strict=True):
            found.append(_forest(np.unique(fp[s:e])))
        return np.concatenate([x[0] for x in found]), np.concatenate([x[1] for x in found])

    def out(a, b):
        return pa.RecordBatch.from_arrays([pa.array(mix(a).view(np.int64)), pa.array(mix(b).view(np.int64))], ["a", "b"])

    held_block, held_fp = np.empty(0, np.int64), np.empty(0, np.uint64)
    for batch in batches:
        block = np.concatenate([held_block, batch.column(0).to_numpy(zero_copy_only=False)])
        fp = np.concatenate([held_fp, batch.column(1).to_numpy(zero_copy_only=False).view(np.uint64)])
        if not len(block):
            continue
        last = int(np.searchsorted(block, block[-1]))  # the last block may go on in the next batch
        if last:
            yield out(*edges(block[:last], fp[:last]))
        held_block, held_fp = block[last:], fp[last:]
    if len(held_block):
        yield out(*edges(held_block, held_fp))


def links(distinct: DataFrame) -> DataFrame:
    """Forest edges (a, b) between nodes whose fingerprints differ in 3 bits or fewer. ``distinct``: column fp."""
    points = cells(distinct)
    crowd = stored(points.groupBy("cell").agg(F.count(F.lit(1)).alias("n")).where("n > 1"), "crowded-cells")
    held = points.join(crowd, "cell")
    chunks = F.ceil(F.col("n") / CHUNK).cast("int")
    held = held.select("cell", "fp", chunks.alias("chunks")).select("cell", "fp", "chunks", F.pmod(F.xxhash64("fp", "cell"), F.col("chunks")).cast("int").alias("own"))
    held = held.withColumn("other", F.explode(F.sequence(F.lit(0), F.col("chunks") - 1)))
    block = F.when(F.col("chunks") == 1, F.col("cell")).otherwise(F.xxhash64("cell", F.least("own", "other"), F.greatest("own", "other")))
    held = held.select(block.alias("block"), "fp")
    return held.repartition("block").sortWithinPartitions("block").mapInArrow(_linked, "a bigint, b bigint").distinct()


def components(edges: DataFrame) -> DataFrame:
    """node, root for every node of an edge (a, b): contraction rounds, each stored in the shared folder.

    In a round every node moves to the least node next to it and, by one more step, to that node's own
    choice; edges are relabelled and loops go. Ids are scattered, so a long chain shrinks by a constant
    factor a round.
    """
    edges = stored(edges.select("a", "b"), "links")
    label = None
    while not edges.isEmpty():
        both = edges.union(edges.select("b", "a"))
        step = stored(both.groupBy("a").agg(F.least(F.min("b"), F.col("a")).alias("to")).select(F.col("a").alias("node"), "to"), "hook")
        jump = stored(step.alias("x").join(step.select(F.col("node").alias("to"), F.col("to").alias("far")), "to").select("node", F.col("far").alias("to")), "jump")
        label = jump.select("node", F.col("to").alias("root")) if label is None else stored(
            label.join(jump.select(F.col("node").alias("root"), "to"), "root", "left").select("node", F.coalesce("to", "root").alias("root")), "label")
        moved = edges.join(jump.select(F.col("node").alias("a"), F.col("to").alias("x")), "a").select("x", "b")
        moved = stored(moved, "half")
        moved = moved.join(jump.select(F.col("node").alias("b"), F.col("to").alias("y")), "b").where("x != y")
        edges = stored(moved.select(F.least("x", "y").alias("a"), F.greatest("x", "y").alias("b")).distinct(), "links")
    if label is None:
        return edges.select(F.col("a").alias("node"), F.col("b").alias("root"))
    return label


def grouped(marks: DataFrame) -> DataFrame:
    """fp, component_id, root for every different fingerprint of ``marks`` (doc_id, fp); component_id is the least doc_id reachable."""
    distinct = marks.groupBy("fp").agg(F.min("doc_id").alias("least"))
    kind = marks.schema["doc_id"].dataType.simpleString()
    nodes = stored(distinct.mapInArrow(_nodes, f"fp bigint, node bigint, least {kind}"), "nodes")
    roots = components(links(nodes))
    rooted = stored(nodes.join(roots, "node", "left").select("fp", F.coalesce("root", "node").alias("root"), "least"), "rooted")
    named = rooted.groupBy("root").agg(F.min("least").alias("component_id"))
    return stored(rooted.join(named, "root").select(F.col("fp").alias("at"), "component_id", "root"), "named-fingerprints")


def near_duplicates(docs: DataFrame) -> DataFrame:
    """doc_id, fp, component_id, root for every row; component_id is the least doc_id reachable, root a node of the component."""
    marks = stored(fingerprints(docs), "fingerprints")
    return marks.join(grouped(marks), F.col("fp") == F.col("at")).select("doc_id", "fp", "component_id", "root")


def placed(docs: DataFrame) -> DataFrame:
    """The columns by number (_0, _1, ...) and place: the file that holds a row and its number there, the same in every run.

    A table that isn't read from Parquet files is written to the shared folder first.
    """
    names = [f"_{i}" for i in range(len(docs.columns))]
    file, row = F.col("_metadata.file_path"), F.col("_metadata.row_index")
    place = F.struct(F.xxhash64(file).alias("file"), F.crc32(file.cast("binary")).alias("check"), row.alias("row")).alias("place")
    if "_metadata" not in docs.columns:
        with contextlib.suppress(AnalysisException):
            return docs.select("*", place).toDF(*names, "place")
    return stored(docs.toDF(*names), "placed").select("*", place)


def one_of_each(docs: DataFrame) -> DataFrame:
    """One document of each group, with all its columns: that of least doc_id, null last.

    What to keep is decided on fingerprints and places alone, and texts move once, to the places that stay.
    Among rows with the same doc_id and fingerprint the one of least place stays.
    """
    at = docs.columns
    rows = placed(docs)
    id_, text = (F.col(f"_{at.index(n)}") for n in ("doc_id", "text"))
    marks = stored(rows.select(id_.alias("doc_id"), fingerprint_column(text).alias("fp"), "place"), "marks")
    order = F.struct(F.col("doc_id").isNull(), "doc_id", "place")
    chosen = marks.join(grouped(marks), F.col("fp") == F.col("at")).groupBy("root").agg(F.min(order).alias("keep"))
    keep = stored(chosen.select(F.col("keep.place").alias("kept")), "kept")
    # places are unique, so a hash of them deals even parts, and texts needn't be sorted
    here = rows.join(keep.hint("shuffle_hash"), F.col("place") == F.col("kept"), "left_semi")
    return here.select(*(F.col(f"_{i}").alias(c) for i, c in enumerate(at)))


def op7_simhash(spark, sf_dir):
    found = near_duplicates(spark.read.parquet(f"{sf_dir}/documents.parquet"))
    return found.select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")
