"""Nearest neighbours by a block matrix join over int8 tiles.

Vectors are packed into blocks of rows: ids, 8-bit codes with one scale a vector, norms, and the
original values. Query blocks meet candidate blocks in an equi-join of block numbers (the stated query
set against all rows, in blocks). A tile's code product gives every pair's inner product up to
||a'|| e_b + e_a ||b||, where a' is the coded vector and e the norm of what coding lost. Pairs whose
upper bound stays below the k-th best lower bound, or below the query's k-th score so far, are dropped;
the rest are recomputed on the original values, in double precision and component order, and merged
into each query's heap of k. Heaps of the tasks are merged by rank at the end.

Edge cases: vectors that are null, empty, zero or hold null or non-finite components take no part, nor
do rows with a null id; a query meets vectors of its own length only; rows that repeat an id and vector
ask once, and a query never finds its own id; candidates that repeat are listed as often as they occur;
ties go to the smaller id; fewer than k candidates give all of them; an empty table gives no rows.
"""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import pick, stored

K = 20
EVERY = 20
QUERY_BLOCK, BLOCK, SUB = 4096, 2048, 512
#: Query blocks are dealt to at least so many tasks.
TASKS = 8
#: Components of which a product of codes stays below 2^24, exact in single precision.
EXACT = 1024
PACKED = "dim int, ids binary, codes binary, scale binary, norm binary, coded_norm binary, lost binary, vectors binary"


def usable(df: DataFrame) -> DataFrame:
    rows = pick(df, "vec_id", "embedding")
    e = F.col("embedding")
    fine = F.forall(e, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) != F.lit(float("inf"))))
    return rows.where(F.col("vec_id").isNotNull() & e.isNotNull() & fine & F.exists(e, lambda x: x != 0))


@np.errstate(over="ignore", invalid="ignore")
def pack(ids: np.ndarray, x: np.ndarray) -> tuple:
    """One block's columns after ``dim``."""
    wide = x.astype(np.float64)
    scale = np.abs(wide).max(1) / 127.0
    scale = np.where(scale > 0, scale, 1.0)  # the least doubles over 127 are zero; such rows get codes of zero
    codes = np.rint(wide / scale[:, None]).astype(np.int8)
    back = codes * scale[:, None]
    norm = lambda v: np.sqrt((v * v).sum(1))
    return tuple(v.tobytes() for v in (ids.astype(np.int64), codes, scale, norm(wide), norm(back), norm(wide - back), x))


def fewest(ids: np.ndarray, x: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray]:
    """Of equal vectors, the rows that some list of ``k`` can hold.

    Rows stand in order of id. A query skips the rows of its own id only, so at least as many stand before a
    row as come earlier less the longest run of one earlier id; fewer than ``k`` leave it a place.
    """
    row = np.ascontiguousarray(x).view(np.dtype((np.void, x.dtype.itemsize * x.shape[1]))).reshape(-1)
    same = np.unique(row, return_inverse=True)[1]
    order = np.lexsort((ids, same))
    group, own = same[order], ids[order]
    new = np.concatenate([[True], group[1:] != group[:-1]])
    start = np.flatnonzero(new | np.concatenate([[True], own[1:] != own[:-1]]))
    size = np.diff(np.append(start, len(own)))
    most = np.maximum.accumulate(group[start] * (len(own) + 1) + size) - group[start] * (len(own) + 1)
    skipped = np.where(new[start], 0, np.concatenate([[0], most[:-1]]))
    place = np.arange(len(own)) - np.maximum.accumulate(np.where(new, np.arange(len(own)), 0))
    keep = np.sort(order[place - np.repeat(skipped, size) < k])
    return ids[keep], x[keep]


def _packer(kind: str, size: int, k_best: int | None):
    def run(batches):
        for batch in batches:
            ids = batch.column(0).to_numpy(zero_copy_only=False)
            vectors = batch.column(1)
            dims = np.diff(vectors.offsets.to_numpy())
            flat = vectors.flatten().to_numpy(zero_copy_only=False).astype(kind)
            first = np.concatenate([[0], np.cumsum(dims)])
            for d in np.unique(dims).tolist():
                at = np.flatnonzero(dims == d)
                for k in range(0, len(at), size):
                    part = at[k : k + size]
                    x = flat[first[part][:, None] + np.arange(d)]
                    own = ids[part]
                    if k_best:
                        own, x = fewest(own, x, k_best)
                    cols = [pa.array([d], pa.int32()), *(pa.array([v], pa.binary()) for v in pack(own, x))]
                    yield pa.RecordBatch.from_arrays(cols, [c.split()[0] for c in PACKED.split(", ")])

    return run


class Block:
    """A packed block's arrays."""

    def __init__(self, row: dict, side: str, kind: str):
        d = row["dim"]
        get = lambda name, t: np.frombuffer(row[f"{side}_{name}"], t)
        self.ids, self.codes = get("ids", np.int64), get("codes", np.int8).reshape(-1, d).astype(np.float32)
        self.scale, self.norm, self.coded, self.lost = (get(n, np.float64) for n in ("scale", "norm", "coded_norm", "lost"))
        self.x = get("vectors", kind).reshape(-1, d)


class Heaps:
    """The k best of each query of one block so far, as rows sorted by query."""

    def __init__(self, n: int, k: int):
        self.n, self.k = n, k
        self.q, self.score, self.id = np.empty(0, np.int64), np.empty(0), np.empty(0, np.int64)
        self.kth = np.full(n, -np.inf)

    def push(self, q: np.ndarray, score: np.ndarray, ids: np.ndarray) -> None:
        q, score, ids = np.concatenate([self.q, q]), np.concatenate([self.score, score]), np.concatenate([self.id, ids])
        order = np.lexsort((ids, -score, q))
        q, score, ids = q[order], score[order], ids[order]
        place = np.arange(len(q)) - np.searchsorted(q, q)
        keep = place < self.k
        self.q, self.score, self.id = q[keep], score[keep], ids[keep]
        last = place[keep] == self.k - 1
        self.kth[self.q[last]] = self.score[last]


@np.errstate(over="ignore", invalid="ignore")
def tile(a: Block, lo: int, hi: int, b: Block, heaps: Heaps) -> None:
    """Queries lo..hi of block a against block b."""
    dim = a.x.shape[1]
    code = sum((a.codes[lo:hi, d : d + EXACT] @ b.codes[:, d : d + EXACT].T).astype(np.float64) for d in range(0, dim, EXACT)) * a.scale[lo:hi, None] * b.scale
    slack = (a.coded[lo:hi, None] * b.lost + a.lost[lo:hi, None] * b.norm) * (1 + 1e-9) + (1e-12 + dim * 2.0**-52) * a.norm[lo:hi, None] * b.norm
    own = a.ids[lo:hi, None] == b.ids
    low = np.where(own | np.isnan(code - slack), -np.inf, code - slack)  # bounds of very large values may overflow; they then drop nothing
    floor = heaps.kth[lo:hi]
    if low.shape[1] >= heaps.k:
        floor = np.maximum(floor, np.partition(low, low.shape[1] - heaps.k, axis=1)[:, low.shape[1] - heaps.k])
    i, j = np.nonzero(~(code + slack < floor[:, None]) & ~own)
    score = np.zeros(len(i))
    for d in range(dim):
        score += a.x[lo + i, d].astype(np.float64) * b.x[j, d].astype(np.float64)
    heaps.push(lo + i, score, b.ids[j])


def _search(kind: str, k: int):
    def run(batches):
        now, a, heaps = None, None, None

        def done():
            return pa.RecordBatch.from_arrays([pa.array(a.ids[heaps.q]), pa.array(heaps.id), pa.array(heaps.score)], ["query_id", "vec_id", "score"])

        for batch in batches:
            for r in range(batch.num_rows):
                row = {n: batch.column(c)[r].as_py() for c, n in enumerate(batch.schema.names) if n[:2] != "q_" or batch.column(0)[r].as_py() != now}
                if row["block"] != now:
                    if heaps:
                        yield done()
                    now, a = row["block"], Block(row, "q", kind)
                    heaps = Heaps(len(a.ids), k)
                b = Block(row, "c", kind)
                for lo in range(0, len(a.ids), SUB):
                    tile(a, lo, min(lo + SUB, len(a.ids)), b, heaps)
        if heaps:
            yield done()

    return run


def nearest(df: DataFrame, k: int = K, every: int = EVERY) -> DataFrame:
    """query_id, rank, vec_id, score of the k nearest by inner product, for ids divisible by ``every``."""
    spark = df.sparkSession
    kind = "float32" if "float" in df.schema["embedding"].dataType.simpleString() else "float64"
    rows = usable(df)
    asks = stored(rows.where(F.col("vec_id") % every == 0).dropDuplicates(["vec_id", "embedding"]), "queries")
    n_blocks = max(1, math.ceil(asks.count() / QUERY_BLOCK))
    packed = asks.repartition(n_blocks).mapInArrow(_packer(kind, QUERY_BLOCK, None), PACKED)
    a = stored(packed.select(F.monotonically_increasing_id().alias("block"), F.col("dim").alias("q_dim"), *(F.col(c.split()[0]).alias("q_" + c.split()[0]) for c in PACKED.split(", ")[1:])), "query-blocks")
    names = [r[0] for r in a.select("block").collect()]
    if not names:
        return spark.createDataFrame([], "query_id bigint, rank int, vec_id bigint, score double")
    deals = math.ceil(TASKS / len(names))
    b = rows.mapInArrow(_packer(kind, BLOCK, k), PACKED)
    b = b.select("dim", F.pmod(F.xxhash64("ids"), F.lit(deals)).alias("deal"), *(F.col(c.split()[0]).alias("c_" + c.split()[0]) for c in PACKED.split(", ")[1:]))
    b = b.withColumn("block", F.explode(F.array(*(F.lit(n) for n in names))))
    a = a.withColumn("deal", F.explode(F.sequence(F.lit(0).cast("bigint"), F.lit(deals - 1).cast("bigint"))))
    met = b.hint("shuffle_merge").join(a, ["block", "deal"]).where("dim = q_dim")
    found = met.select("block", "dim", *[c for c in met.columns if c[:2] in ("q_", "c_")]).mapInArrow(_search(kind, k), "query_id bigint, vec_id bigint, score double")
    place = Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")
    ranked = found.select("query_id", F.row_number().over(place).alias("rank"), "vec_id", "score")
    return ranked.where(F.col("rank") <= k)


SQL = """
WITH v AS (
  SELECT vec_id, CAST(embedding AS DOUBLE[]) AS e FROM embeddings
  WHERE vec_id IS NOT NULL AND embedding IS NOT NULL AND len(list_filter(embedding, lambda x: x IS NULL OR isnan(x) OR isinf(x))) = 0 AND len(list_filter(embedding, lambda x: x <> 0)) > 0
), pairs AS (
  SELECT q.vec_id AS query_id, c.vec_id, list_reduce(list_transform(range(1, len(q.e) + 1), lambda i: q.e[i] * c.e[i]), lambda x, y: x + y) AS score
  FROM v q JOIN v c ON q.vec_id % 20 = 0 AND q.vec_id <> c.vec_id AND len(q.e) = len(c.e)
), ranked AS (
  SELECT query_id, CAST(row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) AS INTEGER) AS rank, vec_id, score FROM pairs
)
SELECT query_id, rank, vec_id, score FROM ranked WHERE rank <= 20
"""


def op4_neighbours(spark, sf_dir):
    return nearest(spark.read.parquet(f"{sf_dir}/embeddings.parquet"))
