"""Neighbour lists where ids and vectors repeat, and where vectors are long, against brute force."""

import numpy as np
import pytest

from gapline.llm import neighbours


def lists(spark, rows, k):
    got = {}
    for r in neighbours.nearest(spark.createDataFrame(rows, "vec_id bigint, embedding array<float>").coalesce(1), k).orderBy("query_id", "rank").collect():
        got.setdefault(r["query_id"], []).append(r["vec_id"])
    return got


def brute(rows, k):
    score = lambda a, b: float(np.dot(np.array(a, float), np.array(b, float)))
    return {q: [j for _, j in sorted((-score(v, w), j) for j, w in rows if j != q)[:k]] for q, v in rows if q % 20 == 0}


def test_repeated_query_beside_many_equal_vectors(spark):
    rows = [(i, [1.0, 2.0]) for i in (20, 20, *range(21, 61))] + [(i, [0.5, 1.0]) for i in range(61, 99)]
    assert lists(spark, rows, 20) == brute(rows, 20)


@pytest.mark.parametrize("seed", range(30))
def test_kept_rows_hold_every_list(seed):
    rng = np.random.default_rng(seed)
    ids, x = rng.integers(0, 12, 60), rng.integers(1, 3, (60, 1)).astype(np.float32)
    for k in (1, 2, 5):
        kept, vectors = neighbours.fewest(ids, x, k)
        for q in range(13):
            for v in (1, 2):
                best = lambda i, y: sorted(i[(y[:, 0] == v) & (i != q)].tolist())[:k]
                assert best(kept, vectors) == best(ids, x)
        assert len(kept) <= 2 * 2 * k


@pytest.mark.parametrize("dim", [5, 1024, 1025, 5000])
def test_long_vectors_keep_ties(dim):
    rng = np.random.default_rng(dim)
    q = rng.choice([-1.0, 1.0], dim)
    x = np.repeat(q[None], 200, axis=0)
    for row in x:
        row[rng.choice(dim, 2, replace=False)] *= -1
    names = [c.split()[0] for c in neighbours.PACKED.split(", ")[1:]]

    def block(ids, vectors):
        packed = neighbours.pack(np.array(ids), vectors.astype(np.float32))
        return neighbours.Block({"dim": dim} | {f"c_{n}": v for n, v in zip(names, packed, strict=True)}, "c", "float32")

    heaps = neighbours.Heaps(1, 20)
    for first in (100, 0):
        neighbours.tile(block([1000], q[None]), 0, 1, block(range(first, first + 100), x[first : first + 100]), heaps)
    assert heaps.id.tolist() == list(range(20))


def test_mixed_lengths_clashing_columns_and_extreme_values(spark):
    rng = np.random.default_rng(9)
    rows = [(i, [float(x) for x in rng.normal(0, 1, (3, 7)[i % 2])]) for i in range(70)]
    rows += [(80, [1e200, -1e200, 3.0]), (81, [1e200, 1e199, 1.0]), (82, [5e-324, 0.0, 0.0]), (100, [5e-324, 1e-320, 0.0]), (40, rows[40][1]), (3, rows[3][1])]
    df = spark.createDataFrame([(*r, 1, 2, "x") for r in rows], "vec_id bigint, embedding array<double>, block bigint, dim int, score string").repartition(3)
    got = {}
    for r in neighbours.nearest(df, 6).orderBy("query_id", "rank").collect():
        got.setdefault(r["query_id"], []).append((r["vec_id"], r["score"]))
    for q, v in {r[0]: r[1] for r in rows if r[0] % 20 == 0}.items():
        want = []
        for j, w in rows:
            if j != q and len(w) == len(v):
                score = 0.0
                for x, y in zip(v, w):
                    score += x * y
                want.append((-score, j))
        assert got[q] == [(j, -s) for s, j in sorted(want)[:6]], q
