"""Top-k against all products."""

import math

import numpy as np
import pytest
from pyspark.sql import functions as F

from reachwork.llm import kdtree_topk as T


def brute(rows, k=10):
    good = {}
    for i, v in rows:
        if i is None or v is None or any(x is None or not math.isfinite(x) for x in v):
            continue
        good[i] = [math.floor(1024 * float(np.float32(x))) for x in v]
    out = set()
    for q in good:
        if q % 100 == 0:
            best = sorted((-sum(a * b for a, b in zip(good[q], v)), i) for i, v in good.items() if i != q)[:k]
            out |= {(q, r + 1, i, -s) for r, (s, i) in enumerate(best)}
    return out


def run(spark, rows, **options):
    df = spark.createDataFrame(rows, "vec_id long, embedding array<float>")
    return {tuple(r) for r in T.top_k(df, F.col("vec_id") % 100 == 0, **options).collect()}


@pytest.mark.parametrize("shape", ["normal", "clustered", "ties", "positive"])
def test_exact(spark, shape):
    rng = np.random.default_rng(3)
    n, d = 1500, 8
    v = rng.normal(size=(n, d))
    if shape == "clustered":
        v = rng.normal(size=(10, d))[rng.integers(0, 10, n)] + 0.01 * v
    if shape == "ties":
        v = rng.integers(-1, 2, (n, d)) / 2
    if shape == "positive":
        v = np.abs(v)
    rows = [(i, [float(np.float32(x)) for x in r]) for i, r in enumerate(v)]
    assert run(spark, rows, shard_rows=300, query_rows=4) == brute(rows)


def test_edges(spark):
    assert run(spark, []) == set()
    rows = [(0, [1.0, 2.0]), (1, [float("nan"), 1.0]), (2, None), (3, [None, 1.0]), (4, [float("inf"), 0.0]), (5, [0.5, 0.5]), (None, [1.0, 1.0]), (100, [-1.0, 0.0]), (100, [-1.0, 0.0])]
    assert run(spark, rows) == brute([r for k, r in enumerate(rows) if k < 8])


def test_pruning_happens():
    rng = np.random.default_rng(1)
    rows = (rng.normal(size=(8, 4))[rng.integers(0, 8, 4000)] * 1000 + rng.normal(size=(4000, 4)) * 5).round()
    t = T.Tree.build(np.arange(4000), rows.astype(np.int64), 64).numbers(np.float64)
    q = rows[7]
    opened = []

    class Seen(list):
        def __getitem__(self, k):
            opened.append(k)
            return list.__getitem__(self, k)

    t.span = Seen(t.span)
    best = []
    t.search(7, q, t.bounds(q[None])[0], best, 10, -np.inf)
    want = sorted(((float(s), -i) for i, s in enumerate(rows @ q) if i != 7), reverse=True)[:10]
    assert sorted(best, reverse=True) == want
    assert len(opened) < len(t.span) / 4


def test_lengths_and_large_components(spark):
    rows = [(i, [float(i % 7), 1.0]) for i in range(0, 400, 4)] + [(i, [1.0, float(i % 5), 2.0]) for i in range(1, 400, 4)] + [(900, [3.0, 1.0, 1.0]), (1000, [])]
    pairs = {tuple(r) for r in T.top_k(spark.createDataFrame(rows, "vec_id long, embedding array<double>"), F.col("vec_id") % 100 == 0, query_rows=2).collect()}
    two, three = [r for r in rows if len(r[1]) == 2], [r for r in rows if len(r[1]) == 3]
    assert pairs == brute(two) | brute(three)
    # sums beyond 2**53 are exact too
    rng = np.random.default_rng(5)
    big = [(i, [float(np.float32(x)) for x in rng.normal(size=3) * 2.0**18]) for i in range(300)]
    assert run(spark, big, shard_rows=64) == brute(big)
    near = [(0, [2.0**17, 1.0])] + [(i, [2.0**17, i / 1024]) for i in range(1, 30)]
    got = {tuple(r) for r in T.top_k(spark.createDataFrame(near, "vec_id long, embedding array<double>"), F.col("vec_id") == 0).collect()}
    assert [r[2] for r in sorted(got, key=lambda r: r[1])] == list(range(29, 19, -1))
    with pytest.raises(Exception, match="too large"):
        T.top_k(spark.createDataFrame([(0, [1e300])], "vec_id long, embedding array<double>"), F.col("vec_id") == 0)
