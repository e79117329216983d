"""Closures by blocks of sources: arrays in every task instead of joins and rounds over all rows."""

import random

import numpy as np
import pytest

from reachwork.functions import algebra as A
from reachwork.operators import baselines, blocks, paths, ranged, structure
from reachwork.plans import experiments
from reachwork.plans.loop import RoundStats
from reachwork.sources.fixtures import RandomSpec
from reachwork.sources.graphs import Graph


def drawn(n, m, seed=3, gap=1, acyclic=False):
    rng = random.Random(seed)
    arcs = {(rng.randrange(n), rng.randrange(n)) for _ in range(m)}
    return sorted({(min(a) * gap, max(a) * gap) if acyclic else (a[0] * gap, a[1] * gap) for a in arcs if a[0] != a[1]})


def closed(arcs):
    kids, out = {}, set()
    for a, b in arcs:
        kids.setdefault(a, set()).add(b)
    for a in kids:
        new = set(kids[a])
        while new:
            out |= {(a, b) for b in new}
            new = {c for b in new for c in kids.get(b, ()) if (a, c) not in out}
    return sorted(out)


def frame(spark, arcs, schema="src long, dst long"):
    return Graph(spark.createDataFrame(arcs, schema))


def never(*_, **__):
    raise AssertionError("rows are joined round by round")


def rows(df):
    return sorted(map(tuple, df.collect()))


def test_product_is_the_union_of_the_members_rows():
    rng = np.random.default_rng(1)
    for n, share in ((300, 0.5), (300, 0.002), (5, 0.5)):
        a = rng.random((n, n)) < share
        b = rng.random((n, n)) < share
        pack = lambda m: np.packbits(np.pad(m, ((0, 0), (0, -n % 64))), axis=1, bitorder="little")
        got = blocks.product(pack(a), pack(b).view(np.uint64))
        want = (a.astype(int) @ b.astype(int)) > 0
        assert (np.unpackbits(got.view(np.uint8), axis=1, bitorder="little")[:, :n] == want).all()


def test_doubling_by_products(spark, monkeypatch):
    """Sets are never joined as rows: each round they once were, a bitmap for each pair (F22)."""
    monkeypatch.setattr(baselines, "union_bitmaps", never)
    for arcs in (drawn(90, 120, gap=70_001), drawn(40, 400), [(k, k + 1) for k in range(20)], [(-5, 3), (3, -5)]):
        stats = RoundStats()
        assert rows(baselines.doubling(frame(spark, arcs), stats, "bitmap")) == closed(arcs)
        assert sum(stats.rows) == len(closed(arcs)) and stats.rows[0] == len(arcs) and stats.rows[-1] == 0
    assert stats.rows == [2, 2, 0]
    assert rows(baselines.doubling(frame(spark, []), form="bitmap")) == []


def test_doubling_beyond_the_products(spark, monkeypatch):
    monkeypatch.setattr(blocks, "SETS_BYTES", 1)
    arcs = drawn(60, 90)
    assert rows(baselines.doubling(frame(spark, arcs), form="bitmap")) == closed(arcs)


def test_rounds_of_levels_are_not_as_many_as_levels(spark, monkeypatch):
    """300 levels in a few rounds (F24), whatever arcs a task holds; joins beyond give the same."""
    chain = [(k * 50_000, (k + 1) * 50_000) for k in range(300)]
    assert rows(structure.levels(frame(spark, chain), "rounds", max_rounds=12)) == [(k * 50_000, 300 - k) for k in range(301)]
    dag = drawn(60, 150, acyclic=True)
    want = rows(structure.levels(frame(spark, dag), "kernel"))
    monkeypatch.setattr(blocks, "STEP_ARCS", 20)
    assert rows(structure.levels(frame(spark, dag), "rounds")) == want
    assert rows(structure.levels(frame(spark, []), "rounds")) == []
    with pytest.raises(Exception, match="cycle"):
        structure.levels(frame(spark, [(k, k + 1) for k in range(40)] + [(40, 0)]), "rounds").collect()
    monkeypatch.setattr(blocks, "LEVEL_NODES", 9)
    assert rows(structure.levels(frame(spark, dag), "rounds")) == want


def least_of_components(arcs):
    pairs = set(closed(arcs))
    nodes = {x for a in arcs for x in a}
    return sorted((x, min([x] + [b for a, b in pairs if a == x and (b, x) in pairs])) for x in nodes)


def test_colors_over_arrays(spark, monkeypatch):
    """No rounds of joins where a task holds the arcs (F20): long tails, long rings, rings in a row."""
    long = [(k, k + 1) for k in range(400)] + [(400, 300)]
    row = [x for k in range(0, 24, 2) for x in ((k, k + 1), (k + 1, k), (k + 1, k + 2))]
    graphs = [long, row, [(-a, -b) for a, b in row], drawn(60, 75), drawn(50, 160, seed=8)]
    for arcs in graphs:
        names, src, dst = ranged.dense(*np.array(arcs).T)
        for most in (256, 2, 0):
            root = names[ranged.colored(src, dst, len(names), most)]
            assert list(zip(names.tolist(), root.tolist())) == least_of_components(arcs)
    monkeypatch.setattr(structure, "_color_components", never)
    g = Graph(frame(spark, long).arcs, spark.createDataFrame([(999,)], "node long"))
    assert rows(structure.components(g, "color")) == [*least_of_components(long), (999, 999)]
    # pieces
    arcs = sorted({(a + 1000 * k, b + 1000 * k) for k in range(4) for a, b in drawn(12, 20, seed=k)})
    assert rows(structure.components(frame(spark, arcs), "color", limit=40)) == least_of_components(arcs)


def test_colors_by_joins_beyond_a_task(spark):
    arcs = drawn(9, 12)
    assert rows(structure.components(frame(spark, arcs), "color", limit=0)) == least_of_components(arcs)


def test_bounded_paths_without_powers(spark, monkeypatch):
    """Equal labels: a search from each source, no joins (F19).  Other labels: powers, as before."""
    arcs = drawn(40, 110, gap=1_000)
    g = lambda label: frame(spark, [(a, b, label(a, b)) for a, b in arcs], "src long, dst long, label long")
    want = {}
    step = {(a, b): 1 for a, b in arcs}
    for k in (1, 2, 3):
        for p in step:
            want.setdefault(p, k)
        if k > 1:
            monkeypatch.setattr(baselines, "power_path", never)
            assert rows(paths.bounded(g(lambda a, b: 1), A.SHORTEST, k)) == sorted((*p, x) for p, x in want.items())
            assert rows(paths.bounded(g(lambda a, b: 7), A.SHORTEST, k)) == sorted((*p, 7 * x) for p, x in want.items())
            monkeypatch.undo()
        step = {(a, d) for a, b in step for c, d in arcs if b == c}
    # a longer path may be the shorter one
    got = rows(paths.bounded(frame(spark, [(1, 2, 1), (2, 3, 1), (1, 3, 5)], "src long, dst long, label long"), A.SHORTEST, 2))
    assert got == [(1, 2, 1), (1, 3, 2), (2, 3, 1)]
    assert rows(paths.bounded(frame(spark, [(1, 2, -1), (2, 1, -1)], "src long, dst long, label long"), A.SHORTEST, 3))[1] == (1, 2, -3)
    # batches of pairs and sparse fronts
    monkeypatch.setattr(blocks, "BATCH_PAIRS", 3)
    assert rows(blocks.hops(frame(spark, arcs).arcs).select("src", "dst")) == closed(arcs)


def test_comparison_without_joined_pairs(spark, monkeypatch):
    """Semi-naive and doubling without rounds over joined pairs (F21), on graphs of the given ranks."""
    monkeypatch.setattr(baselines, "fixpoint", never)
    ranks = spark.range(0, 40).selectExpr("id + 1 AS i")
    told = lambda parts: {(r.method, r.cyclic): r.closure for r in experiments.graph_against_others(spark, 30, (43,), parts).collect()}
    got = told(ranks)
    for cyclic in (False, True):
        want = len(closed(experiments.local_arcs(30, RandomSpec(5, cyclic, 30, None, 43))))
        assert {n for (_, c), n in got.items() if c == cyclic} == {want}
    assert len(got) == 12
