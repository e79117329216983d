"""Graphs that are one large piece: closures and bases by ranges of targets, never as lists of pairs."""

import random

import numpy as np
import pytest

from reachwork.operators import baselines, blocks, closure, ranged, structure
from reachwork.plans.loop import RoundStats
from reachwork.sources.graphs import Graph


def never(*_, **__):
    raise AssertionError("pairs or bitmap rows of all nodes are listed")


def drawn(n, m, seed=5, gap=1):
    rng = random.Random(seed)
    pairs = [(rng.randrange(n), rng.randrange(n)) for _ in range(m)]
    return sorted({(min(a) * gap, max(a) * gap) for a in pairs if a[0] != a[1]})


def reach(arcs):
    kids, out = {}, {}
    for a, b in arcs:
        kids.setdefault(a, []).append(b)
    for a in sorted({x for e in arcs for x in e}, reverse=True):
        out[a] = set(kids.get(a, ())).union(*(out[b] for b in kids.get(a, ())))
    return kids, out


def rows(df):
    return sorted(map(tuple, df.collect()))


def frame(spark, arcs):
    return Graph(spark.createDataFrame(arcs, "src long, dst long"))


GRAPHS = [drawn(200, 900, gap=7), drawn(300, 320), [(k, k + 1) for k in range(150)], drawn(80, 3000)]


@pytest.mark.parametrize("arcs", GRAPHS, ids=range(len(GRAPHS)))
def test_basis_of_a_large_piece(spark, monkeypatch, arcs):
    """a piece beyond one kernel took an anti join with all closure pairs."""
    monkeypatch.setattr(ranged.pieces, "__defaults__", (12, 8, 4))
    monkeypatch.setattr(structure, "arc_basis", never)
    kids, to = reach(arcs)
    want = sorted((a, b) for a, bs in kids.items() for b in bs if not any(b in to[c] for c in bs))
    assert rows(structure.arc_basis_by_pieces(frame(spark, arcs))) == want


def test_rows_are_narrowed_until_they_fit():
    """Ranges of one graph in any width: bits in rows, nodes with all targets, levels above them."""
    arcs = drawn(400, 2500)
    src, dst = np.array(arcs).T
    level = ranged.heights(src, dst, 400)
    order = np.argsort(level, kind="stable")
    place = np.argsort(order)
    low = np.flatnonzero(np.concatenate(([True], np.diff(level[order]) > 0, [True])))
    kids, at = ranged._lists(np.sort(place[src] << 32 | place[dst]), 400)
    _, to = reach(arcs)
    size, total = np.arange(400) % 3 + 1, order * 5 - 900
    for most in (1, 3_000, 1 << 20):
        g, n, s = ranged.Sweep(kids, at, low), np.zeros(400, np.int64), np.zeros(400, np.int64)
        for a, b in ((0, 130), (130, 400)):
            g.add(a, b, most, size, total, n, s)
        for i in range(400):
            js = place[sorted(to.get(i, ()))] if to.get(i) else []
            assert (n[place[i]], s[place[i]]) == (sum(size[j] for j in js), sum(total[j] for j in js))


@pytest.mark.parametrize("method", ["two_pass_inter"])
def test_large_piece_with_rising_ids(spark, monkeypatch, method):
    """F5, F6, F7, F8, F10: such a piece was trimmed round by round, and its sets written as bitmap rows."""
    monkeypatch.setattr(ranged.pieces, "__defaults__", (12, 8, 4))
    monkeypatch.setattr(ranged, "PIECE_NODES", 8)
    monkeypatch.setattr(ranged, "ARRAY_ARCS", 100)
    monkeypatch.setattr(structure, "components", never)
    monkeypatch.setattr(closure, "_pull", never)
    arcs = GRAPHS[0]
    _, to = reach(arcs)
    got = rows(closure.by_kernel(frame(spark, arcs), method, "summary"))
    assert got == sorted((a, len(x), sum(x), max(x)) for a, x in to.items() if x)


def test_doubling_joins_sets_of_components(spark, monkeypatch):
    """beyond the products a bitmap row was moved for each pair of nodes of a component."""
    monkeypatch.setattr(blocks, "SETS_BYTES", 1)
    ring = [(k, (k + 1) % 60) for k in range(60)] + [(59, 100), (100, 101), (102, 0)]
    stats = RoundStats()
    got = rows(baselines.doubling(frame(spark, ring), stats, "bitmap"))
    inside = [(a, b) for a in range(60) for b in [*range(60), 100, 101]]
    assert got == sorted([*inside, (100, 101), *((102, b) for b in [*range(60), 100, 101])])
    assert sum(stats.rows) == 6
