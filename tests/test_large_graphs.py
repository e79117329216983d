"""Queries whose whole job must stay within one task's memory, on inputs that make them split it."""

import pytest
from pyspark.sql import functions as F

from reachwork.operators import closure, ranged, relational, structure
from reachwork.sources.graphs import Graph

CHAIN = [(1, 2), (2, 3), (2, 4), (3, 4), (4, 2), (5, 1), (6, 1)]


def frame(spark, arcs):
    return spark.createDataFrame(sorted(arcs), "src long, dst long")


def test_hinted_joins_broadcast_in_slices(spark):
    """Counts by middle nodes, a broadcast of one row about a slice; no plan broadcasts the arcs."""
    want = sum(1 for a in CHAIN for b in CHAIN if a[1] == b[0])
    out = relational.hinted_counts(frame(spark, CHAIN), slice_rows=1)
    assert sorted(map(tuple, out.collect())) == [(h, want) for h in ("broadcast", "merge", "shuffle_hash")]
    assert sorted(map(tuple, relational.hinted_counts(frame(spark, [])).collect())) == [(h, 0) for h in ("broadcast", "merge", "shuffle_hash")]


def small_limits(monkeypatch):
    """Tasks that hold a few nodes only, so that small graphs take the ways of large ones."""
    monkeypatch.setattr(ranged, "PIECE_ARCS", 12)
    monkeypatch.setattr(ranged, "PIECE_NODES", 8)
    monkeypatch.setattr(ranged, "ARRAY_ARCS", 1_000)
    monkeypatch.setattr(closure, "_narrow", lambda dag: False)
    monkeypatch.setattr(ranged.pieces, "__defaults__", (12, 8, 4))


RINGS = {(10 * k + i, 10 * k + (i + 1) % (2 + k % 5)) for k in range(9) for i in range(2 + k % 5)}
LARGE = {(200 + i, 200 + (i * 7 + 3) % 40) for i in range(40)} | {(200 + i, 200 + (i * 5 + 1) % 60) for i in range(60)}
MIXED = sorted(a for a in RINGS | LARGE | {(1000, 1001), (1001, 1002), (1000, 1002)} if a[0] != a[1])


def closed(arcs):
    out = set(arcs)
    while new := {(a, d) for a, b in out for c, d in arcs if b == c} - out:
        out |= new
    return out


def summary(pairs):
    by = {}
    for s, d in pairs:
        by.setdefault(s, []).append(d)
    return sorted((s, len(v), sum(v), max(v)) for s, v in by.items())


@pytest.mark.parametrize("method", ["two_pass", "eager_frames", "component_deferred", "return_then_root", "bfs_all"])
def test_kernels_by_pieces_and_ranges(spark, monkeypatch, method):
    small_limits(monkeypatch)
    monkeypatch.setattr(structure, "small", lambda g, limit=0: g.arcs.count() <= max(limit, 1_000))
    g = Graph(frame(spark, MIXED))
    want = closed(MIXED)
    cut = ranged.pieces(g.arcs)
    assert cut.where("piece IS NULL").count() and cut.select("piece").distinct().count() > 3
    assert sorted(map(tuple, closure.by_kernel(g, method, "summary").collect())) == summary(want)
    assert sorted(map(tuple, closure.by_kernel(g, method, "pairs").collect())) == sorted(want)
    assert closure.by_kernel(g, method, "size").first()[0] == len(want)
    seeds = g.arcs.withColumn("k", F.lit(1)).unionByName(frame(spark, CHAIN).withColumn("k", F.lit(2)))
    assert sorted(map(tuple, closure.by_kernel(Graph(seeds), method, "size", by="k").collect())) == [(1, len(want)), (2, len(closed(CHAIN)))]


def test_ranges_of_targets_add_up(spark):
    g = Graph(frame(spark, MIXED))
    comp = structure.components(g)
    dag = structure.condense(g, comp)
    want = summary(closed(MIXED))
    for most in (1, 1 << 20):
        per_root = ranged.totals(dag.arcs, comp, most, tasks=3)
        out = comp.join(per_root, "root").select("node", "n_desc", "sum_dst", "max_dst")
        assert sorted(map(tuple, out.collect())) == want


def test_components_and_levels_by_pieces(spark, monkeypatch):
    g = Graph(frame(spark, MIXED))
    want = sorted(map(tuple, structure.components(g, "color").collect()))
    assert sorted(map(tuple, structure.components(g, "kernel").collect())) == want
    assert sorted(map(tuple, structure.components(g, limit=20).collect())) == want
    dag = structure.condense(g, structure.components(g))
    rows = sorted(map(tuple, structure.levels(dag, "rounds").collect()))
    assert sorted(map(tuple, structure.levels(dag, limit=4).collect())) == rows
    monkeypatch.setattr(ranged.pieces, "__defaults__", (30, 8, 4))
    monkeypatch.setattr(structure, "small", lambda g, limit=0: False)
    roots = structure.component_roots(Graph(frame(spark, sorted(RINGS))))
    assert sorted(map(tuple, roots.collect())) == sorted((n, n // 10 * 10) for n in {x for a in RINGS for x in a})


def test_pairs_of_a_large_component_are_dealt(spark, monkeypatch):
    monkeypatch.setattr(closure, "_LARGE", 2)
    assert sorted(map(tuple, closure.two_pass(Graph(frame(spark, MIXED))).pairs().collect())) == sorted(closed(MIXED))


def test_arc_basis_by_pieces(spark, monkeypatch):
    dag = sorted({(min(a), max(a)) for a in MIXED} | {(200, 205), (201, 230), (1002, 1003), (1000, 1003)})
    reach = closed(dag)
    want = sorted(a for a in dag if not any(x == a[0] and (y, a[1]) in reach for x, y in dag))
    for limits in ((800_000, 32_768, 8_192), (20, 12, 6)):
        monkeypatch.setattr(ranged.pieces, "__defaults__", limits)
        assert sorted(map(tuple, structure.arc_basis_by_pieces(Graph(frame(spark, dag))).collect())) == want
