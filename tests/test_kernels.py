"""Every kernel against one search a node, on random graphs, edge cases and the worked example."""

import random

import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from reachwork.operators import kernels as K
from reachwork.sources.fixtures import MINI_FRAMES

CHAIN = [(i, i + 1) for i in range(1, 2000)]
EDGE_CASES = {
    "empty": [], "two_cycle": [(1, 2), (2, 1)], "chain": CHAIN, "star_out": [(0, i) for i in range(1, 500)], "star_in": [(i, 0) for i in range(1, 500)],
    "complete": [(a, b) for a in range(20) for b in range(20) if a != b], "apart": [(1, 2), (3, 4), (4, 3)], "diamond": [(1, 2), (1, 3), (2, 4), (3, 4)],
    "forward": [(1, 2), (2, 3), (1, 3)], "nested": [(1, 2), (2, 3), (3, 2), (3, 1), (3, 4), (4, 5), (5, 4)], "parallel": [(1, 2), (1, 2)], "loop": [(1, 1), (1, 2)],
}


def acyclic(arcs):
    g = K.LocalGraph.build(arcs)
    n = K.number(g)
    return all(n.root[i] == i for i in range(g.n))


def same(arcs, seed=None):
    g = K.LocalGraph.build(arcs, seed=seed)
    want = K.bfs_all(g)
    for name, method in K.METHODS.items():
        if name == "eager_dag" and not acyclic(arcs):
            with pytest.raises(ValueError):
                method(g, c=K.Counters())
            continue
        assert method(g, c=K.Counters()) == want, name


@pytest.mark.parametrize("name", EDGE_CASES)
def test_edge_cases(name):
    same(EDGE_CASES[name])


@settings(max_examples=150, deadline=None)
@given(st.sets(st.tuples(st.integers(0, 11), st.integers(0, 11)), max_size=40), st.integers(0, 10**6))
def test_random_graphs(arcs, seed):
    same([a for a in arcs if a[0] != a[1]], seed)


def test_finish_order_and_roots():
    rng = random.Random(3)
    for _ in range(50):
        arcs = [(a, b) for a, b in ((rng.randrange(15), rng.randrange(15)) for _ in range(30)) if a != b]
        g = K.LocalGraph.build(arcs)
        n = K.number(g, kinds=True)
        closed = K.bfs_all(g)
        for i in range(g.n):
            for j in g.children[i]:
                if n.root[i] != n.root[j]:
                    assert n.finish[j] < n.finish[i]
            assert (n.root[i] == i) or (closed[i] >> n.root[i] & 1 and closed[n.root[i]] >> i & 1)
            assert n.visit[n.root[i]] == min(n.visit[j] for j in range(g.n) if n.root[j] == n.root[i])
        for (i, j), kind in n.kinds.items():
            if kind in ("tree", "forward"):
                assert n.visit[i] < n.visit[j] and n.finish[i] > n.finish[j]
            elif kind == "back":
                assert n.visit[i] > n.visit[j] and n.finish[i] < n.finish[j]
            else:
                assert n.visit[i] > n.visit[j] and n.finish[i] > n.finish[j]
        # a component's nodes hang together in the forest: only its root's parent is outside
        for i in range(g.n):
            if n.root[i] != i:
                assert n.root[n.parent[i]] == n.root[i]


def test_marking_invariant():
    rng = random.Random(4)
    for _ in range(30):
        arcs = [(a, b) for a, b in ((rng.randrange(10), rng.randrange(10)) for _ in range(20)) if a != b]
        g = K.LocalGraph.build(arcs)
        kids = [sum(1 << j for j in c) for c in g.children]

        def holds(i, marked, unmarked, kids=kids):
            for j in K.bits_of(marked[i]):
                assert kids[j] & ~(marked[i] | unmarked[i]) == 0

        K.mark_closure(g, trace=holds)


def test_worked_example():
    g = K.LocalGraph.build(MINI_FRAMES)
    c = K.Counters()
    sets = K.eager_frames(g, c=c)
    assert c.frames_peak == 3 and c.frames_opened == 3 and c.frames_merged == 2
    assert sum(s.bit_count() for s in sets) == 64
    n = K.number(g, kinds=True)
    back = {(g.names[i], g.names[j]) for (i, j), k in n.kinds.items() if k == "back"}
    assert back == {(4, 2), (7, 5), (8, 1)}
    assert [n.visit[g.names.index(x)] for x in range(1, 9)] == list(range(1, 9))


def test_redundancy_relations():
    rng = random.Random(5)
    for k in range(40):
        dag = k % 2
        arcs = [(min(a, b), max(a, b)) if dag else (a, b) for a, b in ((rng.randrange(30), rng.randrange(30)) for _ in range(90)) if a != b]
        g = K.LocalGraph.build(arcs)
        c = {}
        for m in ("two_pass", "two_pass_nomark", "component_deferred", "return_then_root", "eager_frames", "tree_cross", "presorted", "component_deferred_basis"):
            c[m] = K.Counters()
            K.METHODS[m](g, c=c[m])
        assert c["component_deferred"].merges <= c["return_then_root"].merges
        assert c["two_pass"].merges <= c["presorted"].merges
        assert c["component_deferred_basis"].merges <= c["component_deferred"].merges
        if dag:
            c["eager_dag"] = K.Counters()
            K.eager_dag(g, c=c["eager_dag"])
            assert c["eager_dag"].merges == c["tree_cross"].merges == c["eager_frames"].merges


def test_arc_basis_is_least():
    g = K.LocalGraph.build([(1, 2), (2, 3), (1, 3), (3, 4), (1, 4), (4, 3)])
    basis = K.arc_basis(g)
    want = K.bfs_all(g)
    assert K.bfs_all(basis) == want
    for i in range(g.n):
        for j in basis.children[i]:
            cut = [[k for k in ch if (a, k) != (i, j)] for a, ch in enumerate(basis.children)]
            assert K.bfs_all(K.LocalGraph(cut, g.names, None, list(range(g.n)))) != want
