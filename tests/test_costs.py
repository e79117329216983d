"""The page model on traces worked out by hand, and the shapes that the experiments report."""

from statistics import mean

import pytest

from reachwork.plans import pagesim as S
from reachwork.plans.experiments import Cell, run_cell

SEEDS = (42, 43, 44)


def io(method, seeds=SEEDS, **cell):
    return mean(min(run_cell(Cell(method, seed=s, policy=p, **cell))["io"] for p in ("lru", "pending")) for s in seeds)


def test_layout():
    assert S.Layout(15).blocks == 30 and S.Layout(5).blocks == 72


def test_small_pool_is_refused():
    with pytest.raises(ValueError):
        S.PageStore(9)
    with pytest.warns(UserWarning):
        S.PageStore(10, longest=2000)


def test_lru_trace():
    s = S.PageStore(10, S.Layout(15))
    for node in range(10):  # a page each: 450 entries fill one
        s.create(node, 450)
    assert (s.reads, s.writes) == (0, 2)  # eight fit; the two oldest went out dirty
    s.touch(9)
    assert s.reads == 0
    s.touch(0)  # comes back, the oldest of the rest goes out
    assert (s.reads, s.writes) == (1, 3)
    s.touch(0)
    assert s.reads == 1


def test_least_pending_keeps_wanted_lists():
    degree = {n: 100 for n in range(10)} | {3: 1}
    s = S.PageStore(10, S.Layout(15), S.LeastPending(1.0), degree)
    for node in range(9):
        s.create(node, 450)
    assert 3 not in s.pool and 0 in s.pool


def test_full_page_splits():
    s = S.PageStore(10, S.Layout(15))
    for node in range(30):
        s.create(node, 15)
    s.append(0, 1)
    assert s.splits == 1 and len(s.pages) == 2
    assert sum(p.used for p in s.pages) == 31


def test_both_orders_win_on_acyclic_graphs():
    at = {m: io(m, children=5) for m in ("two_pass", "two_pass_inter", "two_pass_none", "eager_frames", "component_deferred")}
    assert at["two_pass"] < at["two_pass_inter"] < at["two_pass_none"]
    assert 1.05 < at["two_pass_inter"] / at["two_pass"] < 1.25
    rest = [at[m] for m in ("two_pass_none", "eager_frames", "component_deferred")]
    assert max(rest) < 2 * min(rest) and min(rest) > 1.25 * at["two_pass"]


def test_two_pass_wins_on_cyclic_graphs_and_gains_from_memory():
    small = {m: io(m, children=5, cyclic=True, pool=10) for m in ("two_pass", "two_pass_none", "eager_frames", "component_deferred")}
    large = {m: io(m, children=5, cyclic=True, pool=50) for m in small}
    assert min(small, key=small.get) == "two_pass" and min(large, key=large.get) == "two_pass"
    assert small["two_pass"] / large["two_pass"] > small["eager_frames"] / large["eager_frames"]
    assert all(large[m] > 4 * large["two_pass"] for m in large if m != "two_pass")
    assert sorted(small, key=small.get) == ["two_pass", "eager_frames", "component_deferred", "two_pass_none"]  # the published order


def test_more_memory_never_costs_more():
    for m in ("two_pass", "eager_frames"):
        a = [io(m, children=5, pool=p) for p in (10, 20, 50)]
        assert a[0] >= a[1] >= a[2]


def test_cyclic_cost_peaks_at_two_children():
    a = [io("two_pass_none", children=b, cyclic=True, pool=10) for b in (1, 2, 3, 4, 5)]
    assert max(a) == a[1]


def test_census_falls():
    c = [run_cell(Cell("two_pass", b, True))["components"] for b in (1, 2, 3, 4, 5)]
    assert c == sorted(c, reverse=True) and c[0] > 1800 and c[4] < 60


def test_path_labels_cost_more():
    assert 1.2 < io("choice", children=5, n=1000) / io("two_pass", children=5, n=1000) < 4


def test_path_cost_grows_with_children_on_cycles():
    a = [mean(run_cell(Cell("choice", b, True, n=200, pool=10, seed=s))["expansions"] for s in SEEDS) for b in (1, 2, 3, 4, 5)]
    assert a == sorted(a)


def test_generator_shape():
    r = run_cell(Cell("two_pass", 5))
    assert r["arcs"] == 9934 and r["closure"] == 679969
    assert run_cell(Cell("two_pass", 5, True))["closure"] == 3966000


def test_vectors_are_rebuilt_more_in_deep_graphs():
    """A list that comes back needs its vector again: longer lists, longer away."""
    shallow, deep = (run_cell(Cell("two_pass", 5, locality=x)) for x in (None, "deep"))
    assert deep["vector_entries"] > shallow["vector_entries"] > 0 and deep["vector_rebuilds"] > 0
    small, large = (run_cell(Cell("two_pass", 5, pool=p))["vector_rebuilds"] for p in (10, 50))
    assert small > large


def test_trees():
    r = run_cell(Cell("two_pass", 3, locality="tree", n=1093, pool=10))
    assert r["arcs"] == 1092 and r["components"] == 1093 and r["closure"] == sum(k * 3**k for k in range(1, 7))
