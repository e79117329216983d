"""Queries over whole tables, on small tables that no slice by id touches, against brute force."""

import datetime

import pytest

from reachwork import registry
from reachwork.operators import baselines
from reachwork.sources import fixtures as X
from reachwork.sources.graphs import Graph

ORDERS = [[1, 2, 3], [3, 4], [5, 6, 5], [7, 7], [6, 8], [4, 1], [9, 2]]
USERS = [1, 2, 3, 1, 4, 4, 5, 6, 5, 7]


@pytest.fixture(scope="module")
def tables(spark, tmp_path_factory):
    """Orders 1 to 7 and events 1 to 10: none has an id that 10, 50 or 500 divides, but event 10."""
    d = str(tmp_path_factory.mktemp("whole"))
    put = lambda name, rows, schema: spark.createDataFrame(rows, schema).write.parquet(f"{d}/{name}.parquet")
    lines = [(o, p, p % 3, k, float(p)) for o, ps in enumerate(ORDERS, 1) for k, p in enumerate(ps, 1)]
    put("lineitem", lines, "l_orderkey long, l_partkey long, l_suppkey long, l_linenumber int, l_quantity double")
    put("orders", [(o, o % 4) for o in range(1, 8)], "o_orderkey long, o_custkey long")
    put("customer", [(c, c) for c in range(4)], "c_custkey long, c_nationkey int")
    put("supplier", [(c, c + 2) for c in range(3)], "s_suppkey long, s_nationkey int")
    t0 = datetime.datetime(2024, 1, 1)
    put("events", [(i, u, t0 + datetime.timedelta(hours=5 * i), '{"k": %d}' % (u % 4)) for i, u in enumerate(USERS, 1)], "event_id long, user_id long, ts timestamp, props string")
    return d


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


PART = {(a, b) for o in ORDERS for a, b in zip(o, o[1:]) if a != b}
DAG = {(min(a), max(a)) for a in PART}
USER = {(a, b) for a, b in zip(USERS, USERS[1:]) if a != b}
TRADE = {(p % 3 + 2, o % 4) for o, ps in enumerate(ORDERS, 1) for p in ps if p % 3 + 2 != o % 4}
STREAM = {(u, u % 4) for u in USERS if u != u % 4}


def got(spark, tables, name):
    return sorted(map(tuple, registry.queries()[name](spark, tables).collect()))


@pytest.mark.parametrize("name", "two_pass_parts".split())
def test_parts(spark, tables, name):
    assert got(spark, tables, name) == summary(closed(PART))


@pytest.mark.parametrize("name", "two_pass_inter two_pass_noorder two_pass_nomark eager_dag_parts preordered_closure schedule_late schedule_eager schedule_component schedule_sweep preordered_store planned_closure".split())
def test_parts_dag(spark, tables, name):
    assert got(spark, tables, name) == summary(closed(DAG))


@pytest.mark.parametrize("name", "mark_closure_handoff two_pass_selfmerge eager_frames_handoff return_root_merge tree_cross bfs_all".split())
def test_users(spark, tables, name):
    assert got(spark, tables, name) == sorted(closed(USER))


def test_users_shared(spark, tables):
    assert got(spark, tables, "two_pass_shared") == summary(closed(USER))


def test_pairs(spark, tables):
    for name, arcs in (("semi_naive", USER), ("doubling", USER), ("naive", TRADE), ("two_pass_distributed", TRADE), ("stream_incremental_closure", STREAM)):
        assert got(spark, tables, name) == sorted(closed(arcs)), name
    reach = closed(DAG)
    assert max(r.level for r in registry.queries()["levels"](spark, tables).collect()) == longest(DAG)
    assert {(r.node, r.n_anc) for r in registry.queries()["reverse_closure_counts"](spark, tables).collect()} == {(d, len({s for s, e in reach if e == d})) for _, d in reach}


def longest(arcs):
    kids = {}
    for s, d in arcs:
        kids.setdefault(s, []).append(d)
    depth = lambda x: max((1 + depth(k) for k in kids.get(x, ())), default=0)
    return max(map(depth, kids))


def test_every_order_counts(spark, tables):
    assert X.part_succession(spark, tables).arcs.count() == len(PART)


def test_recursion_goes_on_behind_its_last_level(spark):
    """A customer of 131 orders: pairs up to 130 hops apart; a branch and a rejoin, met at short and long distance."""
    chain = [(i, i + 1) for i in range(1, 131)]
    out = baselines.recursive_sql(Graph(spark.createDataFrame(chain, "src long, dst long")))
    assert out.count() == 131 * 130 // 2 and out.where("dst - src = 130").count() == 1
    arcs = {(1, 2), (2, 3), (3, 4), (4, 5), (1, 4), (5, 6), (6, 7)}
    out = baselines.recursive_sql(Graph(spark.createDataFrame(sorted(arcs), "src long, dst long")), 3)
    assert sorted(map(tuple, out.collect())) == sorted(closed(arcs))


def test_all_suppliers_sources_and_parts(spark, tables):
    reach = closed(DAG)
    seed = {(p % 3, p) for ps in ORDERS for p in ps}
    assert got(spark, tables, "one_sided_suppliers") == sorted(seed | {(k, d) for k, p in seed for s, d in reach if s == p})
    assert got(spark, tables, "udtf_reach") == sorted(closed(TRADE))
