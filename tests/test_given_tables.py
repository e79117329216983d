"""Queries that once made their data up: their jobs read given tables."""

from reachwork import registry
from reachwork.functions import algebra as A
from reachwork.plans import experiments
from reachwork.plans.experiments import Cell
from reachwork.sources.fixtures import RandomSpec

SF = "/root/testdata/sf0.001"


def test_cost_graphs_are_drawn_from_parts(spark):
    specs = [(b, cyclic, loc, 60, seed) for b in (1, 3) for cyclic, loc in ((False, None), (False, "deep"), (True, None), (False, "tree")) for seed in (42, 43)]
    parts = spark.range(0, 100).selectExpr("id + 1 AS i")
    got = {}
    for r in experiments.graph_arcs(specs, parts).collect():
        got.setdefault(r.graph, []).append((r.src, r.dst, r.label))
    for k, (b, cyclic, loc, n, seed) in enumerate(specs):
        want = experiments.local_arcs(n, RandomSpec(b, cyclic, n, loc, seed, labels=True))
        assert [x[:2] for x in sorted(got[k])] == [x[:2] for x in sorted(want)]
        assert all(x[2] == 1 + (x[0] * 7919 + x[1] * 104729) % 10 for x in got[k])
    # parts that are not there have no arcs
    cells = [Cell("two_pass", 2, n=60)]
    arcs = lambda parts: experiments.run_cells(spark, cells, parts).first()["arcs"]
    assert arcs(parts.where("i <= 30")) < arcs(parts)


def test_plans_scan_the_tables(spark):
    scanned = {"algebra_conditions": "lineitem", "arc_kind_counts": "orders", "bom_mini": "lineitem", "cost_acyclic_point": "part", "cost_fraction_sweep": "part"}
    for name, table in scanned.items():
        assert f"{table}.parquet" in " ".join(registry.queries()[name](spark, SF).inputFiles()), name


def test_laws_are_checked_on_the_labels_of_a_table(spark):
    odd = A.custom("odd", lambda a, b: a + b, lambda a, b: a if a == 7 else min(a, b), 0, A.INF, (0, 1), absorptive=True, idempotent=True, choice=True)
    holds = lambda values: {r.condition: r.holds for r in A.condition_table(spark, [odd], spark.createDataFrame([(v,) for v in values], "label long")).collect()}
    assert holds([1, 2])["agg_commutative"] == 1 and holds([])["agg_commutative"] == 1
    assert holds([1, 7])["agg_commutative"] == 0
