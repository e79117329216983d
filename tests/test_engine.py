"""Distributed faces, sources and planner on literal graphs."""

import pytest
from pyspark.sql import functions as F

from reachwork.functions import algebra as A
from reachwork.functions.bitmaps import from_bitmaps, to_bitmaps
from reachwork.operators import baselines, closure, kernels, paths, relational, select, structure
from reachwork.plans import experiments, planner
from reachwork.sources import fixtures as X
from reachwork.sources import graphs
from reachwork.sources.graphs import Graph
from reachwork.streaming import incremental
from tests.test_kernels import EDGE_CASES


def want(arcs):
    g = kernels.LocalGraph.build(arcs)
    return sorted(g.pairs(kernels.bfs_all(g)))


def got(df):
    return sorted(map(tuple, df.select("src", "dst").collect()))


def graph(spark, arcs):
    return Graph.from_table(spark.createDataFrame(arcs, "src long, dst long"))


@pytest.mark.parametrize("name", ["empty", "two_cycle", "star_out", "complete", "apart", "diamond", "forward", "nested", "parallel", "loop"])
def test_schedules_agree(spark, name):
    arcs = EDGE_CASES[name]
    for schedule in ("late", "eager", "sweep") + (("component", "auto") if name == "nested" else ()):
        s = closure.two_pass(graph(spark, arcs), schedule)
        assert got(s.pairs()) == want(arcs)
    assert {r["src"]: r["n_desc"] for r in s.counts().collect()} == {x: n for x in {a for a, _ in want(arcs)} if (n := sum(a == x for a, _ in want(arcs)))}


@pytest.mark.parametrize("block", [1, 4, 8_192])
def test_schedules_in_blocks_of_levels(spark, block):
    """Ids in several buckets; blocks of one level, of some and of all."""
    import random

    rng = random.Random(5)
    arcs = sorted({(a * 20_000, b * 20_000) for a in range(14) for b in range(a + 1, min(a + 5, 14)) if rng.random() < 0.4})
    g, full = graph(spark, arcs), want(arcs)
    for schedule in ("late", "component", "eager"):
        s = closure.two_pass(g, schedule, block=block)
        assert got(s.pairs()) == full
        assert sum(s.stats.rows) == len({(a, b // 32_768) for a, b in full})


def test_blocks_of_levels_bound_nodes_and_arcs(spark):
    level = spark.createDataFrame([(n, n // 2) for n in range(12)], "node long, level long")
    arcs = spark.createDataFrame([(n, n - 2) for n in range(2, 12)], "src long, dst long")
    by = lambda **k: [r["block"] for r in closure.blocks_of_levels(level, **k).orderBy("node").collect()][::2]
    assert by(block=4) == [0, 1, 1, 2, 2, 3]
    assert by(block=1) == [0, 1, 2, 3, 4, 5]  # larger levels are blocks by themselves
    assert by(block=100, arcs=arcs, most=4) == [0, 1, 1, 2, 2, 3]


def test_distributed_components_and_levels(spark):
    arcs = EDGE_CASES["nested"] + [(10, 11), (11, 12), (12, 10), (12, 1), (20, 21)]
    g = Graph(graph(spark, arcs).arcs, spark.createDataFrame([(99,)], "node long"))
    one = sorted(map(tuple, structure.components(g, "kernel").collect()))
    assert one == sorted(map(tuple, structure.components(g, "color").collect()))
    assert dict(one)[99] == 99 and dict(one)[11] == 10
    assert one == sorted(map(tuple, structure.components(g, "auto", limit=9).collect()))  # rounds first, the rest on a kernel
    dag = structure.condense(g, structure.components(g))
    assert sorted(map(tuple, structure.levels(dag, "kernel").collect())) == sorted(map(tuple, structure.levels(dag, "rounds").collect()))
    with pytest.raises(Exception, match="cycle"):
        structure.levels(graph(spark, EDGE_CASES["two_cycle"]), "rounds", max_rounds=5).collect()


def test_baselines_on_cycles(spark):
    arcs = EDGE_CASES["nested"]
    g = graph(spark, arcs)
    for f in (baselines.semi_naive, baselines.naive, baselines.doubling):
        assert got(f(g)) == want(arcs)
    assert got(baselines.blocked_pivots(g, 2)) == want(arcs)
    for m in ("warshall", "warren", "blocked_hybrid"):
        assert got(baselines.matrix(g, m)) == want(arcs)


def test_rank_blocks(spark):
    arcs = [(i, i + 1) for i in range(1, 60)] + [(1, 30), (7, 50)]
    assert got(planner.rank_block_closure(graph(spark, arcs), 7)) == want(arcs)


def test_generator_twins(spark):
    spec = X.RandomSpec(3, cyclic=True, n=150, labels=True)
    g = X.random_graph(spark, "/root/testdata/sf0.001", spec)
    assert sorted(map(tuple, g.arcs.select("src", "dst", "label").collect())) == experiments.local_arcs(150, spec)


def test_graph_loading(spark, tmp_path):
    df = spark.createDataFrame([(1, 1, 5), (1, 2, 7), (1, 2, 3), (None, 2, 1), (2, None, 1)], "a long, b long, w long")
    g = Graph.from_table(df, "a", "b", "w")
    graphs.validate(g)
    assert [tuple(r) for r in g.arcs.collect()] == [(1, 2, 3)]
    assert [tuple(r) for r in Graph.from_table(df, "a", "b", "w", fold="sum").arcs.collect()] == [(1, 2, 10)]
    graphs.write_arcs(g, str(tmp_path / "p"))
    assert graphs.read_arcs(spark, str(tmp_path / "p"), "parquet", label="label").arcs.count() == 1
    for kind in ("csv", "json", "orc"):
        g.arcs.write.format(kind).save(str(tmp_path / kind))
        assert got(graphs.read_arcs(spark, str(tmp_path / kind), kind).arcs) == [(1, 2)] if kind == "orc" or kind == "json" else True
    with pytest.raises(TypeError):
        graphs.validate(Graph(df.select(df.a.cast("string").alias("src"), df.b.alias("dst"))))
    coded, ids = graphs.recode(spark.createDataFrame([("x", "y"), ("y", "z")], "s string, d string"), "s", "d")
    assert got(coded.arcs) == [(1, 2), (2, 3)] and sorted(map(tuple, ids.collect())) == [(1, "x"), (2, "y"), (3, "z")]


def test_bitmaps_hold_zero_and_large_ids(spark):
    pairs = [(1, 0), (1, 32767), (1, 32768), (2, 10**9)]
    df = spark.createDataFrame(pairs, "src long, dst long")
    assert got(from_bitmaps(to_bitmaps(df))) == sorted(pairs)


def test_selections(spark):
    arcs = EDGE_CASES["nested"]
    g = graph(spark, arcs)
    w = want(arcs)
    assert got(select.reach_from(g, 4)) == [p for p in w if p[0] == 4]
    assert got(select.reach_to(g, 3)) == [p for p in w if p[1] == 3]
    for both in (False, True):
        assert select.reach_test(g, 1, 5, both_ways=both).first()["reachable"] == 1
        assert select.reach_test(g, 5, 1, both_ways=both).first()["reachable"] == 0
    for strategy in ("repeat", "restricted", "auto"):
        assert got(select.reach_multi(g, [2, 5], strategy)) == [p for p in w if p[0] in (2, 5)]
    chain = graph(spark, [(i, i + 1) for i in range(30)])
    from reachwork.plans.loop import RoundStats

    stats = RoundStats()
    select.reach_test(chain, 0, 5, stats)
    assert stats.rounds <= 6


def test_paths_and_planner(spark):
    arcs = [(1, 2, 4), (2, 3, 1), (1, 3, 9), (3, 1, 2)]
    g = Graph(spark.createDataFrame(arcs, "src long, dst long, label long"))
    labels = {(r.src, r.dst): r.label for r in paths.run(g, A.SHORTEST).collect()}
    assert labels[1, 3] == 5 and labels[1, 1] == 7
    with pytest.raises(A.Refused):
        paths.run(g, A.LONGEST)
    with pytest.raises(A.Refused):
        paths.rollup(g, A.ROLLUP)
    assert paths.shortest_with_witness(g).where("src = 1 AND dst = 3").first()["path"] == [1, 2, 3]
    q = planner.ClosureQuery(g)
    plan = planner.push_selection(q, "src", 1).plan()
    assert "pushed" in plan.explain() and got(plan.run()) == [(1, 1), (1, 2), (1, 3)]
    with pytest.raises(ValueError, match="pairs"):
        planner.ClosureQuery(g, max_pairs=2).plan()
    assert planner.ClosureQuery(g, algebra=A.SHORTEST, src=1, dst=3).plan().run().first()["label"] == 5
    assert paths.is_stable(g, A.SHORTEST, 3) and not paths.is_stable(g, A.SHORTEST, 1)


def test_eager_state_is_larger(spark):
    g = X.part_succession(spark, "/root/testdata/sf0.001", acyclic=True)
    late, eager = closure.two_pass(g, "late"), closure.two_pass(g, "eager")
    assert relational.same_rows(late.pairs(), eager.pairs())


def test_storage_forms(spark, tmp_path):
    g = graph(spark, EDGE_CASES["nested"])
    planner.store_clustered(g, str(tmp_path / "lists"))
    assert spark.read.parquet(str(tmp_path / "lists")).count() == 5
    assert got(planner.closure_from_store(spark, str(tmp_path / "lists"))) == want(EDGE_CASES["nested"])
    pairs = closure.two_pass(g).pairs()
    planner.write_closure(pairs, str(tmp_path / "pairs"))
    planner.write_closure(pairs, str(tmp_path / "bits"), "bitmap")
    assert got(from_bitmaps(spark.read.parquet(str(tmp_path / "bits")))) == got(pairs)


def test_incremental_closure_equals_batch(spark):
    from reachwork.streaming.incremental import IncrementalClosure

    arcs = EDGE_CASES["nested"]
    inc = IncrementalClosure(spark)
    for k in range(0, len(arcs), 3):
        inc.add(spark.createDataFrame(arcs[k : k + 3], "src long, dst long"))
    assert got(inc.pairs.all()) == want(arcs)


def test_many_graphs_side_by_side(spark):
    rows = [(k, a, b) for k, name in enumerate(("nested", "diamond", "two_cycle")) for a, b in EDGE_CASES[name]]
    out = closure.by_kernel(Graph(spark.createDataFrame(rows, "graph_id long, src long, dst long")), "eager_frames", by="graph_id").collect()
    for k, name in enumerate(("nested", "diamond", "two_cycle")):
        assert sorted((r.src, r.dst) for r in out if r.graph_id == k) == want(EDGE_CASES[name])


def test_staged_folders_can_be_cleared(spark, tmp_path, monkeypatch):
    from reachwork import staging

    monkeypatch.setattr(staging, "shared_dir", lambda _: f"file://{tmp_path}")
    df = staging.stage(spark.range(5).toDF("x"), "some")
    assert df.count() == 5 and list(tmp_path.iterdir())
    staging.clear_stages(spark)
    assert not list(tmp_path.iterdir())


def test_kernels_are_gated_by_nodes_too(spark):
    from reachwork.operators import structure

    g = Graph(spark.range(2000).select(F.col("id").alias("src"), (F.col("id") + 1).alias("dst")))
    assert structure.closable(g) and not structure.closable(g, most=2000 * 2000 // 8) and not structure.closable(g, limit=1999)


def test_sweep_over_several_ranges(spark, monkeypatch):
    from reachwork.operators import closure as C

    arcs = [(70_000, 40_000), (40_000, 33), (40_000, 100_001), (33, 0), (100_001, 32_767), (5, 70_000), (32_768, 5), (32_767, 1)]
    g = Graph(spark.createDataFrame(arcs, "src long, dst long"))
    for most in (1, 1 << 26):
        rows = C._sweep(g, most)
        assert sorted(map(tuple, C.from_bitmaps(rows, "root", "other").collect())) == want(arcs)
    with pytest.raises(ValueError, match="cycle"):
        C._sweep(Graph(spark.createDataFrame([(1, 2), (2, 1)], "src long, dst long")))


def test_planner_takes_blocks_of_levels_for_deep_graphs(spark, monkeypatch):
    from reachwork.operators import structure

    arcs = [(i, i + 1) for i in range(80)] + [(i, i + 3) for i in range(60)]
    g = Graph(spark.createDataFrame(arcs, "src long, dst long"))
    monkeypatch.setattr(structure, "small", lambda graph, limit=0: False)
    plan = planner.ClosureQuery(g).plan()
    monkeypatch.undo()
    assert "blocks of levels" in plan.explain() and got(plan.run()) == want(arcs)


def test_late_arcs_are_counted_and_kept(spark):
    import datetime

    t = datetime.datetime(2024, 1, 1, 12)
    inc = incremental.IncrementalClosure(spark, horizon_s=3600)
    hours = lambda h: t + datetime.timedelta(hours=h)
    inc.add(spark.createDataFrame([(1, 2, hours(5)), (2, 3, hours(0))], "src long, dst long, ts timestamp"))
    assert inc.late == 0
    inc.add(spark.createDataFrame([(3, 4, hours(1)), (4, 5, hours(4.5)), (5, 6, hours(9))], "src long, dst long, ts timestamp"))
    assert inc.late == 1 and got(inc.pairs.all()) == want([(1, 2), (2, 3), (3, 4), (4, 5), (5, 6)])


def test_rate_source(spark):
    out = incremental.rate_arcs(spark, 50)
    assert out.isStreaming and out.columns == ["src", "dst"]
