"""Closure without a depth-first walk: the relational and matrix methods to compare with."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from reachwork.functions.algebra import Algebra
from reachwork.functions.bitmaps import from_bitmaps, to_bitmaps, union_bitmaps
from reachwork.operators import blocks, closure, ranged, structure
from reachwork.plans.loop import Deltas, RoundStats, fixpoint
from reachwork.sources.graphs import Graph
from reachwork.staging import stage

PAIRS = "src long, dst long"


def semi_naive(graph: Graph, stats: RoundStats | None = None, max_rounds: int = 100_000, form: str = "pairs") -> DataFrame:
    """Only the newest pairs meet the arcs; what is known already goes by an anti join.

    ``pairs``: rounds over the pairs of all sources.  ``sources``: pairs of different sources never meet,
    so tasks do the rounds of their own sources, over arrays of the arcs (if a task holds them)."""
    if form not in ("pairs", "sources"):
        raise ValueError(f"unknown form {form!r}")
    arcs = stage(graph.arcs.select("src", "dst"), "semi-arcs")
    if form == "sources" and structure.small(Graph(arcs), ranged.ARRAY_ARCS):
        return blocks.hops(arcs).select("src", "dst")
    hop = arcs.select(F.col("src").alias("mid"), F.col("dst").alias("far"))

    def step(new: DataFrame, seen: DataFrame) -> DataFrame:
        far = new.join(hop, F.col("dst") == F.col("mid")).select("src", F.col("far").alias("dst")).distinct()
        return far.join(seen, ["src", "dst"], "left_anti")

    return fixpoint(arcs, step, PAIRS, "semi-naive", max_rounds, stats)


def naive(graph: Graph, stats: RoundStats | None = None) -> DataFrame:
    """All known pairs meet the arcs in every round."""
    arcs = stage(graph.arcs.select("src", "dst"), "naive-arcs")
    hop = arcs.select(F.col("src").alias("mid"), F.col("dst").alias("far"))

    def step(_: DataFrame, seen: DataFrame) -> DataFrame:
        far = seen.join(hop, F.col("dst") == F.col("mid")).select("src", F.col("far").alias("dst")).distinct()
        return far.join(seen, ["src", "dst"], "left_anti")

    return fixpoint(arcs, step, PAIRS, "naive", stats=stats)


def doubling(graph: Graph, stats: RoundStats | None = None, form: str = "pairs") -> DataFrame:
    """The pair relation is joined with itself: paths double in length each round.

    ``pairs``: rows of pairs, known ones taken away by an anti join.  ``bitmap``: a round unites the sets
    of each set's members, as products of bit matrices by blocks of sources where all sets fit
    (``blocks.SETS_BYTES``), else as joined bitmap rows of strong components, whose members are all each
    other's targets.  Rounds end when the number of pairs (of components, then) stands."""
    if form not in ("pairs", "bitmap"):
        raise ValueError(f"unknown form {form!r}")
    arcs = stage(graph.arcs.select("src", "dst"), "doubling-arcs")
    if form == "pairs":
        def step(_: DataFrame, seen: DataFrame) -> DataFrame:
            half = seen.select(F.col("src").alias("mid"), F.col("dst").alias("far"))
            far = seen.join(half, F.col("dst") == F.col("mid")).select("src", F.col("far").alias("dst")).distinct()
            return far.join(seen, ["src", "dst"], "left_anti")

        return fixpoint(arcs, step, PAIRS, "doubling", stats=stats)
    stats = stats if stats is not None else RoundStats()
    if structure.small(Graph(arcs), ranged.ARRAY_ARCS) and blocks.Sets.fits(Graph(arcs).all_nodes().count()):
        sets = blocks.Sets(arcs.sparkSession, blocks.Arcs(arcs))
        total = sets.count()
        stats.rows.append(total)
        while stats.rows[-1]:
            sets.square()
            now = sets.count()
            stats.rows.append(now - total)
            total = now
        return sets.pairs()
    comp = stage(structure.components(Graph(arcs)), "doubling-components")
    sets = stage(to_bitmaps(structure.condense(Graph(arcs), comp).arcs), "doubling-sets")
    count = lambda: sets.agg(F.coalesce(F.sum(F.bitmap_count("bits")), F.lit(0))).first()[0]
    total = count()
    stats.rows.append(total)
    while stats.rows[-1]:
        far = from_bitmaps(sets).join(sets.select(F.col("src").alias("dst"), "bucket", "bits"), "dst").select("src", "bucket", "bits")
        sets = stage(union_bitmaps(far.unionByName(sets)), "doubling-sets")
        now = count()
        stats.rows.append(now - total)
        total = now
    return closure.Shared(sets.withColumnRenamed("src", "root"), comp, stats).pairs()


def matrix(graph: Graph, method: str, emit: str = "pairs") -> DataFrame:
    """``warshall``, ``warren`` or ``blocked_hybrid`` on one task."""
    if method not in ("warshall", "warren", "blocked_hybrid"):
        raise ValueError(f"unknown method {method!r}")
    return closure.by_kernel(graph, method, emit)


def blocked_pivots(graph: Graph, block: int = 4096) -> DataFrame:
    """Matrix closure by pivot blocks of ids, set at a time: the block's own rows are closed
    first, then every row with a pivot of the block takes the pivots' rows over."""
    n = graph.arcs.agg(F.max(F.greatest("src", "dst")), F.min(F.least("src", "dst"))).first()
    pairs = stage(graph.arcs.select("src", "dst"), "pivot-pairs")
    if n[0] is None:
        return pairs
    for low in range(n[1], n[0] + 1, block):
        inside = lambda c: (F.col(c) >= low) & (F.col(c) < low + block)  # noqa: B023,E731
        rows = pairs.where(inside("src"))
        core = semi_naive(Graph(rows.where(inside("dst"))))
        both = core.select(F.col("src").alias("s"), F.col("dst").alias("mid"))
        rows = stage(rows.unionByName(both.join(pairs.withColumnRenamed("src", "mid"), "mid").select(F.col("s").alias("src"), "dst")).distinct(), "pivot-rows")
        over = pairs.where(inside("dst")).select("src", F.col("dst").alias("mid")).join(rows.withColumnRenamed("src", "mid"), "mid").select("src", "dst")
        pairs = stage(pairs.unionByName(rows).unionByName(over).distinct(), "pivot-pairs")
    return pairs


def recursive_sql(graph: Graph, max_level: int = 100) -> DataFrame:
    """The engine's own recursion.  It lists walks, so it suits acyclic graphs with few of them.

    The engine wants a bound of levels: after ``max_level`` of them a new recursion begins with
    the pairs that were first met at the last level, until there are none."""
    if max_level < 2:
        raise ValueError("a recursion needs two levels at least")
    spark = graph.arcs.sparkSession
    name = "reachwork_recursive_arcs"
    arcs = start = stage(graph.arcs.select("src", "dst"), "recursive-arcs")
    seen = Deltas(spark, PAIRS, "recursive-pairs")
    limits = {"spark.sql.cteRecursionLevelLimit": str(max_level + 10), "spark.sql.cteRecursionRowLimit": "-1"}
    before = {k: spark.conf.get(k) for k in limits}
    for k, v in limits.items():
        spark.conf.set(k, v)
    try:
        while not start.isEmpty():
            arcs.createOrReplaceTempView(name)
            start.createOrReplaceTempView(f"{name}_start")
            walk = spark.sql(f"""
                WITH RECURSIVE walk(src, dst, hops) AS (
                  SELECT src, dst, 1 FROM {name}_start
                  UNION ALL
                  SELECT w.src, a.dst, w.hops + 1 FROM walk w JOIN {name} a ON w.dst = a.src WHERE w.hops < {int(max_level)})
                SELECT src, dst, min(hops) AS hops FROM walk GROUP BY src, dst""")
            new = stage(walk.join(seen.all(), ["src", "dst"], "left_anti"), "recursive-new")
            seen.add(new.select("src", "dst"))
            start = new.where(F.col("hops") == max_level).select("src", "dst")
    finally:
        for k, v in before.items():
            spark.conf.set(k, v)
    return seen.all()


def bfs_all(graph: Graph, emit: str = "pairs") -> DataFrame:
    return closure.by_kernel(graph, "bfs_all", emit)


def dijkstra_all(graph: Graph, a: Algebra, kind: str = "long") -> DataFrame:
    """Best-first search from every node."""
    from reachwork.operators import path_kernels

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        g = structure._build(pdf)
        lab = path_kernels.single_source_all(g, a)
        return pd.DataFrame([(g.names[i], g.names[k], x) for i, row in enumerate(lab) for k, x in row.items()], columns=["src", "dst", "label"])

    return structure.on_kernel(graph, run, f"src long, dst long, label {kind}")


def power_path(graph: Graph, a: Algebra, k: int | None = None, max_rounds: int = 10_000) -> tuple[DataFrame, int]:
    """(labels over paths of at most ``k`` arcs, or until nothing changes; the power reached)."""
    arcs = stage(graph.arcs.select("src", "dst", "label"), "power-arcs")
    hop = arcs.select(F.col("src").alias("mid"), F.col("dst").alias("far"), F.col("label").alias("w"))
    if k is not None and not a.idempotent:
        # paths of exactly 1..k arcs are added up
        total = last = arcs
        for _ in range(1, k):
            last = stage(_step(last, hop, a), "power")
            total = total.unionByName(last)
        return total.groupBy("src", "dst").agg(a.col_agg(F.col("label")).alias("label")), k
    now, power = arcs, 1
    while k is None or power < k:
        new = stage(_step(now, hop, a).unionByName(arcs).groupBy("src", "dst").agg(a.col_agg(F.col("label")).alias("label")), "power")
        if k is None and new.exceptAll(now).isEmpty():
            return now, power
        now, power = new, power + 1
        if power > max_rounds:
            raise RuntimeError(f"not stable after {max_rounds} powers")
    return now, power


def _step(rows: DataFrame, hop: DataFrame, a: Algebra) -> DataFrame:
    far = rows.join(hop, F.col("dst") == F.col("mid")).select("src", F.col("far").alias("dst"), a.col_con(F.col("label"), F.col("w")).alias("label"))
    return far.groupBy("src", "dst").agg(a.col_agg(F.col("label")).alias("label"))
