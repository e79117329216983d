"""Closure and paths restricted to given ends."""

from __future__ import annotations

from collections.abc import Iterable

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from reachwork.functions.algebra import Algebra, admit
from reachwork.operators import closure, kernels, path_kernels, paths, structure
from reachwork.plans.loop import Deltas, RoundStats, fixpoint
from reachwork.sources.graphs import Graph
from reachwork.staging import stage


def _sources(spark: SparkSession, src) -> DataFrame:
    if isinstance(src, DataFrame):
        return src.select(F.col(src.columns[0]).cast("long").alias("src")).distinct()
    ids = [src] if isinstance(src, int) else sorted(set(src))
    return spark.createDataFrame([(int(x),) for x in ids], "src long")


def _search(graph: Graph, src: DataFrame, stats: RoundStats | None = None) -> DataFrame:
    """One loop for all sources, keyed by source: frontier meets arcs, known pairs go."""
    hop = graph.arcs.select(F.col("src").alias("mid"), F.col("dst").alias("far"))
    first = graph.arcs.select("src", "dst").join(src, "src", "left_semi").distinct()

    def step(new: DataFrame, seen: DataFrame) -> DataFrame:
        far = new.join(hop, F.col("dst") == F.col("mid")).select("src", F.col("far").alias("dst")).distinct()
        return far.join(seen, ["src", "dst"], "left_anti")

    return fixpoint(first, step, closure.PAIRS, "reach", stats=stats)


def reach_from(graph: Graph, c: int, stats: RoundStats | None = None) -> DataFrame:
    """What ``c`` reaches: the inner loop alone, without numbering."""
    return _search(graph, _sources(graph.arcs.sparkSession, c), stats)


def reach_to(graph: Graph, c: int, stats: RoundStats | None = None) -> DataFrame:
    """What reaches ``c``: the same on the predecessor form."""
    return reach_from(graph.reverse(), c, stats).select(F.col("dst").alias("src"), F.col("src").alias("dst"))


def reach_test(graph: Graph, c1: int, c2: int, stats: RoundStats | None = None, both_ways: bool = False) -> DataFrame:
    """One row ``reachable`` (0 or 1); the loop ends when the target is met.

    ``both_ways`` grows the smaller of the two frontiers."""
    spark = graph.arcs.sparkSession
    stats = stats if stats is not None else RoundStats()
    out = graph.arcs.select("src", "dst")
    sides = []
    for name, hop, start in (("ahead", out, c1), ("behind", out.select(F.col("dst").alias("src"), F.col("src").alias("dst")), c2)):
        d = Deltas(spark, "node long", f"test-{name}")
        n = d.add(hop.where(F.col("src") == start).select(F.col("dst").alias("node")).distinct()) if name == "ahead" or both_ways else 0
        sides.append([d, hop, n])
    answer = lambda yes: spark.createDataFrame([(c1, c2, int(yes))], "src long, dst long, reachable long")
    stats.rows.append(sides[0][2])
    if not sides[0][0].all().where(F.col("node") == c2).isEmpty():
        return answer(True)
    while all(s[2] for s in (sides if both_ways else sides[:1])):
        if both_ways and not sides[0][0].all().join(sides[1][0].all(), "node", "left_semi").isEmpty():
            return answer(True)
        k = 0 if not both_ways or sides[0][2] <= sides[1][2] else 1
        d, hop, _ = sides[k]
        new = d.latest().join(hop, F.col("node") == F.col("src")).select(F.col("dst").alias("node")).distinct().join(d.all(), "node", "left_anti")
        sides[k][2] = d.add(new)
        stats.rows.append(sides[k][2])
        if sides[k][2] and not d.latest().where(F.col("node") == (c2 if k == 0 else c1)).isEmpty():
            return answer(True)
    return answer(False)


def reach_multi(graph: Graph, src: Iterable[int] | DataFrame, strategy: str = "auto", stats: RoundStats | None = None) -> DataFrame:
    """Pairs of several sources.

    ``repeat``: the search keyed by source.  ``restricted``: find what is reached by any,
    close that subgraph once, keep the sources' rows.  ``auto``: restricted if the sources
    are more than a tenth of the nodes with arcs out (their searches then share most work)."""
    if strategy not in ("repeat", "restricted", "auto"):
        raise ValueError(f"unknown strategy {strategy!r}")
    spark = graph.arcs.sparkSession
    s = _sources(spark, src if isinstance(src, DataFrame) else list(src))
    if strategy == "auto":
        n = graph.arcs.agg(F.approx_count_distinct("src")).first()[0]
        strategy = "restricted" if s.count() * 10 > n else "repeat"
    if strategy == "repeat":
        return _search(graph, s, stats)
    one = s.select(F.lit(-1).cast("long").alias("src"), F.col("src").alias("dst"))
    hop = graph.arcs.select(F.col("src").alias("mid"), F.col("dst").alias("far"))
    reached = fixpoint(
        one, lambda new, seen: new.join(hop, F.col("dst") == F.col("mid")).select("src", F.col("far").alias("dst")).distinct().join(seen, ["src", "dst"], "left_anti"),
        closure.PAIRS, "reached", stats=stats,
    )
    part = stage(graph.arcs.select("src", "dst").join(reached.select(F.col("dst").alias("src")), "src", "left_semi"), "restricted")
    if part.isEmpty():
        return part
    return closure.two_pass(Graph(part)).pairs().join(s, "src", "left_semi")


def one_sided(seed: DataFrame, graph: Graph, key: str, start: str) -> DataFrame:
    """A seed relation (key, start) followed by the closure: ``key, dst`` with the starts themselves.

    Rounds hold one row a key and node reached; the starts' own closures are never listed."""
    hop = stage(graph.arcs.select(F.col("src").alias("mid"), F.col("dst").alias("far")), "one-sided-arcs")

    def step(new: DataFrame, seen: DataFrame) -> DataFrame:
        far = new.join(hop, F.col("dst") == F.col("mid")).select("key", F.col("far").alias("dst")).distinct()
        return far.join(seen, ["key", "dst"], "left_anti")

    first = seed.select(F.col(key).cast("long").alias("key"), F.col(start).cast("long").alias("dst")).distinct()
    return fixpoint(first, step, "key long, dst long", "one-sided")


def path_from(graph: Graph, a: Algebra, i: int, choice: bool = True, kind: str | None = None, face: str = "auto") -> DataFrame:
    """Labels of all paths from ``i``: best-first on a kernel (Dijkstra for shortest), or by rounds."""
    return path_multi(graph, a, [i], choice, kind, face=face)


def path_multi(graph: Graph, a: Algebra, src: Iterable[int], choice: bool = True, kind: str | None = None, target: int | None = None, settle: bool = False, face: str = "auto") -> DataFrame:
    """Labels from several sources; labels that add up are rolled up over the acyclic part reached.

    ``face``: ``kernel`` searches in one task, ``distributed`` in rounds over the arcs; ``auto`` goes by
    the number of arcs (and to the kernel where the algebra has no column form)."""
    if face not in ("auto", "kernel", "distributed"):
        raise ValueError(f"unknown face {face!r}")
    starts = sorted(set(src))
    if face == "distributed" or face == "auto" and a.col_con is not None and a.col_agg is not None and not structure.small(graph):
        admit(a, paths.is_acyclic(graph), "choice" if choice and a.choice else "unmark" if a.idempotent else "rollup")
        return paths.run_from(graph, a, _sources(graph.arcs.sparkSession, starts))

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        g = structure._build(pdf)
        at = {x: i for i, x in enumerate(g.names)}
        rows = []
        whole = None
        for s in starts:
            if s not in at:
                continue
            if a.idempotent:
                lab = path_kernels.single_source(g, a, at[s], at.get(target), settle)
            else:
                whole = whole or path_kernels.rollup(g, a)
                lab = whole[at[s]]
            rows += [(s, g.names[k], x) for k, x in lab.items()]
        return pd.DataFrame(rows, columns=["src", "dst", "label"])

    admit(a, paths.is_acyclic(graph), "choice" if choice and a.choice else "unmark" if a.idempotent else "rollup")
    return structure.on_kernel(graph, run, f"src long, dst long, label {kind or a.kind}")


def path_between(graph: Graph, a: Algebra, i: int, j: int, settle: bool = False, kind: str | None = None, face: str = "auto") -> DataFrame:
    """The label of (i, j).  A first path found need not be the best, so the search runs out;
    ``settle`` ends it when ``j`` leaves the queue (absorptive choosing algebras only)."""
    return path_multi(graph, a, [i], kind=kind, target=j, settle=settle, face=face).where(F.col("dst") == j)


def path_to(graph: Graph, a: Algebra, j: int, kind: str | None = None, face: str = "auto") -> DataFrame:
    """Labels of all paths into ``j``: the predecessor form, with CON's arguments swapped."""
    from dataclasses import replace

    swapped = replace(a, con=lambda x, y: a.con(y, x), col_con=a.col_con and (lambda x, y: a.col_con(y, x)))
    return path_from(graph.reverse(), swapped, j, kind=kind, face=face).select(F.col("dst").alias("src"), F.col("src").alias("dst"), "label")


def reached_size(graph: Graph, sample: int = 16) -> float:
    """Mean number of nodes that a node with arcs out reaches, from ``sample`` of them."""
    starts = [r[0] for r in graph.arcs.select("src").distinct().orderBy(F.xxhash64("src"), "src").limit(sample).collect()]
    if not starts:
        return 0.0
    return _search(graph, _sources(graph.arcs.sparkSession, starts)).count() / len(starts)


__all__ = ["kernels", "one_sided", "path_between", "path_from", "path_multi", "path_to", "reach_from", "reach_multi", "reach_test", "reach_to", "reached_size"]
