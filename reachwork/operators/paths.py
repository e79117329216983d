"""Path labels for all pairs: kernel methods, and distributed by level or by changed labels."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from reachwork.functions.algebra import SHORTEST, Algebra, Refused, admit
from reachwork.operators import baselines, blocks, kernels, path_kernels, ranged, structure
from reachwork.plans.loop import Deltas, RoundStats
from reachwork.sources.graphs import Graph
from reachwork.staging import stage

KERNELS = {
    "choice": lambda g, a, **k: path_kernels.path_two_pass(g, a, True, **k),
    "unmark": lambda g, a, **k: path_kernels.path_two_pass(g, a, False, **k),
    "choice_none": lambda g, a, **k: path_kernels.path_two_pass(g, a, True, "none", **k),
    "eager": path_kernels.eager_dag_path,
    "deferred": path_kernels.deferred_dag_path,
    "rollup": path_kernels.rollup,
}
_NEEDS = {"choice_none": "choice"}


def is_acyclic(graph: Graph) -> bool:
    comp = structure.components(graph)
    return comp.where("node <> root").isEmpty()


def by_kernel(graph: Graph, a: Algebra, method: str = "choice", kind: str | None = None, seed: int | None = None, counters: bool = False, by: str | None = None) -> DataFrame:
    """``src, dst, label`` by one of ``KERNELS`` on one task (or its counters, one row).

    ``by``: a column with whole weakly connected pieces, a task each.  Labels of the kind ``string`` are
    numbers of any length in digits."""

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        g = structure._build(pdf, seed)
        admit(a, path_kernels.acyclic(g), _NEEDS.get(method, method))
        c = kernels.Counters()
        lab = KERNELS[method](g, a, c=c)
        if counters:
            return pd.DataFrame([{"closure": sum(map(len, lab)), "expansions": c.expansions, "unmarked": c.unmarked, "compares": c.compares}])
        told = str if kind == "string" else lambda x: x
        return pd.DataFrame([(g.names[i], g.names[k], told(x)) for i, row in enumerate(lab) for k, x in row.items()], columns=["src", "dst", "label"])

    schema = "closure long, expansions long, unmarked long, compares long" if counters else f"src long, dst long, label {kind or a.kind}"
    return structure.on_kernel(graph, run, schema, by, named=False)


def run(graph: Graph, a: Algebra, stats: RoundStats | None = None, max_rounds: int = 100_000) -> DataFrame:
    """Distributed labels: by level on acyclic graphs, else by rounds of changed labels.

    The second needs an absorptive algebra.  Only labels that changed in a round (the
    unmarked ones) meet the arcs in the next."""
    if a.col_con is None or a.col_agg is None:
        raise Refused(f"{a.name} has no column form; use a kernel")
    stats = stats if stats is not None else RoundStats()
    graph = graph.staged("path-arcs")
    if is_acyclic(graph):
        return _by_level(graph, a, stats)
    admit(a, False, "unmark")
    return _by_change(graph, a, stats, max_rounds)


def _by_level(graph: Graph, a: Algebra, stats: RoundStats) -> DataFrame:
    """Each path once, by its first arc: finished labels of children, one aggregation a level."""
    level = structure.levels(graph)
    arcs = stage(graph.arcs.join(level.withColumnRenamed("node", "src"), "src"), "path-levels")
    top = arcs.agg(F.max("level")).first()[0] or 0
    kind = arcs.schema["label"].dataType.simpleString()
    lab = Deltas(graph.arcs.sparkSession, f"src long, dst long, label {kind}", "path-labels")
    for k in range(1, top + 1):
        mine = arcs.where(F.col("level") == k).select("src", "dst", "label")
        known = lab.all().select(F.col("src").alias("mid"), F.col("dst").alias("far"), F.col("label").alias("x"))
        via = mine.join(known, F.col("dst") == F.col("mid")).select("src", F.col("far").alias("dst"), a.col_con(F.col("label"), F.col("x")).cast(kind).alias("label"))
        stats.rows.append(lab.add(mine.unionByName(via).groupBy("src", "dst").agg(a.col_agg(F.col("label")).cast(kind).alias("label"))))
    return lab.all()


def run_from(graph: Graph, a: Algebra, sources: DataFrame, stats: RoundStats | None = None, max_rounds: int = 100_000) -> DataFrame:
    """Distributed labels of the paths from ``sources`` (column ``src``) only.

    Choosing and other idempotent algebras go by rounds of changed labels, keyed by source; labels
    that add up are rolled up by level over the part that the sources reach."""
    if a.col_con is None or a.col_agg is None:
        raise Refused(f"{a.name} has no column form; use a kernel")
    stats = stats if stats is not None else RoundStats()
    graph = graph.staged("path-arcs")
    if a.idempotent:
        return _by_change(graph, a, stats, max_rounds, sources)
    from reachwork.operators.select import _search

    reached = stage(_search(graph, sources).select(F.col("dst").alias("src")).unionByName(sources.select("src")).distinct(), "path-reached")
    return _by_level(Graph(graph.arcs.join(reached, "src", "left_semi")).staged("path-part"), a, stats).join(sources, "src", "left_semi")


def _by_change(graph: Graph, a: Algebra, stats: RoundStats, max_rounds: int, sources: DataFrame | None = None) -> DataFrame:
    hop = graph.arcs.select(F.col("src").alias("mid"), F.col("dst").alias("far"), F.col("label").alias("w"))
    first = graph.arcs.select("src", "dst", "label")
    known = changed = stage(first if sources is None else first.join(sources, "src", "left_semi"), "path-labels")
    kind = known.schema["label"].dataType.simpleString()
    while not changed.isEmpty():
        if stats.rounds > max_rounds:
            raise RuntimeError(f"no fixpoint after {max_rounds} rounds")
        far = changed.join(hop, F.col("dst") == F.col("mid")).select("src", F.col("far").alias("dst"), a.col_con(F.col("label"), F.col("w")).cast(kind).alias("label"))
        both = known.withColumn("old", F.col("label")).unionByName(far.withColumn("old", F.lit(None).cast(kind)))
        new = stage(both.groupBy("src", "dst").agg(a.col_agg(F.col("label")).cast(kind).alias("label"), F.max("old").alias("old")), "path-labels")
        changed = new.where("old IS NULL OR old <> label").select("src", "dst", "label")
        known = new.select("src", "dst", "label")
        stats.rows.append(changed.count())
    return known


def rollup(graph: Graph, a: Algebra) -> DataFrame:
    """Labels that add up over paths (bill of materials); acyclic graphs only."""
    if not is_acyclic(graph):
        raise Refused(f"{a.name} has no finite answer on a cyclic graph")
    return _by_level(graph.staged("path-arcs"), a, RoundStats())


def overall(labels: DataFrame, a: Algebra) -> DataFrame:
    """One row: the aggregate over all pairs, and a pair that has it (choosing algebras)."""
    best = labels.agg(a.col_agg(F.col("label")).alias("label"))
    return labels.join(F.broadcast(best), "label").agg(F.first("label").alias("label"), F.min(F.struct("src", "dst")).alias("p")).select("label", "p.src", "p.dst")


def bounded(graph: Graph, a: Algebra, k: int) -> DataFrame:
    """Labels over paths of at most ``k`` arcs.

    Shortest ones over equal labels go by the number of arcs: a search of ``k`` steps from each source
    where a task holds the arcs.  All others, and larger graphs, go by powers (rounds of joins)."""
    graph = graph.staged("bounded-arcs")
    if k >= 1 and a == SHORTEST and dict(graph.arcs.dtypes)["label"] == "bigint" and structure.small(graph, ranged.ARRAY_ARCS):
        n, told, least, most = graph.arcs.agg(F.count("*"), F.count("label"), F.min("label"), F.max("label")).first()
        if n and n == told and least == most and 0 <= most * k < 1 << 63:
            return blocks.hops(graph.arcs, k).select("src", "dst", (F.col("hops") * F.lit(most)).alias("label"))
    return baselines.power_path(graph, a, k)[0]


def is_stable(graph: Graph, a: Algebra, k: int) -> bool:
    """Whether labels over at most ``k`` arcs are those over ``k + 1``."""
    one, two = baselines.power_path(graph, a, k)[0], baselines.power_path(graph, a, k + 1)[0]
    return one.exceptAll(two).isEmpty() and two.exceptAll(one).isEmpty()


def shortest_with_witness(graph: Graph, max_rounds: int = 10_000) -> DataFrame:
    """``src, dst, label, path``: shortest labels with one path each (least by label, then by nodes)."""
    arcs = graph.staged("witness-arcs").arcs
    hop = arcs.select(F.col("src").alias("mid"), F.col("dst").alias("far"), F.col("label").alias("w"))
    least = lambda df: df.groupBy("src", "dst").agg(F.min(F.struct("label", "path")).alias("p")).select("src", "dst", "p.label", "p.path")
    now = stage(least(arcs.withColumn("path", F.array("src", "dst"))), "witness")
    changed = now
    for _ in range(max_rounds):
        far = changed.join(hop, F.col("dst") == F.col("mid")).where(~F.array_contains("path", F.col("far")) | (F.col("far") == F.col("src")) & (F.size("path") > 1)).select(
            "src", F.col("far").alias("dst"), (F.col("label") + F.col("w")).alias("label"), F.concat("path", F.array("far")).alias("path"))
        new = stage(least(now.unionByName(far)), "witness")
        changed = new.join(now, ["src", "dst", "label", "path"], "left_anti")
        now = new
        if changed.isEmpty():
            return now
    raise RuntimeError(f"no fixpoint after {max_rounds} rounds")
