"""Numbering, components, condensation, levels, arc kinds, arc basis and graph parameters."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from reachwork.operators import blocks, kernels, ranged
from reachwork.plans.loop import Deltas, fixpoint
from reachwork.sources.graphs import Graph
from reachwork.staging import stage

#: Arcs that one kernel task takes, at most; larger graphs go round by round.
KERNEL_ARCS = 2_000_000
#: Bytes of sets (a bit for each pair of nodes) that one kernel task may hold.
KERNEL_BYTES = 1 << 30


def small(graph: Graph, limit: int = KERNEL_ARCS) -> bool:
    """Whether one task may hold the arcs."""
    return graph.arcs.limit(limit + 1).count() <= limit  # stops early on a large graph


def closable(graph: Graph, limit: int = KERNEL_ARCS, most: int = KERNEL_BYTES) -> bool:
    """Whether one task may hold the arcs and the sets of all nodes."""
    if not small(graph, limit):
        return False
    n = graph.arcs.select(F.explode(F.array("src", "dst")).alias("node")).distinct().count()  # of a small graph
    return n * n // 8 <= most


def sweepable(dag: Graph) -> bool:
    """Whether every task of a sweep may hold the arcs, and the driver the nodes."""
    return small(dag, ranged.SWEEP_ARCS) and dag.arcs.select(F.explode(F.array("src", "dst")).alias("node")).distinct().limit(ranged.SWEEP_NODES + 1).count() <= ranged.SWEEP_NODES


def rising(graph: Graph) -> bool:
    """Whether ids rise, or fall, along all arcs: then there is no cycle, and no walk is needed to know."""
    up, down = graph.arcs.agg(F.min(F.signum(F.col("dst") - F.col("src"))), F.max(F.signum(F.col("dst") - F.col("src")))).first()
    return up is None or up > 0 or down < 0


def on_kernel(graph: Graph, function, schema: str, by: str | None = None, named: bool = True) -> DataFrame:
    """Run ``function(pandas arcs) -> pandas``, or a generator of several, on one graph a group (one in
    all without ``by``).

    With ``by`` many graphs run side by side, and each output row begins with its graph's key
    (unless ``named`` is false)."""
    key = by or "_g"
    arcs = graph.arcs if by else graph.arcs.withColumn("_g", F.lit(0))
    tell = by is not None and named

    def keyed(some: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        kept = [b if tell else b.drop(columns=[key]) for b in some]
        pdf = pd.concat(kept, ignore_index=True)
        kept.clear()
        name = pdf[key].iloc[0] if tell else None
        found = function(pdf)
        for out in [found] if isinstance(found, pd.DataFrame) else found:
            if tell:
                out.insert(0, by, name)
            yield out

    return arcs.groupBy(key).applyInPandas(keyed, f"{by} {dict(arcs.dtypes)[by]}, {schema}" if tell else schema)


def _build(pdf: pd.DataFrame, seed: int | None = None) -> kernels.LocalGraph:
    if "label" not in pdf:
        return kernels.LocalGraph.of_arrays(pdf.src.to_numpy(np.int64), pdf.dst.to_numpy(np.int64), seed)
    if len(pdf) and hasattr(pdf.label.iloc[0], "__len__"):
        pdf = pdf.assign(label=pdf.label.map(tuple))  # sequences
    return kernels.LocalGraph.build(pdf[["src", "dst", "label"]].itertuples(index=False, name=None), seed=seed)


def component_number(graph: Graph, seed: int | None = None) -> DataFrame:
    """``node, visit, finish, root``: depth-first numbers and the first visited node of the component."""

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        g = _build(pdf, seed)
        n = kernels.number(g)
        return pd.DataFrame({"node": g.names, "visit": n.visit, "finish": n.finish, "root": [g.names[r] for r in n.root]})

    return on_kernel(graph, run, "node long, visit long, finish long, root long")


def component_roots(graph: Graph) -> DataFrame:
    """``node, root`` (first visited member of the component) of ``component_number``.

    Weakly connected pieces do not change each other's roots: each is walked by itself where the graph
    is too large for one task; components of a still larger piece are named by their least node."""
    graph = Graph(stage(graph.arcs.select("src", "dst"), "numbered-arcs"))
    if small(graph, ranged.PIECE_ARCS):
        return component_number(graph).select("node", "root")

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        g = _build(pdf)
        return pd.DataFrame({"node": g.names, "root": [g.names[r] for r in kernels.number(g).root]})

    cut = ranged.pieces(graph.arcs)
    found = on_kernel(Graph(cut.where("piece IS NOT NULL")), run, "node long, root long", "piece", named=False)
    rest = cut.where("piece IS NULL").select("src", "dst")
    return found if rest.isEmpty() else found.unionByName(components(Graph(rest)))


def dfs_number(graph: Graph, seed: int | None = None) -> DataFrame:
    return component_number(graph, seed).select("node", "finish")


def observed_depth(graph: Graph, seed: int | None = None) -> DataFrame:
    """One row ``depth``: most nodes active at once in the walk."""

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        return pd.DataFrame({"depth": [kernels.number(_build(pdf, seed)).depth]})

    return on_kernel(graph, run, "depth long")


def arc_kinds(graph: Graph, by: str | None = None) -> DataFrame:
    """``src, dst, kind``: tree, forward, back or cross.  ``by``: a column with whole weakly connected
    pieces, which may be walked side by side without changing a kind."""

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        g = _build(pdf)
        kinds = kernels.number(g, kinds=True).kinds
        return pd.DataFrame([(g.names[i], g.names[j], k) for (i, j), k in kinds.items()], columns=["src", "dst", "kind"])

    return on_kernel(graph, run, "src long, dst long, kind string", by, named=False)


def spanning_forest(graph: Graph) -> DataFrame:
    return arc_kinds(graph).where("kind = 'tree'").select("src", "dst")


def components(graph: Graph, method: str = "auto", limit: int = ranged.ARRAY_ARCS) -> DataFrame:
    """``node, root`` (least id of the strong component), isolated nodes included.

    ``kernel``: one depth-first task over plain arrays.  ``auto``: that task, or one for each weakly
    connected piece, and colors for pieces of more than ``limit`` arcs.  ``color``: trim nodes without
    arcs in or out, spread the largest id forward, walk back from each color's owner inside its
    color, take what is met away, repeat; over arrays, a task for each piece of ``limit`` arcs at most, and
    by rounds of joins where a piece is larger, until what is left of it is small."""
    if method in ("auto", "color"):
        graph = Graph(stage(graph.arcs.select("src", "dst"), "component-arcs"), graph.nodes)
    walk = ranged.colored if method == "color" else ranged.strong

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        names, src, dst = ranged.dense(pdf.src.to_numpy(np.int64), pdf.dst.to_numpy(np.int64))
        return pd.DataFrame({"node": names, "root": names[walk(src, dst, len(names))]})

    schema = "node long, root long"
    if method == "kernel" or method in ("auto", "color") and small(graph, limit):
        found = on_kernel(Graph(graph.arcs.select("src", "dst")), run, schema)
    elif limit:
        # weakly connected pieces that a task can hold go there; what is larger goes round by round
        cut = ranged.pieces(graph.arcs.select("src", "dst"), limit, limit, limit // 4)
        rest = cut.where("piece IS NULL").select("src", "dst")
        found = on_kernel(Graph(cut.where("piece IS NOT NULL")), run, schema, "piece", named=False)
        if not rest.isEmpty():
            found = found.unionByName(_color_components(Graph(rest), limit))
    else:
        found = _color_components(graph, limit)
    if graph.nodes is None:
        return found
    rest = graph.all_nodes().join(found, "node", "left_anti")
    return found.unionByName(rest.select("node", F.col("node").alias("root")))


def _color_components(graph: Graph, limit: int) -> DataFrame:
    spark = graph.arcs.sparkSession
    arcs = stage(graph.arcs.select("src", "dst"), "color-arcs")
    done = Deltas(spark, "node long, root long", "color-done")
    all_nodes = stage(graph.all_nodes(), "color-nodes")
    while True:
        # trim: only nodes with arcs both in and out can be in a component with others
        while True:
            n = arcs.count()
            both = arcs.select(F.col("src").alias("node")).intersect(arcs.select(F.col("dst").alias("node")))
            inner = stage(arcs.join(both.select(F.col("node").alias("src")), "src", "left_semi").join(both.select(F.col("node").alias("dst")), "dst", "left_semi").select("src", "dst"), "color-arcs")
            arcs = inner
            if arcs.count() == n or arcs.isEmpty():
                break
        if arcs.isEmpty():
            break
        if arcs.count() <= limit:
            done.add(components(Graph(arcs), "kernel"))
            break
        color = stage(arcs.select(F.explode(F.array("src", "dst")).alias("node")).distinct().withColumn("color", F.col("node")), "color")
        while True:
            came = arcs.join(color.withColumnRenamed("node", "src"), "src").groupBy(F.col("dst").alias("node")).agg(F.max("color").alias("c"))
            new = stage(color.join(came, "node", "left").select("node", F.greatest("color", F.coalesce("c", "color")).alias("color"), (F.coalesce("c", "color") > F.col("color")).cast("int").alias("up")), "color")
            moved = new.agg(F.sum("up")).first()[0]
            color = new.select("node", "color")
            if not moved:
                break
        # backward inside a color from its owner
        back = (
            arcs.join(color.select(F.col("node").alias("src"), F.col("color").alias("c1")), "src")
            .join(color.select(F.col("node").alias("dst"), F.col("color").alias("c2")), "dst").where("c1 = c2").select("src", "dst", F.col("c1").alias("color"))
        )
        back = stage(back, "color-back")
        owners = color.where("node = color")
        met = fixpoint(
            owners.select("node", "color"),
            lambda new, seen: new.join(back.select(F.col("dst").alias("node"), "color", "src"), ["node", "color"]).select(F.col("src").alias("node"), "color").distinct().join(seen, ["node", "color"], "left_anti"),
            "node long, color long", "color-met",
        )
        least = met.groupBy("color").agg(F.min("node").alias("root"))
        done.add(met.join(least, "color").select("node", "root"))
        gone = done.latest().select("node")
        arcs = stage(arcs.join(gone.withColumnRenamed("node", "src"), "src", "left_anti").join(gone.withColumnRenamed("node", "dst"), "dst", "left_anti").select("src", "dst"), "color-arcs")
        if arcs.isEmpty():
            break
    found = done.all()
    return found.unionByName(all_nodes.join(found, "node", "left_anti").select("node", F.col("node").alias("root")))


def component_census(comp: DataFrame) -> DataFrame:
    """``size, n``: how many components have each size."""
    return comp.groupBy("root").agg(F.count("*").alias("size")).groupBy("size").agg(F.count("*").alias("n"))


def condense(graph: Graph, comp: DataFrame) -> Graph:
    """Arcs between components, by their roots: a DAG with the same closure."""
    a = graph.arcs.join(comp.select(F.col("node").alias("src"), F.col("root").alias("rs")), "src")
    a = a.join(comp.select(F.col("node").alias("dst"), F.col("root").alias("rd")), "dst")
    return Graph(a.where("rs <> rd").select(F.col("rs").alias("src"), F.col("rd").alias("dst")).distinct())


def levels(dag: Graph, method: str = "auto", limit: int = ranged.ARRAY_ARCS // 2, max_rounds: int = 10_000) -> DataFrame:
    """``node, level``: 0 for sinks, else one more than the highest child.

    ``kernel``: one task over plain arrays.  ``auto``: that task, or one for each weakly connected piece.
    ``rounds`` raises levels over all arcs until none moves; every task raises those of its range of
    sources by itself, so rounds are as many as a path changes ranges, not as levels."""
    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        names, src, dst = ranged.dense(pdf.src.to_numpy(np.int64), pdf.dst.to_numpy(np.int64))
        return pd.DataFrame({"node": names, "level": ranged.heights(src, dst, len(names)).astype(np.int64)})

    schema = "node long, level long"
    if method == "auto":
        dag = Graph(stage(dag.arcs.select("src", "dst"), "level-arcs"), dag.nodes)
        method = "kernel" if small(dag, limit) else "pieces"
    if method == "kernel":
        found = on_kernel(Graph(dag.arcs.select("src", "dst")), run, schema)
    elif method == "pieces":
        cut = ranged.pieces(dag.arcs.select("src", "dst"), limit, limit, limit // 4)
        found = on_kernel(Graph(cut.where("piece IS NOT NULL")), run, schema, "piece", named=False)
        rest = cut.where("piece IS NULL").select("src", "dst")
        if not rest.isEmpty():
            found = found.unionByName(levels(Graph(rest), "rounds", limit, max_rounds))
    else:
        found = blocks.levels_by_rounds(dag.arcs, max_rounds)
        if found is None:  # more nodes than the driver holds levels of
            found = _joined_levels(dag, max_rounds)
    if dag.nodes is None:
        return found
    return found.unionByName(dag.all_nodes().join(found, "node", "left_anti").select("node", F.lit(0).cast("long").alias("level")))


def _joined_levels(dag: Graph, max_rounds: int) -> DataFrame:
    """Levels by joins, a round a level."""
    now = stage(dag.arcs.select(F.explode(F.array("src", "dst")).alias("node")).distinct().withColumn("level", F.lit(0).cast("long")), "levels")
    for _ in range(max_rounds):
        up = dag.arcs.join(now.withColumnRenamed("node", "dst"), "dst").groupBy(F.col("src").alias("node")).agg((F.max("level") + 1).alias("up"))
        new = stage(now.join(up, "node", "left").select("node", F.greatest("level", F.coalesce("up", "level")).alias("level"), (F.coalesce("up", "level") > F.col("level")).cast("int").alias("moved")), "levels")
        moved = new.agg(F.sum("moved")).first()[0]
        now = new.select("node", "level")
        if not moved:
            break
    else:
        raise ValueError("levels keep rising: the graph has a cycle")
    return now


def arc_basis(dag: Graph, closure: DataFrame) -> DataFrame:
    """Arcs of a DAG that no longer path replaces: an anti join with arcs followed by closure pairs."""
    two = dag.arcs.select("src", F.col("dst").alias("mid")).join(closure.select(F.col("src").alias("mid"), "dst"), "mid").select("src", "dst").distinct()
    return dag.arcs.select("src", "dst").join(two, ["src", "dst"], "left_anti")


def arc_basis_by_pieces(dag: Graph) -> DataFrame:
    """``arc_basis`` without a list of closure pairs: a task for each weakly connected piece keeps the
    arcs to children that no other child reaches.  A piece beyond that goes by ranges of targets, and takes the
    anti join only where a task cannot hold its arcs."""
    from reachwork.operators import closure

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        g = _build(pdf)
        sets, out = kernels.two_pass(g), []
        for i, kids in enumerate(g.children):
            told = 0
            for j in kids:
                told |= sets[j]
            out += [(g.names[i], g.names[j]) for j in kids if not told >> j & 1]
        return pd.DataFrame(out, columns=["src", "dst"])

    cut = ranged.pieces(stage(dag.arcs.select("src", "dst"), "basis-arcs"))
    found = on_kernel(Graph(cut.where("piece IS NOT NULL")), run, "src long, dst long", "piece", named=False)
    rest = Graph(cut.where("piece IS NULL").select("src", "dst"))
    if rest.arcs.isEmpty():
        return found
    if sweepable(rest):
        return found.unionByName(ranged.basis(rest.arcs))
    return found.unionByName(arc_basis(rest, closure.two_pass(rest).pairs()))


def profile(graph: Graph) -> DataFrame:
    """One row ``nodes, arcs, sources, max_out, max_in``."""
    out = graph.arcs.groupBy("src").agg(F.count("*").alias("d")).agg(F.max("d").alias("max_out"), F.count("*").alias("sources"), F.sum("d").alias("arcs"))
    inn = graph.arcs.groupBy("dst").agg(F.count("*").alias("d")).agg(F.max("d").alias("max_in"))
    n = graph.all_nodes().agg(F.count("*").alias("nodes"))
    one = lambda df: df.withColumn("_k", F.lit(1))  # noqa: E731  rows of one row each
    return one(n).join(one(out), "_k").join(one(inn), "_k").select("nodes", "arcs", "sources", "max_out", "max_in")
