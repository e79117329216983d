"""From a closure question to DataFrame steps: rules, cost choices, rank blocks, SQL surface."""

from __future__ import annotations

from dataclasses import dataclass, field, replace

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.functions import udtf

from reachwork.functions.algebra import REACH, Algebra, admit
from reachwork.functions.bitmaps import to_bitmaps
from reachwork.operators import closure, kernels, paths, select, structure
from reachwork.plans.loop import Deltas
from reachwork.sources.graphs import Graph
from reachwork.staging import stage

#: Levels from which rank blocks replace one job a level.
DEEP_LEVELS = 64


@dataclass
class ClosurePlan:
    """What will run, rule by rule; ``run`` gives the DataFrame."""

    steps: list[str]
    run: object

    def explain(self) -> str:
        return "\n".join(f"{k + 1}. {s}" for k, s in enumerate(self.steps))


@dataclass(frozen=True)
class ClosureQuery:
    """A closure or path question.  ``src`` and ``dst`` select ends; ``max_pairs`` refuses
    answers that would be too large to list."""

    graph: Graph
    algebra: Algebra = REACH
    src: int | list[int] | None = None
    dst: int | None = None
    emit: str = "pairs"
    schedule: str = "auto"
    face: str = "auto"
    max_pairs: int | None = None
    notes: tuple = field(default=())

    def plan(self) -> ClosurePlan:
        g, steps = self.graph, list(self.notes)
        if self.algebra is not REACH:
            return self._path_plan(steps)
        if self.src is not None and self.dst is not None:
            steps.append("both ends given: search from the source, end at the target")
            return ClosurePlan(steps, lambda: select.reach_test(g, self.src, self.dst))
        if isinstance(self.src, int):
            steps.append("source given: inner loop alone, no numbering")
            return ClosurePlan(steps, lambda: select.reach_from(g, self.src))
        if self.src is not None:
            steps.append("several sources given: repeated or restricted by their number")
            return ClosurePlan(steps, lambda: select.reach_multi(g, self.src))
        if self.dst is not None:
            steps.append("target given: predecessor form")
            return ClosurePlan(steps, lambda: select.reach_to(g, self.dst))
        steps.append("one set a component: condense before closing")
        face = self.face
        if face == "auto":
            face = "kernel" if structure.closable(g) else "distributed"
            steps.append(f"face by arcs and nodes: {face}")
        if self.max_pairs is not None:
            c = estimate_pairs(g)
            steps.append(f"about {c:.0f} pairs")
            if c > self.max_pairs and self.emit == "pairs":
                raise ValueError(f"about {c:.0f} pairs; ask for a summary, for shared sets, or select ends")
        if face == "kernel" and self.emit in ("pairs", "summary"):
            return ClosurePlan(steps, lambda: closure.by_kernel(g, "two_pass", self.emit))
        form = {"pairs": lambda s: s.pairs(), "summary": lambda s: s.summary(), "counts": lambda s: s.counts(), "bitmap": lambda s: s.sets, "shared": lambda s: s.sets}
        if self.emit not in form:
            raise ValueError(f"unknown form {self.emit!r}")
        if self.schedule == "auto" and self.emit in ("pairs", "summary") and not structure.small(g) and paths.is_acyclic(g) and (levels := depth(g)) > DEEP_LEVELS:
            steps.append(f"{levels} levels: blocks of levels, pairs as rows")
            return ClosurePlan(steps, lambda: rank_block_closure(g) if self.emit == "pairs" else closure.summary_of(rank_block_closure(g)))
        steps.append("schedule: target ranges if one task holds the condensation's arcs, else by level; sets as bitmaps" if self.schedule == "auto" else f"schedule: {self.schedule}; sets as bitmaps")
        return ClosurePlan(steps, lambda: form[self.emit](closure.two_pass(g, self.schedule)))

    def _path_plan(self, steps: list[str]) -> ClosurePlan:
        g, a = self.graph, self.algebra
        method = admit(a, paths.is_acyclic(g))
        steps.append(f"algebra admits: {method}")
        if self.src is not None and self.dst is not None and isinstance(self.src, int):
            steps.append("both ends given: best-first from the source")
            return ClosurePlan(steps, lambda: select.path_between(g, a, self.src, self.dst, settle=a.choice and a.absorptive))
        if self.src is not None:
            steps.append("sources given: best-first search")
            return ClosurePlan(steps, lambda: select.path_multi(g, a, [self.src] if isinstance(self.src, int) else self.src))
        if self.dst is not None:
            steps.append("target given: predecessor form, arguments swapped")
            return ClosurePlan(steps, lambda: select.path_to(g, a, self.dst))
        if method == "rollup":
            return ClosurePlan(steps, lambda: paths.rollup(g, a))
        return ClosurePlan(steps, lambda: paths.run(g, a))


def push_selection(query: ClosureQuery, column: str, value: int) -> ClosureQuery:
    """``closure WHERE column = value`` as a question with that end fixed."""
    if column not in ("src", "dst"):
        raise ValueError(f"no selection on {column!r}")
    return replace(query, **{column: value}, notes=(*query.notes, f"selection on {column} pushed into the recursion"))


def estimate_pairs(graph: Graph, sample: int = 16) -> float:
    """Pairs of the closure, from the mean reach of a few sources."""
    return select.reached_size(graph, sample) * graph.arcs.select("src").distinct().count()


def depth(graph: Graph) -> int:
    """Levels of an acyclic graph, above the sinks."""
    return int(structure.levels(graph).agg(F.max("level")).first()[0] or 0)


def rank_block_closure(graph: Graph, block: int = 8_192) -> DataFrame:
    """Closure pairs of an acyclic graph by blocks of consecutive levels, ``block`` nodes about.

    A step closes one block: heads of arcs that leave it are complete already, arcs inside it are
    closed by a kernel, and both are joined.  A level that is a block by itself has no arcs
    inside and needs no kernel.  Deep graphs take as many steps as blocks, not levels; the
    driver holds one number a level."""
    spark = graph.arcs.sparkSession
    level = stage(structure.levels(graph), "block-levels")
    at = stage(closure.blocks_of_levels(level, block, graph.arcs), "block-ranks")
    arcs = graph.arcs.select("src", "dst").join(at.select(F.col("node").alias("src"), "block"), "src").join(at.select(F.col("node").alias("dst"), F.col("block").alias("below")), "dst")
    arcs = stage(arcs.select("src", "dst", "block", "below").repartitionByRange("block", "src"), "block-arcs")
    done = Deltas(spark, closure.PAIRS, "block-pairs")
    for b in range((at.agg(F.max("block")).first()[0] or 0) + 1):
        mine = arcs.where(F.col("block") == b)
        out = mine.where(F.col("below") < b).select("src", "dst")
        told = out.join(done.all().select(F.col("src").alias("dst"), F.col("dst").alias("far")), "dst").select("src", F.col("far").alias("dst"))
        pairs = outer = out.unionByName(told).distinct()
        if not mine.where(F.col("below") == b).isEmpty():
            outer = stage(outer, "block-outer")
            near = stage(closure.by_kernel(Graph(mine.where(F.col("below") == b).select("src", "dst"))), "block-near")
            through = near.join(outer.select(F.col("src").alias("dst"), F.col("dst").alias("far")), "dst").select("src", F.col("far").alias("dst"))
            pairs = near.unionByName(outer).unionByName(through).distinct()
        done.add(pairs)
    return done.all()


def store_clustered(graph: Graph, path: str, block: int = 100_000) -> None:
    """Child lists in finish order, children nearest first, partitioned by rank block.

    Graphs with too many arcs for one task take the level of a node's component for its finish
    number, which is an order with all children first too."""
    if structure.small(graph):
        rank = structure.component_number(graph).select("node", "finish", "root")
    else:
        comp = stage(structure.components(graph), "store-components")
        level = structure.levels(structure.condense(graph, comp).staged("store-dag"))
        rank = comp.join(level.select(F.col("node").alias("root"), F.col("level").alias("finish")), "root", "left").select("node", F.coalesce("finish", F.lit(0)).cast("long").alias("finish"), "root")
    a = graph.arcs.join(rank.select(F.col("node").alias("src"), F.col("finish").alias("fs"), "root"), "src").join(rank.select(F.col("node").alias("dst"), F.col("finish").alias("fd")), "dst")
    lists = a.groupBy("src", "root", "fs").agg(F.transform(F.sort_array(F.collect_list(F.struct("fd", "dst")), asc=False), lambda x: x["dst"]).alias("children"))
    lists.withColumn("block", F.floor((F.col("fs") - 1) / block)).repartitionByRange("fs").sortWithinPartitions("fs").write.partitionBy("block").parquet(path)


def closure_from_store(spark: SparkSession, path: str) -> DataFrame:
    """Pairs from lists that ``store_clustered`` wrote: marking closure in the stored order.

    Nothing is numbered or sorted anew.  The order may be stale: it decides how much work is
    skipped, never the answer."""

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values("fs")
        g = kernels.LocalGraph.build([(s, int(d)) for s, kids in zip(pdf.src, pdf.children) for d in kids])
        at = {x: i for i, x in enumerate(g.names)}
        stored = [at[s] for s in pdf.src]
        rest = sorted(set(range(g.n)) - set(stored))  # leaves have no list
        sets = kernels.preordered(g, rest + stored)
        return pd.DataFrame(list(g.pairs(sets)), columns=["src", "dst"])

    stored = spark.read.parquet(path)
    arcs = Graph(stored.select("src", F.explode("children").alias("dst")))
    if not structure.closable(arcs):
        return closure.two_pass(arcs).pairs()
    return stored.withColumn("_g", F.lit(0)).groupBy("_g").applyInPandas(run, "src long, dst long")


def schedule_state(graph: Graph) -> DataFrame:
    """Rounds, a level each, and bitmap rows that each schedule writes: ``schedule, rounds, rows``."""
    rows = []
    for schedule in ("late", "component", "eager"):
        stats = closure.two_pass(graph, schedule, block=1).stats
        rows.append((schedule, stats.rounds, sum(stats.rows)))
    return graph.arcs.sparkSession.createDataFrame(rows, "schedule string, rounds long, rows long")


def write_closure(pairs: DataFrame, path: str, form: str = "pairs", partitions: int | None = None) -> None:
    """Pairs or bitmaps as parquet, dealt by source range so that range filters prune."""
    out = to_bitmaps(pairs) if form == "bitmap" else pairs.select("src", "dst")
    dealt = out.repartitionByRange(partitions, "src") if partitions else out.repartitionByRange("src")
    dealt.sortWithinPartitions("src").write.parquet(path)


# ---- SQL surface ---------------------------------------------------------------------

def register(spark: SparkSession, graph: Graph, name: str) -> None:
    """Views ``arcs_<name>`` and ``closure_<name>``."""
    graph.arcs.createOrReplaceTempView(f"arcs_{name}")
    ClosureQuery(graph).plan().run().createOrReplaceTempView(f"closure_{name}")


def sql_closure(spark: SparkSession, graph: Graph, name: str, query: str) -> DataFrame:
    register(spark, graph, name)
    return spark.sql(query)


def reach_function(arcs: list[tuple[int, int]]):
    """A table function ``reach(start)`` over a small graph that travels with the function."""
    kids: dict[int, list[int]] = {}
    for s, d in arcs:
        kids.setdefault(s, []).append(d)

    @udtf(returnType="dst: bigint")
    class Reach:
        def eval(self, start: int):
            seen, todo = set(), list(kids.get(start, ()))
            while todo:
                x = todo.pop()
                if x not in seen:
                    seen.add(x)
                    yield (x,)
                    todo.extend(kids.get(x, ()))

    return Reach


def udtf_reach(spark: SparkSession, graph: Graph, limit: int = 1_000_000) -> DataFrame:
    """``src, dst`` for every source, through the table function in SQL."""
    rows = graph.arcs.select("src", "dst").limit(limit + 1).collect()
    if len(rows) > limit:
        raise ValueError("the table function is for small graphs")
    spark.udtf.register("reachwork_reach", reach_function([tuple(r) for r in rows]))
    graph.arcs.select("src").distinct().createOrReplaceTempView("reachwork_starts")
    return spark.sql("SELECT s.src, r.dst FROM reachwork_starts s, LATERAL reachwork_reach(s.src) r")
