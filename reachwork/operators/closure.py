"""Transitive closure: kernel methods by name, and distributed schedules by level.

Answers come as ``pairs`` (src, dst), ``summary`` (src, n_desc, sum_dst, max_dst),
``shared`` (sets of component roots as bitmaps, with the members beside them) or
``bitmap`` rows.  A node is in its own set if and only if it lies on a cycle.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from reachwork.functions.bitmaps import BITS, from_bitmaps, to_bitmaps, union_bitmaps
from reachwork.operators import kernels, ranged, structure
from reachwork.plans.loop import Deltas, RoundStats
from reachwork.sources.graphs import Graph
from reachwork.staging import stage

SUMMARY = "src long, n_desc long, sum_dst long, max_dst long"
PAIRS = "src long, dst long"


def summary_of(pairs: DataFrame) -> DataFrame:
    return pairs.groupBy("src").agg(F.count("*").alias("n_desc"), F.sum("dst").alias("sum_dst"), F.max("dst").alias("max_dst"))


def by_kernel(graph: Graph, method: str = "two_pass", emit: str = "pairs", seed: int | None = None, by: str | None = None) -> DataFrame:
    """Closure by one of ``kernels.METHODS``: one task a graph, many graphs side by side with ``by``.

    A graph that is too large for a task is cut into its weakly connected pieces, one task each (small
    ones share one).  A piece that is still too large has no depth-first walk in one task: it is closed
    by ``two_pass``, whatever the method.  ``counters`` are those of one walk, so that form is never cut;
    ``size`` (closure: how many pairs) is, also with ``by``."""
    if method not in kernels.METHODS:
        raise ValueError(f"unknown method {method!r}")
    if emit not in ("pairs", "summary", "counters", "size"):
        raise ValueError(f"unknown form {emit!r}")

    def run(pdf: pd.DataFrame):
        g = structure._build(pdf, seed)
        c = kernels.Counters()
        sets = kernels.METHODS[method](g, c=c)
        names = np.array(g.names, np.int64)
        if emit == "counters":
            return pd.DataFrame([{"closure": sum(s.bit_count() for s in sets), "merges": c.merges, "skipped": c.skipped, "probes": c.probes, "inserted": c.inserted, "frames_opened": c.frames_opened, "frames_peak": c.frames_peak}])
        if emit == "size":
            return pd.DataFrame({"closure": [sum(s.bit_count() for s in sets)]})
        return _opened(sets, names, g.n, emit)

    schema = {"pairs": PAIRS, "summary": SUMMARY, "size": "closure long", "counters": "closure long, merges long, skipped long, probes long, inserted long, frames_opened long, frames_peak long"}[emit]
    if emit == "counters" or by is not None and emit != "size":
        return structure.on_kernel(graph, run, schema, by)
    graph = Graph(stage(graph.arcs.select("src", "dst", *([by] if by else [])), "kernel-arcs"))
    if by is not None:
        return _sizes(graph, run, by)
    if _one_task(graph.arcs):
        return structure.on_kernel(graph, run, schema)
    cut = ranged.pieces(graph.arcs)
    out = structure.on_kernel(Graph(cut.where("piece IS NOT NULL")), run, schema, "piece", named=False)
    rest = cut.where("piece IS NULL").select("src", "dst")
    if not rest.isEmpty():
        shared = (_risen(Graph(rest)) if emit != "pairs" else None) or two_pass(Graph(rest))
        out = out.unionByName(shared.pairs() if emit == "pairs" else shared.summary() if emit == "summary" else shared.counts().agg(F.coalesce(F.sum("n_desc"), F.lit(0)).cast("long").alias("closure")))
    return out.agg(F.coalesce(F.sum("closure"), F.lit(0)).cast("long").alias("closure")) if emit == "size" else out


def _one_task(arcs: DataFrame) -> bool:
    """Whether one kernel may take staged arcs."""
    n = arcs.count()  # from the footers
    if 2 * n <= ranged.PIECE_NODES:
        return True
    return n <= ranged.PIECE_ARCS and arcs.select(F.explode(F.array("src", "dst")).alias("node")).distinct().count() <= ranged.PIECE_NODES


def _sizes(graph: Graph, run, by: str) -> DataFrame:
    """``by, closure``: graphs that a task may take side by side, each larger one distributed."""
    sizes = graph.arcs.select(by, F.explode(F.array("src", "dst")).alias("node")).groupBy(by).agg(F.count("*").alias("ends"), F.count_distinct("node").alias("nodes"))
    large = [r[by] for r in sizes.where(f"ends > {2 * ranged.PIECE_ARCS} OR nodes > {ranged.PIECE_NODES}").select(by).collect()]
    out = structure.on_kernel(Graph(graph.arcs.where(~F.col(by).isin(large)) if large else graph.arcs), run, "closure long", by)
    kind = dict(graph.arcs.dtypes)[by]
    for key in large:
        one = by_kernel(Graph(graph.arcs.where(F.col(by) == key).drop(by)), "two_pass", "size")
        out = out.unionByName(one.select(F.lit(key).cast(kind).alias(by), "closure"))
    return out


def _opened(sets: list[int], names: np.ndarray, n: int, emit: str) -> Iterator[pd.DataFrame]:
    """Pairs or summaries of bit vectors, a few rows at a time: 1 MB of bits, a byte each."""
    size, step = (n + 7) // 8, max(1, (1 << 20) // max(1, n))
    for a in range(0, n, step):
        some = sets[a : a + step]
        rows = np.unpackbits(np.frombuffer(b"".join(s.to_bytes(size, "little") for s in some), np.uint8).reshape(len(some), size), axis=1, bitorder="little")[:, :n].astype(bool)
        if emit == "summary":
            has = np.flatnonzero(rows.any(axis=1))
            own = [names[rows[k]] for k in has]
            yield pd.DataFrame({"src": names[a + has], "n_desc": [len(x) for x in own], "sum_dst": [int(x.sum()) for x in own], "max_dst": [int(x[-1]) for x in own]})
        else:
            i, j = np.nonzero(rows)
            yield pd.DataFrame({"src": names[a + i], "dst": names[j]})


#: Components of more members than this are dealt over ``_SALTS`` tasks when their pairs are listed.
_LARGE, _SALTS = 4_096, 64


@dataclass
class Shared:
    """One set a component: ``sets`` (root, bucket, bits) of roots, ``members`` (node, root)."""

    sets: DataFrame
    members: DataFrame
    stats: RoundStats

    def pairs(self) -> DataFrame:
        """Every pair of nodes: sources joined with lists of 32,768 targets at most.

        Members of a large component are dealt over several tasks."""
        m = self.members
        roots = from_bitmaps(self.sets, "root", "other")
        sizes = m.groupBy("root").agg(F.count("*").alias("n"))
        inside = sizes.where("n > 1").select("root", F.col("root").alias("other"))
        lists = m.groupBy(F.col("root").alias("other"), F.floor(F.col("node") / BITS).alias("part")).agg(F.collect_list("node").alias("dsts"))
        told = roots.unionByName(inside).join(lists, "other").join(sizes, "root")
        salts = F.when(F.col("n") > _LARGE, F.sequence(F.lit(0), F.lit(_SALTS - 1))).otherwise(F.array(F.lit(0)))
        told = told.select("root", F.explode(salts).alias("salt"), "dsts")
        dealt = F.when(F.col("n") > _LARGE, F.pmod(F.xxhash64("node"), F.lit(_SALTS)).cast("int")).otherwise(F.lit(0))
        return m.join(sizes, "root").select("root", dealt.alias("salt"), F.col("node").alias("src")).join(told, ["root", "salt"]).select("src", F.explode("dsts").alias("dst"))

    def counts(self) -> DataFrame:
        """``src, n_desc`` without opening a pair: members are counted by root."""
        sizes = self.members.groupBy("root").agg(F.count("*").alias("n"))
        # a bit counts once, and once more for each further member of its component
        once = self.sets.select("root", F.bitmap_count("bits").alias("k"))
        v = F.col("root") + 1
        large = sizes.where("n > 1").select(F.bitmap_bucket_number(v).alias("bucket"), F.bitmap_bit_position(v).alias("at"), (F.col("n") - 1).alias("k"))
        byte = F.conv(F.hex(F.expr("substring(bits, cast(at div 8 AS INT) + 1, 1)")), 16, 10).cast("int")
        more = self.sets.join(large, "bucket").withColumn("byte", byte).where("(byte >> cast(at % 8 AS INT)) & 1 = 1").select("root", "k")
        outside = once.unionByName(more).groupBy("root").agg(F.sum("k").alias("k"))
        per_root = sizes.join(outside, "root", "left").select("root", (F.coalesce("k", F.lit(0)) + F.when(F.col("n") > 1, F.col("n")).otherwise(0)).cast("long").alias("n_desc"))
        return self.members.join(per_root, "root").select(F.col("node").alias("src"), "n_desc").where("n_desc > 0")

    def summary(self) -> DataFrame:
        """``summary_of(pairs)`` from sums by component: nothing is opened to pairs of nodes."""
        own = self.members.groupBy("root").agg(F.count("*").alias("n"), F.sum("node").alias("s"), F.max("node").alias("x"))
        roots = from_bitmaps(self.sets, "root", "other").unionByName(own.where("n > 1").select("root", F.col("root").alias("other")))
        per_root = roots.join(own.select(F.col("root").alias("other"), "n", "s", "x"), "other").groupBy("root").agg(F.sum("n").alias("n_desc"), F.sum("s").alias("sum_dst"), F.max("x").alias("max_dst"))
        return self.members.join(per_root, "root").select(F.col("node").alias("src"), "n_desc", "sum_dst", "max_dst")


@dataclass
class Ranged:
    """The answer of ``two_pass`` where a row of bits for every 32,768 targets would be too much for a
    task: counts and sums come from narrower ranges of targets, and no set is kept."""

    dag: Graph
    members: DataFrame
    stats: RoundStats
    late: Callable[[], Shared]

    @property
    def sets(self) -> DataFrame:
        return self.late().sets

    def pairs(self) -> DataFrame:
        return self.late().pairs()

    def counts(self) -> DataFrame:
        return self.summary().select("src", "n_desc")

    def summary(self) -> DataFrame:
        per_root = stage(ranged.totals(self.dag.arcs, self.members), "closure-totals")
        return self.members.join(per_root, "root").select(F.col("node").alias("src"), "n_desc", "sum_dst", "max_dst")


#: Nodes of one step of a schedule, about: its bitmap rows of one bucket (4 KB each) meet in one task.
BLOCK_NODES = 8_192


def two_pass(graph: Graph, schedule: str = "auto", components: str = "auto", leveling: str = "auto", block: int = BLOCK_NODES) -> Shared | Ranged:
    """Components, condensation, then sets of roots over the condensation.

    ``late`` pulls the finished sets of all children when a step's turn comes.  ``component``
    does so too, but for every member's arcs instead of the condensation's.  ``eager``
    pushes a finished set into the open sets of all parents at once; open sets are carried
    from step to step.  A step is a block of consecutive levels with ``block`` nodes about (1: one
    level); arcs inside a block are closed bucket by bucket behind the step's aggregation.
    ``sweep`` (by ``Ranged`` where the nodes are many) takes one range of target roots a task, and walks the
    condensation once for it, children first: no rounds, but every task holds all arcs of the
    condensation, so there must be few enough for a kernel.  ``auto``: sweep where that is so,
    else late.  All give the same sets; ``stats.rows`` are the bitmap rows written by round, which
    shows how much larger the eager state is."""
    if schedule not in ("auto", "late", "component", "eager", "sweep"):
        raise ValueError(f"unknown schedule {schedule!r}")
    spark = graph.arcs.sparkSession
    graph = graph.staged("closure-input")  # read by components, condensation and profiles
    if schedule == "auto" and (known := _risen(graph)):
        return known
    comp = stage(structure.components(graph, components), "closure-components")
    dag = structure.condense(graph, comp).staged("closure-dag")
    stats = RoundStats()
    sets = Deltas(spark, "root long, bucket long, bits binary", "closure-sets")
    few = structure.small(dag, ranged.SWEEP_ARCS) if schedule in ("auto", "sweep") else False
    few = few and (structure.small(dag, ranged.ARRAY_ARCS) or comp.count() <= ranged.SWEEP_NODES)
    if few and (dag.arcs.count() > structure.KERNEL_ARCS or not _narrow(dag)):
        return Ranged(dag, comp, stats, lambda: two_pass(graph, "late", components, leveling, block))
    if schedule == "sweep" and not few:
        raise ValueError("the condensation has too many arcs for one task; take a schedule by level")
    if few:
        stats.rows.append(sets.add(_sweep(dag)))
        return Shared(sets.all(), comp, stats)
    level = stage(structure.levels(dag, leveling), "closure-levels")
    if schedule == "component":
        lifted = graph.arcs.join(comp.select(F.col("node").alias("src"), F.col("root").alias("rs")), "src").join(comp.select(F.col("node").alias("dst"), F.col("root").alias("rd")), "dst").where("rs <> rd")
        arcs = lifted.select(F.col("rs").alias("src"), F.col("rd").alias("dst"))
    else:
        arcs = dag.arcs
    step = blocks_of_levels(level, block, arcs)
    arcs = arcs.join(step.select(F.col("node").alias("src"), "block"), "src").join(step.select(F.col("node").alias("dst"), F.col("block").alias("below")), "dst")
    arcs = stage(arcs.select("src", "dst", "block", "below").repartitionByRange("block", "src"), "closure-arcs")
    # which blocks a block's children are in: a row a pair of blocks
    below: dict[int, set[int]] = {}
    for r in arcs.select("block", "below").distinct().collect():
        below.setdefault(r["block"], set()).add(r["below"])
    if schedule == "eager":
        _push(arcs, below, sets, stats)
    else:
        _pull(arcs, below, sets, stats)
    return Shared(sets.all(), comp, stats)


def _risen(graph: Graph) -> Ranged | None:
    """``two_pass`` of staged arcs that are too many for one task of components, where ids rise (or fall)
    along all of them: every node is a component, so the graph is its own condensation.  None elsewhere."""
    if structure.small(graph, ranged.ARRAY_ARCS) or not structure.small(graph, ranged.SWEEP_ARCS) or not structure.rising(graph):
        return None
    nodes = stage(graph.arcs.select(F.explode(F.array("src", "dst")).alias("node")).distinct().select("node", F.col("node").alias("root")), "closure-components")
    if nodes.count() > ranged.SWEEP_NODES:
        return None
    return Ranged(graph, nodes, RoundStats(), lambda: two_pass(graph, "late"))


def blocks_of_levels(level: DataFrame, block: int, arcs: DataFrame | None = None, most: int = structure.KERNEL_ARCS) -> DataFrame:
    """``node, block``: sinks are block 0, then runs of levels with ``block`` nodes at most.

    A level that is larger is a block by itself, and has no arcs inside.  With ``arcs``, no block
    of several levels sends out more than ``most`` of them.  The driver holds a row a level."""
    spark = level.sparkSession
    sizes = {r["level"]: r["n"] for r in level.groupBy("level").agg(F.count("*").alias("n")).collect()}
    out = {}
    if arcs is not None:
        out = {r["level"]: r["n"] for r in arcs.join(level.withColumnRenamed("node", "src"), "src").groupBy("level").agg(F.count("*").alias("n")).collect()}
    rows, last, nodes, sent = [(0, 0)], 0, 0, 0
    for k in sorted(sizes.keys() - {0}):
        if not last or nodes + sizes[k] > block or sent + out.get(k, 0) > most:
            last, nodes, sent = last + 1, 0, 0
        nodes, sent = nodes + sizes[k], sent + out.get(k, 0)
        rows.append((k, last))
    return level.join(F.broadcast(spark.createDataFrame(rows, "level long, block int")), "level").select("node", "block")


def _pull(arcs: DataFrame, below: dict[int, set[int]], sets: Deltas, stats: RoundStats) -> None:
    """A block takes the finished sets of its children in earlier blocks, then closes its own arcs."""
    for b in sorted(below):
        mine = arcs.where(F.col("block") == b)
        base = to_bitmaps(mine.select("src", "dst"))
        if earlier := below[b] - {0, b}:
            # one folder a block: only those of this block's children are read (sinks have no set)
            told = sets.at(j - 1 for j in earlier)
            inherited = mine.where(F.col("below") < b).join(told.select(F.col("root").alias("dst"), "bucket", "bits"), "dst").select("src", "bucket", "bits")
            base = union_bitmaps(base.unionByName(inherited))
        done = _close_inside(base, mine.where(F.col("below") == b)) if b in below[b] else base
        stats.rows.append(sets.add(done.withColumnRenamed("src", "root")))


def _push(arcs: DataFrame, below: dict[int, set[int]], sets: Deltas, stats: RoundStats) -> None:
    """Finished sets go to all parents as soon as they are finished."""
    spark = arcs.sparkSession
    state = "src long, bucket long, bits binary, block int"
    open_sets = spark.createDataFrame([], state)
    for b in range(0, max(below, default=0) + 1):
        if b:
            ready = open_sets.where(F.col("block") == b).select("src", "bucket", "bits")
            if b in below[b]:
                inside = arcs.where(f"block = {b} AND below = {b}")
                ready = _close_inside(union_bitmaps(ready.unionByName(to_bitmaps(inside.select("src", "dst")))), inside)
            stats.rows.append(sets.add(ready.withColumnRenamed("src", "root")))
        out = arcs.where(f"below = {b} AND block > {b}").drop("below")
        direct = to_bitmaps(out, ["src", "block"])
        told = out.join(sets.at([b - 1] if b else []).select(F.col("root").alias("dst"), "bucket", "bits"), "dst")
        rest = open_sets.where(F.col("block") > b)
        names = ["src", "bucket", "bits", "block"]
        open_sets = stage(rest.select(names).unionByName(direct.select(names)).unionByName(told.select(names)).groupBy("src", "bucket", "block").agg(F.bitmap_or_agg("bits").alias("bits")).select(names), "closure-open")


def _close_inside(base: DataFrame, inside: DataFrame) -> DataFrame:
    """Bitmap rows (src, bucket, bits) of a block, whose nodes also take the sets of their
    children in the block.

    One task a bucket walks the arcs inside (``structure.KERNEL_ARCS`` at most, broadcast),
    children first, over one row of bits a node.  ``base`` holds the children themselves."""
    arcs = inside.select("src", "dst").toPandas()  # at most KERNEL_ARCS rows
    names, ends = np.unique(np.concatenate((arcs.src.to_numpy(np.int64), arcs.dst.to_numpy(np.int64))), return_inverse=True)
    src, dst = ends[: len(arcs)], ends[len(arcs) :]
    order = _children_first(src, dst, len(names))
    state = base.sparkSession.sparkContext.broadcast((names, src[order], dst[order]))

    def run(key, pdf: pd.DataFrame) -> pd.DataFrame:
        names, src, dst = state.value
        node = pdf.src.to_numpy(np.int64)
        at = np.minimum(np.searchsorted(names, node), len(names) - 1)
        linked = names[at] == node
        words = np.zeros((len(names), BITS // 8), np.uint8)
        for k, bits in zip(at[linked], pdf.bits[linked]):
            words[k] = np.frombuffer(bits, np.uint8)
        cut = np.flatnonzero(np.concatenate(([True], src[1:] != src[:-1], [True])))
        for a, b in zip(cut[:-1], cut[1:]):
            words[src[a]] |= np.bitwise_or.reduce(words[dst[a:b]], axis=0)
        has = np.flatnonzero(words.any(axis=1))
        closed = pd.DataFrame({"src": names[has], "bucket": key[0], "bits": [words[i].tobytes() for i in has]})
        return pd.concat([pdf.loc[~linked, ["src", "bucket", "bits"]], closed], ignore_index=True)

    return base.select("src", "bucket", "bits").groupBy("bucket").applyInPandas(run, "src long, bucket long, bits binary")


def _narrow(dag: Graph) -> bool:
    """Whether a task may hold a row of ``BITS`` bits for every node."""
    return dag.arcs.select(F.explode(F.array("src", "dst")).alias("node")).distinct().count() <= 2 * SWEEP_BYTES * 8 // BITS


#: Bytes of sets that one task of a sweep holds.
SWEEP_BYTES = 1 << 26


def _sweep(dag: Graph, most: int = SWEEP_BYTES) -> DataFrame:
    """Bitmap rows (root, bucket, bits) of a condensation: one task a range of target ranks.

    The arcs (``structure.KERNEL_ARCS`` at most) are broadcast in the order of their sources'
    levels; a task keeps ``nodes x range / 8`` bytes of bits and gives each node's targets as ids,
    which are packed by id bucket behind it."""
    spark = dag.arcs.sparkSession
    arcs = dag.arcs.select("src", "dst").toPandas()  # at most KERNEL_ARCS rows
    if not len(arcs):
        return spark.createDataFrame([], "root long, bucket long, bits binary")
    names, ends = np.unique(np.concatenate((arcs.src.to_numpy(np.int64), arcs.dst.to_numpy(np.int64))), return_inverse=True)
    src, dst = ends[: len(arcs)], ends[len(arcs) :]
    order = _children_first(src, dst, len(names))
    n = len(names)
    width = max(BITS, (most * 8 // n) // BITS * BITS)
    ranges = range(int(names[0]) // BITS, int(names[-1]) // BITS + 1, width // BITS)
    state = spark.sparkContext.broadcast((names, src[order], dst[order]))
    starts = spark.createDataFrame([(int(r),) for r in ranges], "first long").repartition(max(1, len(ranges)), "first")

    def run(batches):
        names, src, dst = state.value
        for batch in batches:
            for low in batch["first"].tolist():
                at = names - low * BITS  # ids of ``width // BITS`` buckets
                inside = np.flatnonzero((at >= 0) & (at < width))
                if not len(inside):
                    continue
                words = np.zeros((len(names), width // 8), np.uint8)
                own = np.full(len(names), -1, np.int64)
                own[inside] = at[inside]
                cut = np.flatnonzero(np.concatenate(([True], src[1:] != src[:-1], [True])))
                for a, b in zip(cut[:-1], cut[1:]):
                    kids, me = dst[a:b], words[src[a]]
                    np.bitwise_or.reduce(words[kids], axis=0, out=me)
                    hit = own[kids]
                    hit = hit[hit >= 0]
                    np.bitwise_or.at(me, hit >> 3, (1 << (hit & 7)).astype(np.uint8))
                for k in range(width // BITS):
                    part = words[:, k * BITS // 8 : (k + 1) * BITS // 8]
                    has = np.flatnonzero(part.any(axis=1))
                    for x in range(0, len(has), 2048):
                        some = has[x : x + 2048]
                        yield pd.DataFrame({"root": names[some], "bucket": low + k + 1, "bits": [part[i].tobytes() for i in some]})

    return starts.mapInPandas(run, "root long, bucket long, bits binary")


def _children_first(src: np.ndarray, dst: np.ndarray, n: int) -> np.ndarray:
    """Order of the arcs in which all arcs out of a node follow those out of its children."""
    level = np.zeros(n, np.int64)
    left = np.bincount(src, minlength=n)
    by_dst = np.argsort(dst, kind="stable")
    at = np.searchsorted(dst[by_dst], np.arange(n + 1))
    ready, depth, seen = np.flatnonzero(left == 0), 0, 0
    while len(ready):
        level[ready] = depth
        seen += len(ready)
        size = at[ready + 1] - at[ready]
        into = src[by_dst[np.repeat(at[ready] - np.cumsum(size) + size, size) + np.arange(int(size.sum()))]]
        left -= np.bincount(into, minlength=n)
        cand = np.unique(into)
        ready, depth = cand[left[cand] == 0], depth + 1
    if seen < n:
        raise ValueError("the graph has a cycle")
    return np.lexsort((src, level[src]))


def reverse_counts(graph: Graph) -> DataFrame:
    """``node, n_anc``: how many nodes reach each node."""
    return two_pass(graph.reverse()).counts().select(F.col("src").alias("node"), F.col("n_desc").alias("n_anc"))
