"""Closures by blocks of sources: every task holds the arcs, or all sets, as plain arrays and works on its own sources."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from reachwork.operators import ranged
from reachwork.staging import stage

#: Bytes of bits (nodes squared) that the driver and each task of a product hold.
SETS_BYTES = 1 << 26
#: Pairs that leave a task at once, about.
BATCH_PAIRS = 500_000
#: Arcs of a task in rounds of levels, about, and nodes whose levels the driver holds (8 + 4 bytes each).
STEP_ARCS, LEVEL_NODES = 1_000_000, 16_000_000


class Arcs:
    """Arcs over positions of ``names`` (ids ascending): children of i are ``kids[at[i]:at[i + 1]]``."""

    def __init__(self, arcs: DataFrame):
        told = arcs.select("src", "dst").toArrow()  # at most ranged.ARRAY_ARCS
        self.names, src, dst = ranged.dense(told["src"].to_numpy(), told["dst"].to_numpy())
        by = np.argsort(src, kind="stable")
        self.kids, self.at = dst[by], np.searchsorted(src[by], np.arange(len(self.names) + 1))

    def __len__(self) -> int:
        return len(self.names)

    def rounds(self, i: int, seen: np.ndarray, k: int | None = None) -> list[np.ndarray]:
        """Nodes first met from ``i`` after one arc, two arcs and so on (``k`` at most): only the newest
        meet the arcs, known ones go.  ``seen``: flags of all nodes, all false before and after."""
        front, met = np.unique(self.kids[self.at[i] : self.at[i + 1]]), []
        while len(front):
            seen[front] = True
            met.append(front)
            if k is not None and len(met) >= k:
                break
            far = self.kids[ranged.spread(self.at, front)]
            far = far[~seen[far]]
            if len(far) * 16 < len(seen):
                front = np.unique(far)
            else:
                flag = np.zeros(len(seen), bool)
                flag[far] = True
                front = np.flatnonzero(flag)
        for some in met:
            seen[some] = False
        return met


def _deal(spark: SparkSession, n: int) -> DataFrame:
    """Positions 0 to n, in more tasks than cores: the work of a source is not known before."""
    return spark.range(0, n, 1, max(1, min(n, max(16, 4 * spark.sparkContext.defaultParallelism))))


def hops(arcs: DataFrame, k: int | None = None) -> DataFrame:
    """``src, dst, hops``: each pair by the least number of arcs (``k`` at most).  A search from every
    source over arrays, no rounds between tasks; arcs: ``ranged.ARRAY_ARCS`` at most."""
    spark = arcs.sparkSession
    g = Arcs(arcs)
    state = spark.sparkContext.broadcast(g)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        g = state.value
        seen = np.zeros(len(g), bool)
        out, size = [], 0

        def told() -> pa.RecordBatch:
            src = np.repeat(np.array([x[0] for x in out]), [len(x[2]) for x in out])
            hop = np.repeat(np.array([x[1] for x in out]), [len(x[2]) for x in out])
            return pa.RecordBatch.from_arrays([pa.array(g.names[src]), pa.array(g.names[np.concatenate([x[2] for x in out])]), pa.array(hop)], ["src", "dst", "hops"])

        for batch in batches:
            for i in batch.column(0).to_pylist():
                for hop, some in enumerate(g.rounds(i, seen, k), 1):
                    out.append((i, hop, some))
                    size += len(some)
                if size >= BATCH_PAIRS:
                    yield told()
                    out, size = [], 0
        if out:
            yield told()

    return _deal(spark, len(g)).mapInArrow(run, "src long, dst long, hops long")


# ---- products of bit matrices -----------------------------------------------------------

def product(left: np.ndarray, right: np.ndarray) -> np.ndarray:
    """Row i: union of the rows of ``right`` (words) at the bits of row i of ``left`` (bytes, lowest bit first).

    Eight rows of ``right`` at a time: many rows look the union of theirs up, few take them one by one."""
    out = np.zeros((len(left), right.shape[1]), np.uint64)
    table = np.zeros((256, right.shape[1]), np.uint64)
    for b in range(-(-len(right) // 8)):
        col = left[:, b]
        rows = np.flatnonzero(col)
        if not len(rows):
            continue
        some = right[8 * b : 8 * b + 8]
        if len(rows) < 128:
            for bit in range(len(some)):
                mine = rows[col[rows] >> bit & 1 == 1]
                if len(mine):
                    out[mine] |= some[bit]
            continue
        for bit in range(len(some)):
            np.bitwise_or(table[: 1 << bit], some[bit], out=table[1 << bit : 2 << bit])
        out[rows] |= table[col[rows]]
    return out


class Sets:
    """A relation over the positions of ``names`` as a matrix of bits, a row a source, on the driver."""

    def __init__(self, spark: SparkSession, arcs: Arcs):
        self.spark, self.names, n = spark, arcs.names, len(arcs)
        self.bits = np.zeros((n, -(-n // 64)), np.uint64)
        src = np.repeat(np.arange(n), np.diff(arcs.at))
        np.bitwise_or.at(self.bits, (src, arcs.kids >> 6), np.uint64(1) << (arcs.kids & 63).astype(np.uint64))

    @staticmethod
    def fits(n: int) -> bool:
        return n * n // 8 <= SETS_BYTES

    def count(self) -> int:
        return int(np.bitwise_count(self.bits).sum())

    def square(self) -> None:
        """Unite the sets of the members of each set with it: tasks over blocks of rows."""
        n, words = self.bits.shape
        if not n:
            return
        block = max(1, -(-n // (2 * self.spark.sparkContext.defaultParallelism)))
        state = self.spark.sparkContext.broadcast(self.bits)

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                for k in batch.column(0).to_pylist():
                    m = state.value
                    mine = m[k * block : (k + 1) * block]
                    rows = mine | product(mine.view(np.uint8), m)
                    yield pa.RecordBatch.from_arrays([pa.array([k]), pa.array([rows.tobytes()], pa.binary())], ["k", "rows"])

        parts = -(-n // block)
        told = self.spark.range(0, parts, 1, parts).mapInArrow(run, "k long, rows binary").toArrow()  # SETS_BYTES at most
        state.destroy()
        got = dict(zip(told["k"].to_pylist(), told["rows"]))
        self.bits = np.concatenate([np.frombuffer(got[k].as_buffer(), np.uint64).reshape(-1, words) for k in range(parts)])

    def pairs(self) -> DataFrame:
        state = self.spark.sparkContext.broadcast((self.names, self.bits))

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            names, m = state.value
            at_once = max(1, BATCH_PAIRS // max(1, len(names)))
            for batch in batches:
                ids = batch.column(0).to_numpy()
                for x in range(0, len(ids), at_once):
                    i, j = np.nonzero(np.unpackbits(m[ids[x : x + at_once]].view(np.uint8), axis=1, bitorder="little"))
                    yield pa.RecordBatch.from_arrays([pa.array(names[ids[x + i]]), pa.array(names[j])], ["src", "dst"])

        return _deal(self.spark, len(self.names)).mapInArrow(run, "src long, dst long")


# ---- rounds of levels --------------------------------------------------------------------

def raised(level: np.ndarray, src: np.ndarray, dst: np.ndarray) -> np.ndarray:
    """Levels raised over the given arcs until none moves."""
    n, level = len(level), level.copy()
    by = np.argsort(dst, kind="stable")
    src, dst = src[by], dst[by]
    at = np.searchsorted(dst, np.arange(n + 1))
    some = np.arange(len(src))
    for _ in range(n + 1):
        up = some[level[dst[some]] >= level[src[some]]]
        if not len(up):
            return level
        np.maximum.at(level, src[up], level[dst[up]] + 1)
        some = ranged.spread(at, np.unique(src[up]))
    raise ValueError("levels keep rising: the graph has a cycle")


def levels_by_rounds(arcs: DataFrame, max_rounds: int) -> DataFrame | None:
    """``node, level`` of a DAG: in a round every task raises levels over its own arcs (a range of
    sources) until none moves; rounds end when no task moved any.  None beyond ``LEVEL_NODES`` nodes."""
    spark = arcs.sparkSession
    arcs = stage(arcs.select("src", "dst"), "level-arcs")
    nodes = arcs.select(F.explode(F.array("src", "dst")).alias("node")).distinct()
    nodes = stage(nodes, "level-nodes")
    if nodes.count() > LEVEL_NODES:
        return None
    names = np.sort(nodes.toArrow()["node"].to_numpy())  # LEVEL_NODES at most
    n = len(names)
    known = spark.sparkContext.broadcast(names)

    def place(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            yield pa.RecordBatch.from_arrays([pa.array(np.searchsorted(known.value, b.column(k).to_numpy()).astype(np.int32)) for k in (0, 1)], ["src", "dst"])

    parts = max(1, -(-arcs.count() // STEP_ARCS))
    placed = stage(arcs.repartitionByRange(parts, "src").mapInArrow(place, "src int, dst int"), "level-placed")
    level = np.zeros(n, np.int32)
    for _ in range(max_rounds):
        state = spark.sparkContext.broadcast(level)

        def step(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            got = [(b.column(0).to_numpy(), b.column(1).to_numpy()) for b in batches]
            if got:
                new = raised(state.value, *(np.concatenate(x) for x in zip(*got)))  # noqa: B023
                moved = np.flatnonzero(new > state.value).astype(np.int32)  # noqa: B023
                yield pa.RecordBatch.from_arrays([pa.array(moved), pa.array(new[moved])], ["node", "level"])

        told = placed.mapInArrow(step, "node int, level int").toArrow()  # a few rows a node
        state.destroy()
        if not told.num_rows:
            break
        level = level.copy()
        np.maximum.at(level, told["node"].to_numpy(), told["level"].to_numpy())
        if level.max() >= n:
            raise ValueError("levels keep rising: the graph has a cycle")
    else:
        raise ValueError("levels keep rising: the graph has a cycle")
    state = spark.sparkContext.broadcast(level)

    def tell(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            i = b.column(0).to_numpy()
            yield pa.RecordBatch.from_arrays([pa.array(known.value[i]), pa.array(state.value[i].astype(np.int64))], ["node", "level"])

    return _deal(spark, n).mapInArrow(tell, "node long, level long")
