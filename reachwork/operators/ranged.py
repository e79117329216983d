"""Graphs beyond one task's sets: weakly connected pieces, strong components over plain arrays, and
closures of condensations by ranges of targets."""

from __future__ import annotations

from array import array
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from reachwork.staging import stage

#: Arcs that a task holds as plain arrays (8 bytes an end).
ARRAY_ARCS = 6_000_000
#: A piece that one kernel takes: arcs and nodes (a kernel holds nodes squared bits, 128 MB).
PIECE_ARCS, PIECE_NODES = 800_000, 32_768
#: Nodes of the small pieces that share a kernel, about.
BUNDLE_NODES = 8_192
#: Bytes of bits that one task of a sweep holds.
RANGE_BYTES = 1 << 26
#: Arcs (8 bytes each while they are sorted, then 4) and nodes of a graph that a task of a sweep holds.
SWEEP_ARCS, SWEEP_NODES = 40_000_000, 4_000_000


# ---- arrays --------------------------------------------------------------------------

def dense(src: np.ndarray, dst: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(ids ascending, positions of the sources, positions of the targets)."""
    names = np.unique(np.concatenate((np.unique(src), np.unique(dst))))
    return names, np.searchsorted(names, src).astype(np.int32), np.searchsorted(names, dst).astype(np.int32)


def weak(a: np.ndarray, b: np.ndarray, n: int) -> np.ndarray:
    """Least member of each node's weak component: roots hang under smaller ones, paths are halved."""
    up = np.arange(n)
    while True:
        ra, rb = up[a], up[b]
        open_ = ra != rb
        if not open_.any():
            return up
        a, b, ra, rb = a[open_], b[open_], ra[open_], rb[open_]
        np.minimum.at(up, np.maximum(ra, rb), np.minimum(ra, rb))
        while True:
            jump = up[up]
            if (jump == up).all():
                break
            up = jump


def strong(src: np.ndarray, dst: np.ndarray, n: int) -> np.ndarray:
    """Least member of each node's strong component: one depth-first walk over arrays of 4 bytes an
    arc, no list a node."""
    order = np.argsort(src, kind="stable")
    kids = array("i", dst[order].astype(np.int32).tobytes())
    ends = np.searchsorted(src[order], np.arange(n + 1))
    first, last = array("i", ends[:-1].astype(np.int32).tobytes()), array("i", ends[1:].astype(np.int32).tobytes())
    visit, low, root = array("i", bytes(4 * n)), array("i", bytes(4 * n)), array("i", b"\xff\xff\xff\xff" * n)
    path, waiting, clock = array("i"), array("i"), 0
    for start in range(n):
        if visit[start]:
            continue
        clock += 1
        visit[start] = low[start] = clock
        path.append(start)
        waiting.append(start)
        while path:
            i = path[-1]
            k = first[i]
            if k < last[i]:
                first[i] = k + 1
                j = kids[k]
                if not visit[j]:
                    clock += 1
                    visit[j] = low[j] = clock
                    path.append(j)
                    waiting.append(j)
                elif root[j] < 0 and visit[j] < low[i]:
                    low[i] = visit[j]
                continue
            path.pop()
            if low[i] == visit[i]:
                at = len(waiting) - 1
                while waiting[at] != i:
                    at -= 1
                least = min(waiting[at:])
                for m in waiting[at:]:
                    root[m] = least
                del waiting[at:]
            if path and low[i] < low[path[-1]]:
                low[path[-1]] = low[i]
    return np.frombuffer(root, np.int32).astype(np.int64)


def spread(at: np.ndarray, nodes: np.ndarray) -> np.ndarray:
    """Positions ``at[i]`` to ``at[i + 1]`` of all ``nodes``, one after another."""
    size = at[nodes + 1] - at[nodes]
    return np.repeat(at[nodes] - np.cumsum(size) + size, size) + np.arange(int(size.sum()))


def lists(key: np.ndarray, value: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray]:
    """(values sorted by key, where those of each key begin)."""
    by = np.argsort(key, kind="stable")
    return value[by], np.searchsorted(key[by], np.arange(n + 1))


def trimmed(src: np.ndarray, dst: np.ndarray, n: int) -> np.ndarray:
    """Flags of the nodes that are left when those without arcs in, or without arcs out, go until none goes."""
    (kids, down), (parents, up) = lists(src, dst, n), lists(dst, src, n)
    outs, ins = np.diff(down), np.diff(up)
    alive = np.ones(n, bool)
    go = np.flatnonzero((outs == 0) | (ins == 0))
    while len(go):
        alive[go] = False
        far, near = kids[spread(down, go)], parents[spread(up, go)]
        np.subtract.at(ins, far, 1)
        np.subtract.at(outs, near, 1)
        some = np.unique(np.concatenate((far, near)))
        go = some[alive[some] & ((outs[some] <= 0) | (ins[some] <= 0))]
    return alive


def colored(src: np.ndarray, dst: np.ndarray, n: int, most: int = 256) -> np.ndarray:
    """Least member of each node's strong component, by colors: trim, spread the largest position forward,
    walk back from each owner inside its color, take what is met away, repeat.  After ``most`` rounds a
    depth-first walk takes what is left (many components in a row, each colored by the one before)."""
    root = np.arange(n)
    for _ in range(most):
        alive = trimmed(src, dst, n)
        keep = alive[src] & alive[dst]
        src, dst = src[keep], dst[keep]
        if not len(src):
            return root
        (kids, down), (parents, up) = lists(src, dst, n), lists(dst, src, n)
        nodes = np.unique(src)
        color = np.arange(n)
        front = nodes
        while len(front):
            far, came = kids[spread(down, front)], np.repeat(color[front], down[front + 1] - down[front])
            rises = came > color[far]
            far = far[rises]
            np.maximum.at(color, far, came[rises])
            front = np.unique(far)
        met = np.zeros(n, bool)
        front = nodes[color[nodes] == nodes]
        while len(front):
            met[front] = True
            near, own = parents[spread(up, front)], np.repeat(color[front], up[front + 1] - up[front])
            front = np.unique(near[(color[near] == own) & ~met[near]])
        found = np.flatnonzero(met)
        least = np.full(n, n)
        np.minimum.at(least, color[found], found)
        root[found] = least[color[found]]
        # no component holds two colors
        keep = ~met[src] & ~met[dst] & (color[src] == color[dst])
        src, dst = src[keep], dst[keep]
    some, a, b = dense(src, dst)
    root[some] = some[strong(a, b, len(some))] if len(some) else root[some]
    return root


def heights(src: np.ndarray, dst: np.ndarray, n: int) -> np.ndarray:
    """Level of each node of a DAG: 0 for sinks, else one more than the highest child."""
    by_dst = np.argsort(dst, kind="stable")
    return heights_of(np.bincount(src, minlength=n), src[by_dst], np.searchsorted(dst[by_dst], np.arange(n + 1)))


def heights_of(left: np.ndarray, parents: np.ndarray, at: np.ndarray) -> np.ndarray:
    """``heights`` by numbers of children and lists of parents."""
    n = len(left)
    level = np.zeros(n, np.int32)
    ready, depth, seen = np.flatnonzero(left == 0), 0, 0
    while len(ready):
        level[ready] = depth
        seen += len(ready)
        size = at[ready + 1] - at[ready]
        into = parents[np.repeat(at[ready] - np.cumsum(size) + size, size) + np.arange(int(size.sum()))]
        cand, told = np.unique(into, return_counts=True)
        left[cand] -= told
        ready, depth = cand[left[cand] == 0], depth + 1
    if seen < n:
        raise ValueError("the graph has a cycle")
    return level


# ---- weakly connected pieces ----------------------------------------------------------

def weak_roots(arcs: DataFrame, arcs_a_task: int = 1_000_000) -> DataFrame:
    """``node, root`` (least id of the weak component).  Tasks over parts of the arcs keep a forest of
    them, at most a row a node; fewer tasks unite the forests, until one can, or stars do."""
    def forest(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        parts = [(b["src"].to_numpy(np.int64), b["dst"].to_numpy(np.int64)) for b in batches]
        if parts:
            names, a, b = dense(*(np.concatenate(x) for x in zip(*parts)))
            yield pd.DataFrame({"src": names, "dst": names[weak(a, b, len(names))]})

    n = arcs.count()
    parts = max(1, -(-n // arcs_a_task))
    found = arcs.select("src", "dst")
    while parts > 1:
        # forests of neighbours: parts are merged without a shuffle where there are more than wanted
        found = found.coalesce(parts) if found.rdd.getNumPartitions() >= parts else found.repartition(parts)
        found = stage(found.mapInPandas(forest, "src long, dst long"), "weak-forests")
        left = found.count()
        if left > max(ARRAY_ARCS, n * 3 // 4):
            from reachwork.llm.components import star_components

            return star_components(found.select(F.col("src").alias("a"), F.col("dst").alias("b")))
        parts, n = (1 if left <= ARRAY_ARCS else min(parts - 1, -(-left // (ARRAY_ARCS // 2)))), left
    return stage(found.repartition(1).mapInPandas(forest, "src long, dst long").toDF("node", "root"), "weak-roots")


def pieces(arcs: DataFrame, most_arcs: int = PIECE_ARCS, most_nodes: int = PIECE_NODES, bundle: int = BUNDLE_NODES) -> DataFrame:
    """Arcs with ``piece``: a weak component, or several small ones, that one task may take.

    It is null where a weak component is larger than that.  Nothing crosses pieces, so what is found
    in each of them is all there is (two of one hash would only share a task)."""
    roots = weak_roots(arcs)
    if roots.limit(SWEEP_NODES + 1).count() > SWEEP_NODES:
        return _joined_pieces(arcs, roots, most_arcs, most_nodes, bundle)
    told = roots.toArrow()  # SWEEP_NODES at most: 16 bytes each
    by = np.argsort(told["node"].to_numpy())
    names, owner = told["node"].to_numpy()[by], told["root"].to_numpy()[by]
    least, owner, nodes = np.unique(owner, return_inverse=True, return_counts=True)
    none = F.lit(None).cast("long").alias("piece")
    if not (nodes <= most_nodes).any():
        return arcs.select("*", none)
    spark = arcs.sparkSession
    known = spark.sparkContext.broadcast((names, owner.astype(np.int32)))

    def owners(b: pa.RecordBatch) -> np.ndarray:
        names, owner = known.value
        return owner[np.searchsorted(names, b.column(b.schema.get_field_index("src")).to_numpy())]

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        got = np.zeros(len(nodes), np.int64)
        for b in batches:
            np.add.at(got, owners(b), 1)
        has = np.flatnonzero(got)
        yield pa.RecordBatch.from_arrays([pa.array(has), pa.array(got[has])], ["owner", "n"])

    # a row a piece
    sums = arcs.select("src").mapInArrow(count, "owner long, n long").groupBy("owner").agg(F.sum("n").alias("n")).toArrow()
    size = np.zeros(len(nodes), np.int64)
    size[sums["owner"].to_numpy()] = sums["n"].to_numpy()
    small = (nodes <= bundle) & (size <= most_arcs // 4)
    bundles = max(1, -(-int(nodes[small].sum()) // bundle), -(-int(size[small].sum()) // (most_arcs // 4)))
    piece = np.where((nodes <= most_nodes) & (size <= most_arcs), np.arange(len(nodes)) + bundles, -1)
    piece[small] = np.arange(int(small.sum())) % bundles
    named = spark.sparkContext.broadcast(piece)

    def tag(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            p = named.value[owners(b)]
            yield b.append_column("piece", pa.array(p, mask=p < 0))

    kinds = ", ".join(f"{c} {k}" for c, k in arcs.dtypes)
    return stage(arcs.mapInArrow(tag, f"{kinds}, piece long"), "pieces")


def _joined_pieces(arcs: DataFrame, roots: DataFrame, most_arcs: int, most_nodes: int, bundle: int) -> DataFrame:
    """``pieces`` where the driver does not hold the nodes."""
    tagged = stage(arcs.join(roots.withColumnRenamed("node", "src"), "src"), "piece-arcs")
    sizes = roots.groupBy("root").agg(F.count("*").alias("nodes")).join(tagged.groupBy("root").agg(F.count("*").alias("arcs")), "root")
    sizes = stage(sizes, "piece-sizes")
    small = f"nodes <= {bundle} AND arcs <= {most_arcs // 4}"
    load = sizes.where(small).agg(F.coalesce(F.sum("nodes"), F.lit(0)), F.coalesce(F.sum("arcs"), F.lit(0))).first()
    bundles = max(1, -(-load[0] // bundle), -(-load[1] // (most_arcs // 4)))
    fits = f"nodes <= {most_nodes} AND arcs <= {most_arcs}"
    large = sizes.where(f"{fits} AND NOT ({small})").select("root", F.xxhash64(F.lit("piece"), "root").alias("piece"))
    shared = sizes.where(small).select("root", F.xxhash64(F.lit("bundle"), F.pmod(F.xxhash64("root"), F.lit(bundles))).alias("piece"))
    named = large.unionByName(shared)
    return stage(tagged.join(named, "root", "left").drop("root"), "pieces")


# ---- closures of condensations by ranges of targets ------------------------------------

#: What a node has of a range of targets: nothing, all, or (0 and more) the row of its bits.
_NONE, _ALL = -1, -2


class Sweep:
    """A DAG in an order with children first: targets of position i are ``kids[at[i]:at[i + 1]]``.

    ``low``: position of the first node of each level."""

    def __init__(self, kids: np.ndarray, at: np.ndarray, low: np.ndarray):
        self.kids, self.at, self.low = kids, at, low
        self.state = np.full(len(self), _NONE, np.int32)
        self.words = 1

    def __len__(self) -> int:
        return len(self.at) - 1

    def reach(self, a: int, b: int, most: int, basis: list | None = None):
        """(rows of bits of the targets a to b, the node of each row, nodes with all targets, position
        from which all nodes have them all), or None where rows take more than ``most`` bytes.

        Rows are kept only for nodes with some of the targets, not all.  Where all nodes of a level have
        them all, so have those above: each has a child there.  ``basis`` gets the arcs into the range
        that no longer path replaces (none of a node with a child that has all targets)."""
        kids, at, state = self.kids, self.at, self.state
        width = -(-(b - a) // 64)
        every = np.full(width, ~np.uint64(0))
        if (b - a) % 64:
            every[-1] = (np.uint64(1) << np.uint64((b - a) % 64)) - np.uint64(1)
        room = min(len(self) - a, max(64, most // (8 * width)))
        rows = np.empty((room + 1, width), np.uint64)
        rows[room] = 0  # what a child without a row gives
        node = np.empty(room, np.int32)
        used, full, top, step = 0, [], len(self), max(256, (1 << 21) // width)
        begin = int(np.searchsorted(self.low, a, "right")) - 1
        try:
            for lo, hi in zip(self.low[begin:-1].tolist(), self.low[begin + 1 :].tolist()):
                x, y = int(at[lo]), int(at[hi])
                if x == y:
                    continue
                d = kids[x:y]
                told = state[d]
                use = np.flatnonzero((told != _NONE) | ((d >= a) & (d < b)))
                if not len(use):
                    continue
                s = np.repeat(np.arange(lo, hi, dtype=np.int32), np.diff(at[lo : hi + 1]))[use]
                d, told = d[use], told[use]
                done = told == _ALL
                if done.any():
                    whole = np.unique(s[done])
                    state[whole] = _ALL
                    full.append(whole)
                    left = state[s] != _ALL
                    s, d, told = s[left], d[left], told[left]
                if len(s):
                    first = np.flatnonzero(np.concatenate(([True], s[1:] != s[:-1])))
                    if used + len(first) > room:
                        return None
                    own = (d >= a) & (d < b)
                    told[told < 0] = room
                    ends = np.append(first, len(s))
                    k = 0
                    while k < len(first):  # bounded copies of the children's rows
                        j = max(k + 1, int(np.searchsorted(ends, ends[k] + step, "right")) - 1)
                        p, q = int(ends[k]), int(ends[j])
                        new = np.bitwise_or.reduceat(rows[told[p:q]], first[k:j] - p, axis=0)
                        mine = np.flatnonzero(own[p:q]) + p
                        row, bit = np.searchsorted(first[k:j], mine, "right") - 1, d[mine] - a
                        flag = np.uint64(1) << (bit & 63).astype(np.uint64)
                        if basis is not None:
                            least = new[row, bit >> 6] & flag == 0
                            basis.append((s[mine[least]], d[mine[least]]))
                        np.bitwise_or.at(new, (row, bit >> 6), flag)
                        me = s[first[k:j]]
                        whole = np.flatnonzero(new[:, 0] == every[0])
                        whole = whole[(new[whole] == every).all(axis=1)]
                        if len(whole):
                            state[me[whole]] = _ALL
                            full.append(me[whole])
                            keep = np.ones(len(me), bool)
                            keep[whole] = False
                            new, me = new[keep], me[keep]
                        rows[used : used + len(me)], node[used : used + len(me)] = new, me
                        state[me] = np.arange(used, used + len(me), dtype=np.int32)
                        used += len(me)
                        k = j
                if (state[lo:hi] == _ALL).all():
                    top = hi
                    break
            return rows[:used], node[:used], np.concatenate(full) if full else np.empty(0, np.int32), top
        finally:
            state[a:] = _NONE

    def parts(self, a: int, b: int, most: int, basis: list | None = None):
        """``(a, b, *reach)`` of the targets a to b, by ranges as wide as their rows allow."""
        while a < b:
            e = min(b, a + 64 * self.words)
            mark = len(basis) if basis is not None else 0
            got = self.reach(a, e, most if self.words > 1 else 1 << 62, basis)
            if got is None:
                if basis is not None:
                    del basis[mark:]
                self.words = max(1, self.words // 2)
                continue
            yield a, e, *got
            if e - a == 64 * self.words and 3 * got[0].nbytes < most:
                self.words *= 2
            a = e

    def add(self, a: int, b: int, most: int, size: np.ndarray, total: np.ndarray, n: np.ndarray, s: np.ndarray) -> None:
        """Add members and sums of members of the targets a to b that each node reaches."""
        for a, b, rows, node, full, top in self.parts(a, b, most):
            all_n, all_s = int(size[a:b].sum()), int(total[a:b].sum())
            n[full] += all_n
            s[full] += all_s
            n[top:] += all_n
            s[top:] += all_s
            if not len(node):
                continue
            # one table gives both: a sum in the high bits, a count below
            low = all_n.bit_length()
            packed = int(np.abs(total[a:b]).sum()).bit_length() + low < 62
            weights = [(total[a:b] << low) + size[a:b]] if packed else [size[a:b], total[a:b]]
            halves = rows.view(np.uint16)
            got = []
            for w in weights:
                w = np.concatenate((w, np.zeros(halves.shape[1] * 16 - (b - a), np.int64)))
                out, table = np.zeros(len(node), np.int64), np.zeros(65_536, np.int64)
                for k in range(halves.shape[1]):
                    for bit in range(16):
                        np.add(table[: 1 << bit], w[16 * k + bit], out=table[1 << bit : 2 << bit])
                    for x in range(0, len(node), 65_536):
                        out[x : x + 65_536] += table[halves[x : x + 65_536, k]]
                got.append(out)
            if packed:
                got = [got[0] & ((1 << low) - 1), got[0] >> low]
            n[node] += got[0]
            s[node] += got[1]

    def highest(self, largest: np.ndarray) -> np.ndarray:
        """Largest member of what each node reaches outside its component (least long: nothing)."""
        out = np.full(len(self), np.iinfo(np.int64).min)
        for lo, hi in zip(self.low[:-1].tolist(), self.low[1:].tolist()):
            x, y = int(self.at[lo]), int(self.at[hi])
            if x < y:  # nodes of a level above 0 all have children
                d = self.kids[x:y]
                out[lo:hi] = np.maximum.reduceat(np.maximum(out[d], largest[d]), self.at[lo:hi] - x)
        return out


def _packed(batches: Iterator[pa.RecordBatch], m: int, place: np.ndarray | None = None, turn: bool = False) -> np.ndarray:
    """``m`` arcs (of two positions in a long each) sorted; placed anew, or turned, before."""
    out, x = np.empty(m, np.int64), 0
    for batch in batches:
        k = batch.column(0).to_numpy()
        s, d = k >> 32, k & 0xFFFFFFFF
        if place is not None:
            s, d = place[s], place[d]
        out[x : x + len(k)] = (d << 32 | s) if turn else (s << 32 | d)
        x += len(k)
    if x < m:
        out.resize(x, refcheck=False)
    out.sort()
    return out


def _lists(packed: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray]:
    """(second ends, where those of each first end begin) of sorted arcs, whose memory they take over."""
    at, m = np.searchsorted(packed, np.arange(n + 1, dtype=np.int64) << 32), len(packed)
    halves = packed.view(np.int32)
    for x in range(0, m, 1_000_000):
        y = min(m, x + 1_000_000)
        halves[x:y] = halves[2 * x : 2 * y : 2].copy()
    del halves
    packed.resize(-(-m // 2), refcheck=False)
    return packed.view(np.int32)[:m], at


class Placed:
    """A DAG for the tasks of a sweep: no task and not the driver gets more than 8 bytes an arc at once.

    Arcs are staged once as pairs of positions, and each task reads them all; the driver holds ids and
    levels only.  ``order``: positions in the order of levels."""

    def __init__(self, arcs: DataFrame, names: np.ndarray):
        spark = arcs.sparkSession
        n = len(names)
        known = spark.sparkContext.broadcast(names)

        def pack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for b in batches:
                s, d = (np.searchsorted(known.value, b.column(k).to_numpy()) for k in (0, 1))
                yield pa.RecordBatch.from_arrays([pa.array(s << 32 | d)], ["k"])

        self.arcs = stage(arcs.select("src", "dst").mapInArrow(pack, "k long"), "sweep-arcs")
        m = self.m = self.arcs.count()

        def walk(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            parents, at = _lists(_packed(batches, m, turn=True), n)
            left = np.zeros(n, np.int64)
            for x in range(0, len(parents), 4_000_000):
                left += np.bincount(parents[x : x + 4_000_000], minlength=n)
            level = heights_of(left, parents, at)
            for x in range(0, n, 1_000_000):
                yield pa.RecordBatch.from_arrays([pa.array([x], pa.int64()), pa.array([level[x : x + 1_000_000].tobytes()], pa.binary())], ["x", "level"])

        got = self.arcs.coalesce(1).mapInArrow(walk, "x long, level binary").collect()
        self.level = np.concatenate([np.frombuffer(r["level"], np.int32) for r in sorted(got, key=lambda r: r["x"])]) if got else np.zeros(n, np.int32)
        self.order = np.argsort(self.level, kind="stable")
        self.names = names[self.order]
        top = self.level[self.order]
        self.low = np.flatnonzero(np.concatenate(([True], top[1:] != top[:-1], [True]))) if n else np.zeros(1, np.int64)

    def run(self, tasks: int, work, schema: str, state: tuple = ()) -> DataFrame:
        """``work(t, sweep, state)`` gives batches, in ``tasks`` tasks that hold all arcs each."""
        spark = self.arcs.sparkSession
        n, m = len(self.names), self.m
        place = np.empty(n, np.int64)
        place[self.order] = np.arange(n)
        told = spark.sparkContext.broadcast((place, self.low, state))

        def each(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            place, low, state = told.value
            got = next(batches, None)
            if got is None:
                return
            t = got.column(1)[0].as_py()
            if t < 0:
                return

            def rest() -> Iterator[pa.RecordBatch]:
                yield got
                yield from batches

            kids, at = _lists(_packed(rest(), m, place), n)
            yield from work(t, Sweep(kids, at, low), state)

        # a row of another partitioning: a union of single partitions alone would be one partition
        out = spark.range(0, 2, 1, 2).select(F.col("id").alias("k"), F.lit(-1).alias("t"))
        for t in range(tasks):
            out = out.union(self.arcs.coalesce(1).select("k", F.lit(t).alias("t")))
        return out.mapInArrow(each, schema)


def _dealt(n: int, tasks: int) -> list[tuple[int, int]]:
    """Ranges of targets that are dealt to the tasks in turn: many a task, as they differ in weight."""
    step = max(64, min(16_384, n // (16 * tasks) // 64 * 64))
    return [(a, min(n, a + step)) for a in range(0, n, step)]


def _parallel(arcs: DataFrame) -> int:
    return max(1, arcs.sparkSession.sparkContext.defaultParallelism)


def totals(arcs: DataFrame, members: DataFrame, most: int = RANGE_BYTES, tasks: int | None = None) -> DataFrame:
    """``root, n_desc, sum_dst, max_dst`` of a condensation's components, those with descendants.

    A task takes some ranges of targets, walks the levels for each, and adds up; no set leaves it.  It
    holds ``most`` bytes of bits and the arcs."""
    # a row a component comes to the driver, as Arrow batches
    own = members.groupBy("root").agg(F.count("*").alias("n"), F.sum("node").alias("s"), F.max("node").alias("x")).toArrow()
    roots = own["root"].to_numpy()
    by = np.argsort(roots)
    dag = Placed(arcs, roots[by])
    size, total, largest = (own[c].to_numpy()[by][dag.order] for c in ("n", "s", "x"))
    if (size == 1).all():
        total = largest = dag.names  # one array in every task
    tasks = tasks or _parallel(arcs)
    ranges = _dealt(len(roots), tasks)
    nothing = np.iinfo(np.int64).min

    def work(t: int, g: Sweep, state: tuple) -> Iterator[pa.RecordBatch]:
        names, size, total, largest = state
        n, s, x = np.zeros(len(g), np.int64), np.zeros(len(g), np.int64), np.full(len(g), nothing)
        for a, b in ranges[t::tasks]:
            g.add(a, b, most, size, total, n, s)
        if t == 0:
            x = g.highest(largest)
            cyclic = size > 1
            x[cyclic] = np.maximum(x[cyclic], largest[cyclic])
            n[cyclic] += size[cyclic]
            s[cyclic] += total[cyclic]
        has = np.flatnonzero((n != 0) | (x > nothing))
        for k in range(0, len(has), 100_000):
            some = has[k : k + 100_000]
            yield pa.RecordBatch.from_arrays([pa.array(v[some]) for v in (names, n, s, x)], ["root", "n", "s", "x"])

    if not dag.m:
        added = members.sparkSession.createDataFrame([], "root long, n long, s long, x long")
        own = members.groupBy("root").agg(F.count("*").alias("n"), F.sum("node").alias("s"), F.max("node").alias("x")).where("n > 1")
        added = added.unionByName(own)
    else:
        added = dag.run(tasks, work, "root long, n long, s long, x long", (dag.names, size, total, largest))
    return added.groupBy("root").agg(F.sum("n").alias("n_desc"), F.sum("s").alias("sum_dst"), F.max("x").alias("max_dst"))


def basis(arcs: DataFrame, most: int = RANGE_BYTES, tasks: int | None = None) -> DataFrame:
    """Arcs of a DAG that no longer path replaces: those into a range of targets are told while the range is
    walked, as the children of the source hold the target already or not."""
    names = np.sort(arcs.select(F.explode(F.array("src", "dst")).alias("node")).distinct().toArrow()["node"].to_numpy())
    dag = Placed(arcs, names)
    tasks = tasks or _parallel(arcs)
    ranges = _dealt(len(names), tasks)

    def work(t: int, g: Sweep, state: tuple) -> Iterator[pa.RecordBatch]:
        for a, b in ranges[t::tasks]:
            found: list = []
            for _ in g.parts(a, b, most, found):
                for s, d in found:
                    if len(s):
                        yield pa.RecordBatch.from_arrays([pa.array(state[0][s]), pa.array(state[0][d])], ["src", "dst"])
                found.clear()

    return dag.run(tasks, work, "src long, dst long", (dag.names,))
