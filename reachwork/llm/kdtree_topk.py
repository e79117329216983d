"""Exact top-k by integer inner product: one KD-tree a shard, best-first search.

Every partition cuts its vectors into shards of at most ``shard_rows`` and builds a tree
for each: median splits on the widest dimension, a tight bounding box on every node.  Trees
are built once and stored, a row a shard.  A query walks a tree best-first: the inner product
cannot exceed the box bound ``sum(max(q * low, q * high))``, and a node whose bound is below
the query's kth score so far is never opened.  That kth score is propagated: from shard to
shard inside a task, and into the tasks from a first look at the vectors of the query blocks
themselves (a lower bound of the true kth score, so that pruning stays exact).  Leaves are
scored by one matrix product.

Queries are a stated set, handed out in blocks of at most about ``query_rows``, one after the
other: one block is collected and broadcast at a time and given up when its candidates (k a
query and partition) are written, so memory does not grow with the queries.  Each block reads
the stored trees once; that is the work of an exact search.

Scores are exact: products run in float64 where no sum can reach 2**53, else in whole numbers
of any size (slower); a score beyond 64 bits is an error, as is a component beyond 2**62.

Defined results: vectors that are null, empty, or hold a null or a non-finite component take
no part; vectors of different lengths have no product, so each is compared with those of its
own length; rows without an id take no part; ties go to the smaller id; all rows are given if
there are fewer than k; a query is never its own candidate, and rows that repeat an id count
once (the least vector stays); an empty table gives an empty result; extra columns are ignored.
"""

from __future__ import annotations

import heapq
import math

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from reachwork.llm.common import lean, stage, write_stage

SCALE = 1024
SHARD_ROWS = 16_384
LEAF_ROWS = 128
#: Queries in a broadcast block: about 2 MB at 64 components.
QUERY_ROWS = 4096


def integers(vector: Column, scale: int = SCALE) -> Column:
    """floor(scale * x) of each component, x as double; null if a component is unusable."""
    fine = vector.isNotNull() & ~F.exists(vector, lambda x: x.isNull() | F.isnan(x) | (F.abs(x) == float("inf")))

    def whole(x: Column) -> Column:
        y = F.lit(float(scale)) * x.cast("double")
        return F.when(F.abs(y) < 2.0**62, F.floor(y).cast("long")).otherwise(F.raise_error(F.lit("a component is too large for 64-bit scores")).cast("long"))

    return F.when(fine, F.transform(vector, whole))


class Tree:
    """Tight-box KD-tree over integer vectors."""

    def __init__(self, ids: np.ndarray, rows: np.ndarray, low: np.ndarray, high: np.ndarray, kids: np.ndarray, span: np.ndarray):
        self.ids, self.rows, self.low, self.high, self.kids, self.span = ids, rows, low, high, kids, span

    @classmethod
    def build(cls, ids: np.ndarray, rows: np.ndarray, leaf: int = LEAF_ROWS) -> Tree:
        order = np.arange(len(ids))
        low, high, kids, span = [], [], [], []
        stack = [(0, len(ids), -1, 0)]
        while stack:
            a, b, parent, side = stack.pop()
            me = len(low)
            own = rows[order[a:b]]
            lo, hi = own.min(axis=0), own.max(axis=0)
            low.append(lo)
            high.append(hi)
            span.append((a, b))
            kids.append([-1, -1])
            if parent >= 0:
                kids[parent][side] = me
            if b - a > leaf and np.any(hi > lo):
                mid = (b - a) // 2
                part = np.argpartition(own[:, int(np.argmax(hi.astype(np.float64) - lo))], mid)
                order[a:b] = order[a:b][part]
                stack += [(a, a + mid, me, 0), (a + mid, b, me, 1)]
        return cls(ids[order], np.ascontiguousarray(rows[order]), np.array(low), np.array(high), np.array(kids, np.int32), np.array(span, np.int32))

    def arrays(self) -> list[bytes]:
        return [np.ascontiguousarray(x).tobytes() for x in (self.ids, self.rows, self.low, self.high, self.kids, self.span)]

    @classmethod
    def stored(cls, arrays: list[bytes], width: int) -> Tree:
        ids, rows, low, high = (np.frombuffer(x, np.int64) for x in arrays[:4])
        kids, span = (np.frombuffer(x, np.int32).reshape(-1, 2) for x in arrays[4:])
        return cls(ids, rows.reshape(-1, width), low.reshape(-1, width), high.reshape(-1, width), kids, span)

    def largest(self) -> int:
        """The largest component by amount."""
        return max(abs(int(self.low[0].min())), abs(int(self.high[0].max())))

    def numbers(self, kind) -> Tree:
        return Tree(self.ids, self.rows.astype(kind), self.low.astype(kind), self.high.astype(kind), self.kids.tolist(), self.span.tolist())

    def bounds(self, q: np.ndarray) -> np.ndarray:
        """Upper bounds of the inner product of each query with each node's box."""
        return np.maximum(q, 0) @ self.high.T + np.minimum(q, 0) @ self.low.T

    def search(self, qid: int, q: np.ndarray, bound: np.ndarray, best: list[tuple], k: int, floor) -> None:
        """Improve ``best``, a heap of (score, -id) of at most k; ``floor``: a known lower
        bound of the final kth score."""
        todo = [(-bound[0], 0)]
        while todo:
            b, node = heapq.heappop(todo)
            least = max(floor, best[0][0]) if len(best) == k else floor
            if -b < least:
                return
            left, right = self.kids[node]
            if left >= 0:
                for kid in (left, right):
                    if bound[kid] >= least:
                        heapq.heappush(todo, (-bound[kid], kid))
                continue
            s, e = self.span[node]
            score = self.rows[s:e] @ q
            for i in np.flatnonzero(score >= least):
                vid = int(self.ids[s + i])
                if vid == qid:
                    continue
                item = (int(score[i]), -vid)
                if len(best) < k:
                    heapq.heappush(best, item)
                elif item > best[0]:
                    heapq.heapreplace(best, item)


TREE_TYPES = {"width": pa.int32(), "ids": pa.binary(), "vectors": pa.binary(), "low": pa.binary(), "high": pa.binary(), "kids": pa.binary(), "span": pa.binary()}
TREES = "width int, ids binary, vectors binary, low binary, high binary, kids binary, span binary"


def _tree_batches(shard_rows: int):
    def run(batches):
        held: dict[int, list] = {}

        def shard(width: int) -> pa.RecordBatch:
            ids, rows = zip(*held.pop(width))
            tree = Tree.build(np.concatenate(ids), np.concatenate(rows))
            return pa.RecordBatch.from_arrays([pa.array([x], t) for x, t in zip([width, *tree.arrays()], TREE_TYPES.values())], list(TREE_TYPES))

        for batch in batches:
            widths = batch.column("w").to_numpy(zero_copy_only=False)
            for width in np.unique(widths).tolist():
                own = batch.filter(pa.array(widths == width))
                for s in range(0, own.num_rows, shard_rows):
                    part = own.slice(s, shard_rows)
                    rows = part.column("v").flatten().to_numpy(zero_copy_only=False).reshape(part.num_rows, width)
                    held.setdefault(width, []).append((part.column("vec_id").to_numpy(zero_copy_only=False), rows))
                    if sum(len(x) for x, _ in held[width]) >= shard_rows:
                        yield shard(width)
        for width in list(held):
            yield shard(width)

    return run


def _search_batches(block, k: int):
    def run(batches):
        qids, queries, floors = block.value
        best: list[list] = [[] for _ in qids]
        width = queries.shape[1]
        top = max(abs(int(queries.min())), abs(int(queries.max())))
        for batch in batches:
            for row in range(batch.num_rows):
                tree = Tree.stored([batch.column(c)[row].as_buffer() for c in list(TREE_TYPES)[1:]], width)
                kind = np.float64 if exact_in_float(width, top, tree.largest()) else object
                tree, qs = tree.numbers(kind), queries.astype(kind)
                for a in range(0, len(qids), 256):
                    bound = tree.bounds(qs[a : a + 256])
                    for i in range(len(bound)):
                        tree.search(int(qids[a + i]), qs[a + i], bound[i], best[a + i], k, floors[a + i])
        out = [(int(q), -v, s) for q, b in zip(qids, best) for s, v in b]
        for s in range(0, len(out), 10_000):
            part = list(zip(*out[s : s + 10_000]))
            yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in part], ["query_id", "vec_id", "score"])

    return run


def exact_in_float(width: int, *largest: int) -> bool:
    """Whether no sum of ``width`` products of numbers so large leaves the whole numbers of float64."""
    return width * math.prod(x + 1 for x in largest) < 2**53


def _floors(queries: np.ndarray, k: int) -> list:
    """A lower bound of each query's kth best score: the kth best among the other queries."""
    if len(queries) <= k:
        return [-math.inf] * len(queries)
    top = max(abs(int(queries.min())), abs(int(queries.max())))
    qs = queries.astype(np.float64 if exact_in_float(queries.shape[1], top, top) else object)
    out = []
    for a in range(0, len(qs), 256):
        scores = qs[a : a + 256] @ qs.T
        for i, row in enumerate(scores):
            row = np.delete(row, a + i)
            out.append(int(np.partition(row, -k)[-k] if row.dtype != object else sorted(row)[-k]))
    return out


def top_k(vectors: DataFrame, is_query: Column, k: int = 10, id_col: str = "vec_id", vector_col: str = "embedding", scale: int = SCALE, shard_rows: int = SHARD_ROWS, query_rows: int = QUERY_ROWS) -> DataFrame:
    """``query_id, rank, vec_id, score``: the k best rows for each row where ``is_query``."""
    spark = vectors.sparkSession
    ready = (
        vectors.select(F.col(id_col).cast("long").alias("vec_id"), is_query.alias("q"), integers(F.col(vector_col), scale).alias("v"))
        .where("vec_id IS NOT NULL AND v IS NOT NULL AND size(v) > 0")
        .groupBy("vec_id").agg(F.max("q").alias("q"), F.min("v").alias("v"))
        .withColumn("w", F.size("v"))
    )
    ready = stage(ready, "topk-vectors")
    trees = stage(ready.select("vec_id", "v", "w").mapInArrow(lean(_tree_batches(shard_rows)), TREES), "topk-trees")
    asked = ready.where(F.col("q"))
    schema = "query_id long, vec_id long, score long"
    paths = []
    for width, n in sorted((r["w"], r["n"]) for r in asked.groupBy("w").agg(F.count("*").alias("n")).collect()):  # a row a length
        blocks = max(1, -(-n * 5 // (4 * query_rows)))
        for b in range(blocks):
            mine = asked.where((F.col("w") == width) & (F.pmod(F.xxhash64("vec_id"), F.lit(blocks)) == b)).select("vec_id", "v").collect()  # one block
            if not mine:
                continue
            qids, qs = np.array([r["vec_id"] for r in mine]), np.array([r["v"] for r in mine], np.int64)
            block = spark.sparkContext.broadcast((qids, qs, _floors(qs, k)))
            paths.append(write_stage(trees.where(F.col("width") == width).mapInArrow(lean(_search_batches(block, k)), schema), "topk-found"))
            block.destroy()
    if not paths:
        return spark.createDataFrame([], "query_id long, rank int, vec_id long, score long")
    order = Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")
    found = spark.read.schema(schema).parquet(*paths)
    return found.withColumn("rank", F.row_number().over(order).cast("int")).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")
