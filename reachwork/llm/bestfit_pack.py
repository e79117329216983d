"""Best-fit packing of tokenised documents into sequences of a fixed length.

A document is its token ids and one end mark.  Only documents longer than a sequence are
cut, into whole sequences and one shorter first piece.  Pieces are packed best-fit,
largest first, in bulk-synchronous rounds: pieces and open gaps are sorted by size, every
waiting piece looks up the smallest gap that holds it (its successor among the gaps),
pieces that want the same gap are told apart by rank, the gaps shrink, and the round is
repeated.

Sizes are integers of at most ``capacity``, and pieces of one size are interchangeable, so
the sorted list of pieces *is* a histogram of at most ``capacity`` runs, whatever the
number of documents.  The sweep works on these runs (``plan_runs``): it reads one small
histogram, and its result, runs of ranks that go to runs of sequences, is bounded by the
capacity too.  What grows with the data is distributed: ranks within a size (two levels:
bucket offsets, then row numbers inside a bucket) and the lookup of each rank's run.

Defined results: a null text is an empty one (one piece, the end mark alone); repeated
rows are pieces of their own; an empty table gives no piece; ties of size are ordered by
``doc_id`` and piece, so the result does not depend on partitions; extra columns of the
input are ignored.  With an ``order`` column (whole numbers from 0), ties of size follow it
first, and sequences are numbered by the least order of their pieces.
"""

from __future__ import annotations

import heapq
import re
import zlib
from bisect import bisect_left

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.window import Window

from reachwork.llm.common import lean, stage, text_of

CAPACITY = 1024
END_ID = 2
#: Pieces of one size that are numbered in one task, about.
BUCKET_ROWS = 100_000
#: A text with this string is left to the file's own tokenizer, which knows it as a special token.
SPECIAL = "<|endoftext|>"
#: Runs of white space that the rank library may not bear.
_LONG_SPACE = re.compile(r"\s{4096}")


class Encoder:
    """Ids of the byte-level vocabulary, as its JSON file gives them.

    The rank file holds the same vocabulary and pattern and is about four times as fast; texts
    with the special token, and texts whose runs of one kind are too long for that library's
    expressions (it then gives up with a panic), go through the JSON file."""

    def __init__(self, json_path: str, ranks_path: str, pattern: str):
        import base64

        import tiktoken

        with open(ranks_path, "rb") as f:
            ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}
        self.fast = tiktoken.Encoding("ranks", pat_str=pattern, mergeable_ranks=ranks, special_tokens={})
        self.json_path, self.full = json_path, None

    def ids(self, text: str) -> list[int]:
        if SPECIAL not in text and _LONG_SPACE.search(text) is None:
            try:
                return self.fast.encode_ordinary(text)
            except BaseException as e:
                if type(e).__name__ != "PanicException":
                    raise
        if self.full is None:
            from tokenizers import Tokenizer

            self.full = Tokenizer.from_file(self.json_path)
        return self.full.encode(text, add_special_tokens=False).ids


def _piece_batches(json_path: str, ranks_path: str, pattern: str, capacity: int, end_id: int):
    def run(batches):
        enc = Encoder(json_path, ranks_path, pattern)
        for batch in batches:
            doc, piece, start, length, crc, order = [], [], [], [], [], []
            orders = batch.column("_order").to_pylist() if "_order" in batch.schema.names else None
            for k_doc, (d, t) in enumerate(zip(batch.column("doc_id").to_pylist(), batch.column("text"))):
                ids = np.array([*enc.ids(t.as_py() or ""), end_id], "<u4")
                at, k = 0, 0
                step = len(ids) % capacity or min(len(ids), capacity)
                while at < len(ids):
                    doc.append(d)
                    piece.append(k)
                    start.append(at)
                    length.append(step)
                    crc.append(zlib.crc32(ids[at : at + step].tobytes()))
                    if orders is not None:
                        order.append(orders[k_doc])
                    at, k, step = at + step, k + 1, capacity
                if len(doc) >= 20_000:
                    yield _piece_rows(doc, piece, start, length, crc, None if orders is None else order)
                    doc, piece, start, length, crc, order = [], [], [], [], [], []
            yield _piece_rows(doc, piece, start, length, crc, None if orders is None else order)

    return run


def _piece_rows(doc, piece, start, length, crc, order=None) -> pa.RecordBatch:
    extra = [] if order is None else [pa.array(order, pa.int64())]
    return pa.RecordBatch.from_arrays(
        [pa.array(doc, pa.int64()), pa.array(piece, pa.int32()), pa.array(start, pa.int64()), pa.array(length, pa.int64()), pa.array(crc, pa.int64()), *extra],
        ["doc_id", "piece", "start", "length", "ids_crc32", *["_order" for _ in extra]],
    )


def pieces(docs: DataFrame, capacity: int = CAPACITY, end_id: int = END_ID, json_path: str | None = None, ranks_path: str | None = None, pattern: str | None = None, order: str | None = None) -> DataFrame:
    """``doc_id, piece, start, length, ids_crc32`` of every piece of every document, and its
    document's ``order`` as ``_order``, if one is named."""
    from reachwork import _tokenizer_assets as vocab

    run = _piece_batches(json_path or vocab.path("byte_bpe_50k.json"), ranks_path or vocab.path("byte_bpe_50k.tiktoken"), pattern or vocab.PATTERN, capacity, end_id)
    extra = [F.col(order).cast("long").alias("_order")] if order else []
    return docs.select("doc_id", text_of().alias("text"), *extra).mapInArrow(lean(run), "doc_id long, piece int, start long, length long, ids_crc32 long" + ", _order long" * len(extra))


def plan_runs(histogram: dict[int, int], capacity: int = CAPACITY) -> list[tuple[int, int, int, int, int]]:
    """Best fit over runs: (size, first rank, count, first sequence, offset) of each run.

    Ranks ``first rank + i`` go to sequences ``first sequence + i``.  A gap is a run of
    sequences with the same room; the heap keeps the runs of each room, the sorted list the
    rooms that are open.
    """
    left = {s: n for s, n in histogram.items() if n > 0}
    if any(not 1 <= s <= capacity for s in left):
        raise ValueError("a piece is larger than a sequence")
    rank = dict.fromkeys(left, 0)
    rooms: list[int] = []
    gaps: dict[int, list[tuple[int, int]]] = {}
    opened = 0
    out: list[tuple[int, int, int, int, int]] = []

    def give_back(room: int, first: int, count: int) -> None:
        if room and count:
            if room not in gaps:
                gaps[room] = []
                rooms.insert(bisect_left(rooms, room), room)
            heapq.heappush(gaps[room], (first, count))

    def fill(size: int, room: int, first: int, count: int) -> None:
        """One piece into each of ``count`` sequences that have ``room`` left."""
        out.append((size, rank[size], count, first, capacity - room))
        rank[size] += count
        left[size] -= count

    for size in sorted(left, reverse=True):
        while left[size]:
            at = bisect_left(rooms, size)
            if at < len(rooms):
                room = rooms[at]
                first, count = heapq.heappop(gaps[room])
                if not gaps[room]:
                    del gaps[room]
                    rooms.pop(at)
                take = min(count, left[size])
                fill(size, room, first, take)
                give_back(room - size, first, take)
                give_back(room, first + take, count - take)
                continue
            # no gap holds it: new sequences, each filled up before the next is opened
            per, count = capacity // size, left[size] // (capacity // size)
            if count:
                for k in range(per):
                    fill(size, capacity - k * size, opened, count)
                give_back(capacity - per * size, opened, count)
                opened += count
            if rest := left[size]:
                for k in range(rest):
                    fill(size, capacity - k * size, opened, 1)
                give_back(capacity - rest * size, opened, 1)
                opened += 1
    return out


def pack(parts: DataFrame, capacity: int = CAPACITY) -> DataFrame:
    """``parts`` (with doc_id, piece, length) plus ``sequence_id`` and ``offset``; a column
    ``_order`` decides ties and the numbers of sequences, and is dropped.

    ``parts`` is read several times: hand in a staged table.
    """
    ordered = "_order" in parts.columns
    histogram = {int(r["length"]): int(r["n"]) for r in parts.groupBy("length").agg(F.count("*").alias("n")).collect()}  # at most ``capacity`` rows
    # no bucket of a size holds more than about BUCKET_ROWS pieces, even if all have that size
    buckets = max(64, -(-sum(histogram.values()) // BUCKET_ROWS))
    # buckets of an order are its ranges, so that ranks go up with it
    width = (parts.agg(F.max("_order")).first()[0] or 0) // buckets + 1 if ordered else 0
    bucket = F.floor(F.col("_order") / width) if ordered else F.pmod(F.xxhash64("doc_id", "piece"), F.lit(buckets))
    first = ["_order"] if ordered else []
    salted = parts.withColumn("_b", bucket.cast("int"))
    cell = salted.groupBy("length", "_b").agg(F.count("*").alias("n"))  # capacity x buckets rows at most
    base = cell.withColumn("_base", F.sum("n").over(Window.partitionBy("length").orderBy("_b")) - F.col("n")).select("length", "_b", "_base")
    runs = plan_runs(histogram, capacity)
    by_size: dict[int, list[tuple[int, int, int]]] = {}
    for size, first_rank, _, first_seq, offset in runs:
        by_size.setdefault(size, []).append((first_rank, first_seq, offset))
    plan = {s: np.array(v, np.int64).T for s, v in by_size.items()}
    ranked = (
        salted.join(base, ["length", "_b"])
        .withColumn("_r", F.col("_base") + F.row_number().over(Window.partitionBy("length", "_b").orderBy(*first, "doc_id", "piece")) - 1)
    )
    names = [f.name for f in parts.schema.fields]
    schema = T.StructType([*parts.schema.fields, T.StructField("sequence_id", T.LongType()), T.StructField("offset", T.LongType())])
    placed = ranked.select(*names, "_r").mapInArrow(lean(_lookup_batches(names, plan)), schema)
    return _numbered_by_order(stage(placed, "pack-placed"), width).drop("_order") if ordered else placed


def _numbered_by_order(placed: DataFrame, width: int) -> DataFrame:
    """Sequences numbered anew by the least ``_order`` of their pieces (ties: the old number)."""
    begin = placed.groupBy("sequence_id").agg(F.min("_order").alias("_f")).withColumn("_b", F.floor(F.col("_f") / width).cast("int"))
    base, total = [], 0
    for b, n in sorted((r["_b"], r["n"]) for r in begin.groupBy("_b").agg(F.count("*").alias("n")).collect()):  # one row a bucket
        base.append((b, total))
        total += n
    offsets = F.broadcast(placed.sparkSession.createDataFrame(base, "_b int, _base long"))
    rank = F.row_number().over(Window.partitionBy("_b").orderBy("_f", "sequence_id"))
    number = begin.join(offsets, "_b").select("sequence_id", (F.col("_base") + rank - 1).cast("long").alias("_new"))
    return placed.join(number, "sequence_id").withColumn("sequence_id", F.col("_new")).select(*placed.columns)


def _lookup_batches(names: list[str], plan: dict[int, np.ndarray]):
    """``plan``: for each size the first ranks, first sequences and offsets of its runs.
    It travels with the code, and is bounded by the capacity."""

    def run(batches):
        for batch in batches:
            size = batch.column("length").to_numpy(zero_copy_only=False)
            r = batch.column("_r").to_numpy(zero_copy_only=False)
            seq, off = np.zeros(len(r), np.int64), np.zeros(len(r), np.int64)
            for s in np.unique(size):
                own = np.flatnonzero(size == s)
                ranks, sequences, offsets = plan[int(s)]
                at = np.searchsorted(ranks, r[own], "right") - 1
                seq[own] = sequences[at] + r[own] - ranks[at]
                off[own] = offsets[at]
            yield pa.RecordBatch.from_arrays([*(batch.column(n) for n in names), pa.array(seq), pa.array(off)], [*names, "sequence_id", "offset"])

    return run


def pack_documents(docs: DataFrame, capacity: int = CAPACITY, order: str | None = None, **vocabulary) -> DataFrame:
    """Pieces of all documents with their places."""
    return pack(stage(pieces(docs, capacity, order=order, **vocabulary), "pack-pieces"), capacity)
