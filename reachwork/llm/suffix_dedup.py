"""Removal of long repeated byte strings by a blockwise, difference-cover sort of suffixes.

A byte goes if a ``width``-byte string over it also starts anywhere else in the corpus.
Of the order of all suffixes that needs one thing only: which of them tie to depth
``width``.  So suffixes are not sorted by their bytes but by names of their prefixes, equal
for equal bytes; lexicographic order between unequal ones is never computed.  Suffix
buckets are sorted one at a time, in two rounds:

1. *Cover sample.*  Suffixes that start at positions of a difference cover modulo
   ``period`` (counted from the start of their portion of text) are named by their first
   ``width - period + 1`` bytes; names are dealt to buckets by value and each bucket is
   sorted by itself.  For any two equal strings of ``width`` bytes there is one shift below
   ``period`` that puts both on the cover, so they can tie only where a sample suffix
   inside their first ``period`` bytes has a name that comes twice.
2. *Remaining suffixes.*  All others are settled by the sample and never sorted.  The
   rest is named by its first ``width`` bytes and dealt to suffix buckets by a second,
   independent name; one bucket is sorted at a time, and neighbours with equal names are
   the ties.

Only names (eight bytes a suffix) and bits move; strings do not.  Two different strings tie
only if both their 64-bit names (``textbytes``) and their buckets agree.  With ``b`` buckets
that is one chance in ``2**64 * b`` a pair.  ``b`` grows with the corpus: should 10**13 suffixes
of 100 TB reach round 2, they have 5e25 pairs and 1.2e7 buckets, so 0.2 wrong ties are
expected in the whole corpus, and less than 1e-9 in some GB.  Bytes are not compared.

Texts stay in blocks of a bucketed table, to which both rounds send back what they found,
joined by block without moving the text.  Equal texts are one text from the start: they
enter once, marked as repeated.  Inside a block, work goes portion by portion: many short
texts, or ``PORTION_BYTES`` of a long one (with the ``width - 1`` bytes behind it), so memory in
Python is a fixed amount and about three bytes a byte of the longest single text.

Defined results: a null text is empty; a text shorter than ``width`` keeps all its bytes,
copies or not; repeated rows are rows of their own and copies of each other; an empty table
gives an empty result; extra columns are ignored by ``repeated_spans`` and kept by
``remove_repeats``, whatever their names.
"""

from __future__ import annotations

import hashlib
import uuid

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from reachwork.llm import textbytes as tb
from reachwork.llm.common import drop_path, fresh_names, fresh_path, lean, stage, text_of

U = tb.U
WIDTH = 200
# A perfect difference set (each residue but zero is one difference).
PERIOD = 133
COVER = (0, 1, 3, 12, 20, 34, 38, 81, 88, 94, 104, 109)

#: Bytes of text in a block, and in a bucket of the block table (one task's share).
BLOCK_BYTES = 1 << 20
BUCKET_BYTES = 1 << 24
#: Bytes of text that numpy works on at a time.
PORTION_BYTES = 1 << 21
#: Names in a suffix bucket, about: what one sort holds.
SORT_ROWS = 2_000_000


def covers(cover: tuple[int, ...], period: int) -> bool:
    """Whether every residue is a difference of two members."""
    return {(a - b) % period for a in cover for b in cover} == set(range(period))


def sample_positions(offsets: np.ndarray, width: int, period: int = PERIOD, cover: tuple[int, ...] = COVER) -> tuple[np.ndarray, np.ndarray]:
    """(positions, texts) of the cover sample that have ``width - period + 1`` bytes left."""
    need = width - period + 1
    room = np.maximum(np.diff(offsets) - need + 1, 0)
    most = int(room.max()) if len(room) else 0
    pattern = (np.arange(-(-most // period))[:, None] * period + np.array(cover)).ravel()
    count = np.searchsorted(pattern, room)
    text = np.repeat(np.arange(len(room)), count)
    return pattern[np.arange(len(text)) - np.repeat(np.cumsum(count) - count, count)] + offsets[text], text


def tie_candidates(sums: np.ndarray, offsets: np.ndarray, twice: np.ndarray, width: int) -> np.ndarray:
    """Suffixes of ``width`` bytes at least that have a sample suffix named in ``twice``
    (sorted) among their first ``PERIOD`` positions."""
    at, text = sample_positions(offsets, width)
    if not len(twice) or not len(at):
        return np.zeros(0, np.int64)
    name = tb.windows(sums, at, at + (width - PERIOD + 1))
    hit = twice[np.minimum(np.searchsorted(twice, name), len(twice) - 1)] == name
    at, text = at[hit], text[hit]
    low, high = np.maximum(at - PERIOD + 1, offsets[text]), np.minimum(at, offsets[text + 1] - width)
    fine = low <= high
    edge = np.zeros(int(offsets[-1]) + 1, np.int32)
    np.add.at(edge, low[fine], 1)
    np.add.at(edge, high[fine] + 1, -1)
    return np.flatnonzero(np.cumsum(edge) > 0)


def portions(offsets: np.ndarray, width: int, most: int):
    """(number, low, high, offsets from low) of the portions of a block: whole texts of ``most``
    bytes together, or a part of a longer one, overlapping the next by ``width - 1`` bytes, so
    that every string of ``width`` bytes is in exactly one portion."""
    k = 0
    for a, b in tb.portions(offsets, most):
        low, high = int(offsets[a]), int(offsets[b])
        if high - low <= most:
            yield k, low, high, offsets[a : b + 1] - low
            k += 1
            continue
        for at in range(low, high - width + 1, most):
            end = min(at + most + width - 1, high)
            yield k, at, end, np.array([0, end - at])
            k += 1


def _dealt(names: np.ndarray, buckets: int) -> np.ndarray:
    return (((names >> U(32)) * U(buckets)) >> U(32)).astype(np.int64)


def _runs(key: np.ndarray):
    """(value, start, end) of the runs of a sorted array."""
    cut = np.flatnonzero(np.concatenate(([True], key[1:] != key[:-1], [True]))) if len(key) else np.zeros(1, np.int64)
    for a, b in zip(cut[:-1], cut[1:]):
        yield int(key[a]), int(a), int(b)


def _block_rows(batches):
    """(block id, bytes, offsets, keys, repeated flags, names that come twice or None, bits or None)"""
    for batch in batches:
        has = batch.schema.names
        for i in range(batch.num_rows):
            parts = batch.column("texts")[i].values
            data, off = tb.text_bytes(parts.field("text"))
            twice = None
            if "twice" in has:
                blobs = batch.column("twice")[i].as_py() or []
                twice = np.unique(np.concatenate([_unpacked(x) for x in blobs])) if blobs else np.zeros(0, U)
            bits = {(x["bucket"], x["part"]): x["bits"] for x in batch.column("bits")[i].as_py() or []} if "bits" in has else None
            yield batch.column("block")[i].as_py(), data, off, parts.field("key"), parts.field("many"), twice, bits


def _packed(names: np.ndarray) -> bytes:
    """Sorted names, byte plane after byte plane: the high planes hardly change and compress well."""
    return names.view(np.uint8).reshape(-1, 8).T.tobytes()


def _unpacked(raw: bytes) -> np.ndarray:
    return np.frombuffer(raw, np.uint8).reshape(8, -1).T.copy().view(U).ravel()


NAMES = "bucket long, block long, part int, names binary, own binary"
NAME_TYPES = {"bucket": pa.int64(), "block": pa.int64(), "part": pa.int32(), "names": pa.binary(), "own": pa.binary()}


def _name_rows(rows: list[tuple]) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows), NAME_TYPES.values())], list(NAME_TYPES))


def _sample_names(buckets: int, width: int, most: int):
    def run(batches):
        for block, data, off, *_ in _block_rows(batches):
            for part, low, high, local in portions(off, width, most):
                at, _text = sample_positions(local, width)
                if not len(at):
                    continue
                name = np.sort(tb.windows(tb.prefix_sums(data[low:high]), at, at + (width - PERIOD + 1)))
                first = np.concatenate(([True], name[1:] != name[:-1]))
                again = np.diff(np.append(np.flatnonzero(first), len(name))) > 1
                name = name[first]
                yield _name_rows([(b, block, part, _packed(name[x:y]), np.packbits(again[x:y]).tobytes()) for b, x, y in _runs(_dealt(name, buckets))])

    return run


def _candidates(data: np.ndarray, local: np.ndarray, twice: np.ndarray, width: int, buckets: int):
    """Suffixes of a portion that may tie, their names, and (bucket, start, end) of the runs of
    their order by bucket and name."""
    sums = tb.prefix_sums(data)
    at = tie_candidates(sums, local, twice, width)
    name = tb.windows(sums, at, at + width)
    del sums
    bucket = _dealt(tb.windows(tb.prefix_sums(data, other=True), at, at + width), buckets) if len(at) else np.zeros(0, np.int64)
    order = np.lexsort((name, bucket))
    return at[order], name[order], list(_runs(bucket[order]))


def _suffix_names(buckets: int, width: int, most: int):
    def run(batches):
        for block, data, off, _keys, _many, twice, _bits in _block_rows(batches):
            if not len(twice):
                continue
            for part, low, high, local in portions(off, width, most):
                _, name, runs = _candidates(data[low:high], local, twice, width, buckets)
                if runs:
                    yield _name_rows([(k, block, part, _packed(name[x:y]), b"") for k, x, y in runs])

    return run


def _by_bucket(batches):
    """Rows of one suffix bucket after the other; they arrive sorted by bucket."""
    now, rows = None, []
    for batch in batches:
        for r in zip(*(batch.column(c).to_pylist() for c in NAME_TYPES)):
            if r[0] != now and rows:
                yield now, rows
                rows = []
            now = r[0]
            rows.append(r)
    if rows:
        yield now, rows


def _ties(rows: list[tuple]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Sort one bucket: (names as they came, whether each comes twice, offsets of the rows)."""
    parts = [_unpacked(r[3]) for r in rows]
    name = np.concatenate(parts)
    order = np.argsort(name)
    s = name[order]
    tie = np.zeros(len(s), bool)
    same = s[1:] == s[:-1]
    tie[1:] |= same
    tie[:-1] |= same
    out = np.empty(len(s), bool)
    out[order] = tie
    return name, out, np.cumsum([0, *map(len, parts)])


def _ranked(batches):
    """Round 1: names of sample suffixes that come twice, to each block that has them."""
    for _, rows in _by_bucket(batches):
        name, tie, off = _ties(rows)
        block, found = [], []
        for r, a, b in zip(rows, off[:-1], off[1:]):
            mine = tie[a:b] | np.unpackbits(np.frombuffer(r[4], np.uint8), count=b - a).astype(bool)
            if mine.any():
                block.append(r[1])
                found.append(_packed(name[a:b][mine]))
        if block:
            yield pa.RecordBatch.from_arrays([pa.array(block, pa.int64()), pa.array(found, pa.binary())], ["block", "found"])


def _sorted_suffixes(batches):
    """Round 2: a bit for each suffix that was sent, in the order in which it was sent."""
    for bucket, rows in _by_bucket(batches):
        _, tie, off = _ties(rows)
        hit = [(r[1], bucket, r[2], np.packbits(tie[a:b]).tobytes()) for r, a, b in zip(rows, off[:-1], off[1:]) if tie[a:b].any()]
        if hit:
            types = (pa.int64(), pa.int64(), pa.int32(), pa.binary())
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*hit), types)], ["block", "bucket", "part", "bits"])


def _removed(data: np.ndarray, off: np.ndarray, many: np.ndarray, twice: np.ndarray, bits: dict, buckets: int, width: int, most: int) -> np.ndarray:
    """Which bytes of a block go."""
    gone = np.zeros(len(data), bool)
    for a in np.flatnonzero(many & (np.diff(off) >= width)):
        gone[off[a] : off[a + 1]] = True
    if bits:
        for part, low, high, local in portions(off, width, most):
            at, _, runs = _candidates(data[low:high], local, twice, width, buckets)
            edge = np.zeros(high - low + 1, np.int32)
            for k, x, y in runs:
                if (k, part) in bits:
                    hit = at[x:y][np.unpackbits(np.frombuffer(bits[k, part], np.uint8), count=y - x).astype(bool)]
                    edge[hit] += 1
                    np.add.at(edge, hit + width, -1)
            np.cumsum(edge, out=edge)
            gone[low:high] |= edge[:-1] > 0
    return gone


def _removal(buckets: int, width: int, with_text: bool, most: int):
    names = ["key", "n_bytes", "n_removed", "n_spans", "kept_sha256"] + ["kept"] * with_text

    def run(batches):
        for _block, data, off, keys, many, twice, bits in _block_rows(batches):
            gone = _removed(data, off, np.asarray(many.to_pylist(), bool), twice, bits, buckets, width, most)
            removed, spans, digests, texts = [], [], [], []
            for a, b in zip(off[:-1], off[1:]):
                own = gone[a:b]
                lost = int(np.count_nonzero(own))
                removed.append(lost)
                spans.append(int(np.count_nonzero(own[1:] & ~own[:-1])) + int(own[0]) if lost else 0)
                left = (data[a:b][~own] if lost else data[a:b]).tobytes()
                digests.append(hashlib.sha256(left).hexdigest())
                if with_text:
                    texts.append(left.decode("utf-8", "ignore"))
            cols = [keys, pa.array(np.diff(off), pa.int64()), pa.array(removed, pa.int64()), pa.array(spans, pa.int64()), pa.array(digests)]
            if with_text:
                cols.append(pa.array(texts, pa.string()))
            yield pa.RecordBatch.from_arrays(cols, names)

    return run


def _distinct_batches(batches):
    """Drop copies inside a batch before the shuffle, counting them."""
    for batch in batches:
        first: dict[bytes, int] = {}
        count: list[int] = []
        rows: list[int] = []
        for i, k in enumerate(batch.column("key").to_pylist()):
            at = first.setdefault(k, len(rows))
            if at == len(rows):
                rows.append(i)
                count.append(0)
            count[at] += 1
        yield pa.RecordBatch.from_arrays([batch.column("key").take(rows), pa.array(count, pa.int64()), batch.column("text").take(rows)], ["key", "n", "text"])


def text_key():
    return F.unhex(F.md5(text_of().cast("binary")))


def block_table(docs: DataFrame) -> tuple[str, str, int]:
    """Distinct texts in blocks (``block``, ``texts``: array of key, many, text), in a table bucketed
    by block in the shared folder: its name and path, and the bytes of all texts."""
    spark = docs.sparkSession
    total = int(docs.agg(F.coalesce(F.sum(F.octet_length(text_of())), F.lit(0)).alias("n")).first()["n"])
    blocks, buckets = max(1, -(-total // BLOCK_BYTES)), min(50_000, max(1, -(-total // BUCKET_BYTES)))
    texts = (
        docs.select(text_key().alias("key"), text_of().alias("text"))
        .mapInArrow(lean(_distinct_batches), "key binary, n long, text string")
        .withColumn("block", F.pmod(F.xxhash64("key"), F.lit(blocks)))
        .repartition(buckets, "block")
        .groupBy("block", "key").agg(F.sum("n").alias("n"), F.min("text").alias("text"))
        .groupBy("block").agg(F.collect_list(F.struct("key", (F.col("n") > 1).alias("many"), "text")).alias("texts"))
    )
    name, path = f"reachwork_blocks_{uuid.uuid4().hex}", fresh_path(spark, "suffix-blocks")
    texts.write.bucketBy(buckets, "block").option("path", path).format("parquet").saveAsTable(name)
    return name, path, total


def _buckets_of(spark: SparkSession, names: int) -> int:
    return max(int(spark.conf.get("spark.sql.shuffle.partitions")), -(-names // SORT_ROWS))


def _in_buckets(named: DataFrame, buckets: int, run, schema: str) -> DataFrame:
    """As many tasks as buckets, so that tasks stay small as the corpus grows."""
    return named.repartition(buckets, "bucket").sortWithinPartitions("bucket", "block", "part").mapInArrow(lean(run), schema)


def repeated_texts(docs: DataFrame, width: int = WIDTH, with_text: bool = False, most: int = PORTION_BYTES) -> DataFrame:
    """For each distinct text: ``key, n_bytes, n_removed, n_spans, kept_sha256`` (and
    ``kept``, without the characters that a removal cut in two), staged; the blocks are deleted."""
    if width <= PERIOD:
        raise ValueError(f"width must be over {PERIOD}")
    spark = docs.sparkSession
    name, path, total = block_table(docs)
    blocks = spark.table(name)
    buckets = _buckets_of(spark, total * len(COVER) // PERIOD)
    sample = blocks.mapInArrow(lean(_sample_names(buckets, width, most)), NAMES)
    ranks = _in_buckets(sample, buckets, _ranked, "block long, found binary").groupBy("block").agg(F.collect_list("found").alias("twice"))
    ranks = stage(ranks, "suffix-ranks")
    told = blocks.hint("merge").join(ranks, "block", "left")
    buckets = _buckets_of(spark, total // 4)  # of suffixes that may tie
    suffixes = told.mapInArrow(lean(_suffix_names(buckets, width, most)), NAMES)
    ties = _in_buckets(suffixes, buckets, _sorted_suffixes, "block long, bucket long, part int, bits binary")
    ties = stage(ties.groupBy("block").agg(F.collect_list(F.struct("bucket", "part", "bits")).alias("bits")), "suffix-ties")
    schema = "key binary, n_bytes long, n_removed long, n_spans long, kept_sha256 string" + ", kept string" * with_text
    found = told.join(ties, "block", "left").mapInArrow(lean(_removal(buckets, width, with_text, most)), schema)
    if with_text:
        found = found.where("n_removed > 0")
    found = stage(found, "suffix-removed")
    spark.sql(f"DROP TABLE IF EXISTS {name}")
    drop_path(spark, path)
    return found


def repeated_spans(docs: DataFrame, width: int = WIDTH) -> DataFrame:
    """One row a document: ``doc_id, n_bytes, n_removed, n_spans, kept_sha256``."""
    return docs.select("doc_id", text_key().alias("key")).join(repeated_texts(docs, width), "key").drop("key")


def remove_repeats(docs: DataFrame, width: int = WIDTH) -> DataFrame:
    """``docs`` with what is left of each text; characters cut in two by a removal go too."""
    key, kept = fresh_names(docs.columns, "_key", "_kept")
    found = repeated_texts(docs, width, with_text=True).select(F.col("key").alias(key), F.col("kept").alias(kept))
    out = docs.withColumn(key, text_key()).join(found, key, "left")
    return out.withColumn("text", F.coalesce(kept, "text")).drop(key, kept)
