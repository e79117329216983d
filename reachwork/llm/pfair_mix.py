"""Mixing sources to target weights by proportionate-fair scheduling (native).

Each source is cut into blocks of documents.  With target weight ``w``, its ``j``-th block
is released at slot ``floor(j / w)`` and due at slot ``ceil((j + 1) / w)``; earliest
deadline first over the released blocks fills one slot after the other, and keeps every
source within less than one block of ``w`` times the slots so far.

Weights are exact: brought to whole numbers ``a`` with sum ``N``, release and due slots are
quotients of whole numbers, and the schedule repeats after ``N`` slots.  One period is
computed on the driver (a heap over the released blocks; it sees block counts by source,
never documents), and every block finds its slot by arithmetic: period number times period
length plus its place in the period.  When a source runs out, the shares of the others are
scaled up and a new phase begins with a period of its own; there are at most as many
phases as sources.  A period or a phase of at most ``RESOLUTION`` slots is exact for any
weights.  Only where both are longer are weights rounded, to whole shares of ``RESOLUTION``
(one share a source at least).  The driver's memory and time grow with the number of
sources times the phases and with the slots of their periods, not with the documents.

Documents are numbered inside their source in two levels (buckets by the first digits of a
digest of the id, then row numbers inside a bucket), so that a source with a third of all
rows is not sorted in one task.

Defined results: a null source is a source of its own; documents of a source come in the
order of the MD5 digest of their id (a null one as the empty text), equal ids in the order of
a hash of the row; repeated rows are documents of their own; sources with a target weight but
no rows get no slot, sources with rows but no given weight, and weights that are not
positive, are refused; an empty table gives an empty result; extra columns are kept,
unless named like an output (``block``, ``slot``, ``position``), which then wins.
"""

from __future__ import annotations

import heapq
from collections.abc import Iterator
from fractions import Fraction
from math import gcd, isqrt, lcm

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from reachwork.llm.common import fresh_names

#: Slots of a period that weights are exact up to, whatever they are.
RESOLUTION = 1 << 20
#: Documents in a block.
BLOCK_DOCS = 4
#: Documents of one source that one task numbers, about.
BUCKET_ROWS = 100_000
#: Numbers in the schedule's table up to which it is broadcast (8 MB).
BROADCAST_SLOTS = 1 << 20


def exact_weight(w) -> Fraction:
    """A float counts as the simple fraction that it is nearest to, or else as its shortest decimal."""
    if not isinstance(w, float):
        return Fraction(w)
    simple = Fraction(w).limit_denominator(RESOLUTION)
    return simple if float(simple) == w else Fraction(str(w))


def whole_weights(weights: dict) -> dict:
    """Whole numbers in the proportions of ``weights``."""
    exact = {s: exact_weight(w) for s, w in weights.items()}
    if bad := [s for s, w in exact.items() if w <= 0]:
        raise ValueError(f"weights must be positive: {bad[:5]}")
    bottom = lcm(*(w.denominator for w in exact.values()))
    out = {s: int(w * bottom) for s, w in exact.items()}
    top = gcd(*out.values())
    return {s: w // top for s, w in out.items()}


def quantize(weights: dict, shares: int = RESOLUTION) -> dict:
    """Whole shares that sum to the period, by largest remainders; each source gets one at least.

    With more sources than shares the period is as long as the sources are many."""
    shares = max(shares, len(weights))
    total = sum(Fraction(w) for w in weights.values())
    exact = {s: Fraction(w) * shares / total for s, w in weights.items()}
    out = {s: max(1, int(x)) for s, x in exact.items()}
    while spare := shares - sum(out.values()):
        step = 1 if spare > 0 else -1
        able = [s for s in out if step > 0 or out[s] > 1]
        for s in sorted(able, key=lambda s: (step * (out[s] - exact[s]), s))[: abs(spare)]:
            out[s] += step
    return out


def root_weights(sizes: dict) -> dict:
    """Targets between proportional and equal: the whole square root of a source's size."""
    return {s: max(1, isqrt(n)) for s, n in sizes.items()}


def deadline_first(shares: list[int]) -> Iterator[int]:
    """Which source (by index) has each slot of a period: earliest deadline first among the
    released blocks, ties to the smaller index."""
    n = sum(shares)
    done = [0] * len(shares)
    ready = [(-(-n // a), i) for i, a in enumerate(shares)]  # block 0 is released at slot 0
    heapq.heapify(ready)
    waiting: list[tuple[int, int]] = []
    for t in range(n):
        while waiting and waiting[0][0] <= t:
            _, i = heapq.heappop(waiting)
            heapq.heappush(ready, (-(-(done[i] + 1) * n // shares[i]), i))
        _, i = heapq.heappop(ready)
        done[i] += 1
        # the next block j is released at floor(j n / a) and due at ceil((j + 1) n / a)
        heapq.heappush(waiting, (done[i] * n // shares[i], i))
        yield i


def phases(blocks: dict, weights: dict, resolution: int = RESOLUTION) -> list[tuple]:
    """Rows (source, first block, first slot, period length, shares of the source, its slots in
    a period, as far as the phase needs them)."""
    left, begun, t0, out = {s: n for s, n in blocks.items() if n > 0}, dict.fromkeys(blocks, 0), 0, []
    while left:
        order = sorted(left)
        parts = whole_weights({s: weights[s] for s in order})
        if sum(parts.values()) > resolution < sum(left.values()):
            parts = quantize(parts, resolution)
        size = sum(parts.values())
        own: dict = {s: [] for s in order}
        end = None
        for t, i in enumerate(deadline_first([parts[s] for s in order])):
            own[order[i]].append(t)
            if len(own[order[i]]) == left[order[i]]:
                end = t
                break
        if end is None:
            # the phase ends with the slot of the first last block
            end = min((left[s] - 1) // parts[s] * size + own[s][(left[s] - 1) % parts[s]] for s in order)
        for s in order:
            used = (end + 1) // size * parts[s] + sum(t < (end + 1) % size for t in own[s])
            if used:
                out.append((s, begun[s], t0, size, parts[s], own[s]))
            begun[s] += used
            left[s] -= used
        left = {s: n for s, n in left.items() if n > 0}
        t0 += end + 1
    return out


def source_key(source: str) -> Column:
    """A key without nulls: the null source is the empty string, others begin with ``=``."""
    return F.coalesce(F.concat(F.lit("="), F.col(source).cast("string")), F.lit(""))


def number_in_source(docs: DataFrame, source: str, rows: int, key: str, number: str) -> DataFrame:
    """``docs`` with ``key`` (of the source) and ``number`` (in it, from 0), in the order of the
    digest of ``doc_id`` (if there is one) and a hash of the row.

    Rows move once, to their bucket; the offsets of the buckets are a small table."""
    digits = 2
    while 16**digits * BUCKET_ROWS < rows:
        digits += 1
    bucket, count, base, first, row = fresh_names([*docs.columns, key, number], "_b", "_c", "_base", "_f", "_o")
    row_hash = F.xxhash64(*docs.columns)
    named = F.coalesce(F.col("doc_id").cast("string"), F.lit("")) if "doc_id" in docs.columns else row_hash.cast("string")
    digest = F.md5(named.cast("binary"))
    salted = docs.select("*", source_key(source).alias(key), F.substring(digest, 1, digits).alias(bucket), row_hash.alias(row), F.unhex(digest).alias(first))
    before = (
        salted.groupBy(key, bucket).agg(F.count("*").alias(count))
        .withColumn(base, F.sum(count).over(Window.partitionBy(key).orderBy(bucket)) - F.col(count))
        .select(key, bucket, base)
    )
    rank = F.row_number().over(Window.partitionBy(key, bucket).orderBy(first, row))
    return salted.join(before, [key, bucket]).withColumn(number, (F.col(base) + rank - 1).cast("long")).drop(bucket, base, row, first)


def mix_sources(docs: DataFrame, weights: dict | None = None, source: str = "source", block_docs: int = BLOCK_DOCS, shares: int = RESOLUTION) -> DataFrame:
    """Every row of ``docs`` with ``block`` (in its source), ``slot`` (its block's, from 0) and
    ``position`` (its place in the mixed order: slot, then place in the block; gaps only
    behind a source's last block).  ``weights``: targets by source; square roots of the
    sizes if left out.  ``shares``: slots up to which any weights are exact."""
    spark = docs.sparkSession
    docs = docs.drop("block", "slot", "position")
    sizes = {r["s"]: int(r["n"]) for r in docs.groupBy(source_key(source).alias("s")).agg(F.count("*").alias("n")).collect()}  # a row a source
    if weights is None:
        weights = root_weights(sizes)
    else:
        weights = {"" if s is None else f"={s}": w for s, w in weights.items()}
    if missing := [s for s in sizes if s not in weights]:
        raise ValueError(f"no target weight for {missing[:5]}")
    by_source: dict = {}
    for s, *phase in phases({s: -(-n // block_docs) for s, n in sizes.items()}, weights, shares):
        by_source.setdefault(s, []).append(tuple(phase))
    key, number, phase_list, p = fresh_names(docs.columns, "_s", "_n", "_phases", "_p")
    table = spark.createDataFrame(
        [(s, sorted(v)) for s, v in by_source.items()],
        f"{key} string, {phase_list} array<struct<first:long,t0:long,size:long,share:long,slots:array<int>>>",
    )
    if sum(5 + len(x[-1]) for v in by_source.values() for x in v) <= BROADCAST_SLOTS:
        table = F.broadcast(table)
    j = F.col("block") - F.col(f"{p}.first")
    slot = F.col(f"{p}.t0") + F.floor(j / F.col(f"{p}.share")) * F.col(f"{p}.size") + F.get(F.col(f"{p}.slots"), F.pmod(j, F.col(f"{p}.share")).cast("int"))
    return (
        number_in_source(docs, source, sum(sizes.values()), key, number)
        .withColumn("block", F.floor(F.col(number) / block_docs).cast("long"))
        .join(table, key)
        .withColumn(p, F.element_at(F.filter(phase_list, lambda x: x["first"] <= F.col("block")), -1))
        .withColumn("slot", slot.cast("long"))
        .withColumn("position", F.col("slot") * block_docs + F.pmod(F.col(number), F.lit(block_docs)))
        .drop(number, key, phase_list, p)
    )


def deviation(mixed: DataFrame, source: str = "source") -> DataFrame:
    """For each source of a mixed table: blocks, first and last slot (a small report)."""
    return mixed.groupBy(source).agg(
        F.count_distinct("block").alias("blocks"), F.min("slot").alias("first_slot"), F.max("slot").alias("last_slot"), F.count("*").alias("rows"),
    )
