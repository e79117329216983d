"""Near-duplicate documents by weighted minwise signatures from hashed darts.

A document is the weighted set of its word shingles (weight: how often the shingle
occurs).  Each element owns a region of weight by rank; hashing throws unit-rate darts
into it, cut into blocks of area one, so that equal regions of two documents get the
same darts.  A dart falls on one of ``k`` coordinates, and a coordinate keeps its dart of
least rank.  Two documents agree on a coordinate with the probability of their weighted
Jaccard similarity.  Ranks are drawn only as deep as about ``k ln k`` darts a document
need; the few documents with an empty coordinate go deeper.

Bands of ``rows`` coordinates are the join key.  Inside a bucket nobody emits all pairs:
each member is compared with the bucket's leader, links are confirmed by the exact weighted
similarity of the shingle multisets, and connected components are formed.  Only buckets
that still hold several components go on: members that cannot share enough with anybody
else there leave (an exact bound), small buckets list their pairs of different components,
and large ones are compared block by block.  So in the end every pair of a bucket has been
compared, excluded by the bound, or is in one component anyway: no link that shares a band
is lost.

A document is a distinct pair of ``doc_id`` and text, so rows that share an id but not the
text are documents of their own and none is lost; rows that repeat both are one document.
Inside, the unit is the distinct text, by a number of its own.

Recall: a pair at similarity 0.8 shares a band with probability 0.99994, so practically all
pairs of the threshold are found; near copies edited more than that are not near-duplicates
here (texts at 0.55 to 0.75 are far more frequent in the sample tables than those above).

Defined results: a null text is an empty one; texts without any word have no shingle and
are alike only if equal byte for byte; equal texts are one class before anything else;
documents without an id are classed like all others (``class_id`` is null if no document of
the class has an id); extra columns are ignored by ``near_duplicates`` and kept by
``keep_representatives``, whatever their names; an empty table gives an empty result.
"""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from reachwork.llm import textbytes as tb
from reachwork.llm.common import drop_path, fresh_names, lean, stage, text_of, write_stage
from reachwork.llm.components import star_components

U = tb.U
SHINGLE_WORDS = 5
SIMILARITY = 0.8
#: With 32 bands of 6 rows a pair at similarity 0.8 shares a band with probability 0.99994.
BANDS, ROWS = 32, 6
#: A bucket of so many documents has its pairs (of different components) listed; larger ones
#: are compared block by block: so many documents, and so many shingles, against as many in a task.
SMALL_BUCKET, BLOCK_DOCS, BLOCK_SHINGLES = 64, 1024, 1 << 21


def _poisson_table() -> np.ndarray:
    """Darts in a block of area one, by the top 16 bits of a hash."""
    u = (np.arange(1 << 16) + 0.5) / (1 << 16)
    out, p, total = np.zeros(1 << 16, np.int64), math.exp(-1), math.exp(-1)
    for k in range(1, 12):
        out += u > total
        p /= k
        total += p
    return out


_DARTS = _poisson_table()


def _throw(element: np.ndarray, weight: np.ndarray, doc: np.ndarray, depth: np.ndarray, k: int, sig: np.ndarray) -> None:
    """Lower ``sig`` (documents x k, flat) by all darts of rank below ``depth[doc]``.

    Weight cells are [0, 1), [1, 2), [2, 4), [4, 8) ...; in a cell of width w, a block is
    w wide and 1/w high.
    """
    cell, top = 0, float(weight.max()) if len(weight) else 0.0
    low, width = 0.0, 1.0
    while low < top:
        has = slice(None) if not cell else np.flatnonzero(weight > low)
        e, w, d = element[has], weight[has], doc[has]
        deep = depth[d]
        blocks = np.ceil(deep * width).astype(np.int64)
        total = int(blocks.sum())
        row = np.repeat(np.arange(len(e)), blocks)
        block = np.arange(total) - np.repeat(np.cumsum(blocks) - blocks, blocks)
        h = tb.mix(e[row] + block.astype(U) * U(0xD1342543DE82EF95) + U((cell + 1) * 0xA0761D6478BD642F & 2**64 - 1))
        darts = _DARTS[(h >> U(48)).astype(np.int64)]
        pick = np.repeat(np.arange(total), darts)
        nth = np.arange(len(pick)) - np.repeat(np.cumsum(darts) - darts, darts)
        g = tb.mix(h[pick] + (nth + 1).astype(U) * U(0x8EBC6AF09C88C6E3))
        row = row[pick]
        rank = (block[pick] + (g >> U(40)).astype(np.float64) * 2.0**-24) / width
        keep = rank < deep[row]
        if width > 1 or np.any(w < low + width):
            place = low + width * ((g >> U(16)) & U(0xFFFFFF)).astype(np.float64) * 2.0**-24
            keep &= place < w[row]
        g, row, rank = g[keep], row[keep], rank[keep]
        where = tb.mix(g)
        coordinate = d[row] * k + ((where >> U(32)) * U(k) >> U(32)).astype(np.int64)
        # rank in the high 40 bits, the dart's own hash in the low 24
        scaled = np.minimum(rank * 2.0**20, 2.0**40 - 1).astype(U)
        np.minimum.at(sig, coordinate, (scaled << U(24)) | (where & U(0xFFFFFF)))
        low, width, cell = low + width, (low + width if cell else 1.0), cell + 1


_EMPTY = U(2**64 - 1)


def signatures(element: np.ndarray, weight: np.ndarray, offsets: np.ndarray, k: int) -> np.ndarray:
    """Signatures (documents x k) of weighted sets; an empty set's is all ones."""
    n = len(offsets) - 1
    sig = np.full(n * k, _EMPTY, U)
    size = np.diff(offsets)
    doc = np.repeat(np.arange(n), size)
    mass = np.bincount(doc, weight, n) if len(doc) else np.zeros(n)
    depth = np.where(mass > 0, (k * math.log(k) + 2 * k) / np.maximum(mass, 1e-9), 0.0)
    todo = np.flatnonzero(mass > 0)
    while len(todo):
        if len(todo) == n:
            e, w, d = element, weight, doc
        else:
            own = np.isin(doc, todo)
            e, w, d = element[own], weight[own], doc[own]
        _throw(e, w, d, depth, k, sig)
        todo = todo[(sig.reshape(n, k)[todo] == _EMPTY).any(axis=1)]
        depth[todo] *= 2
    return sig.reshape(n, k)


def weighted_sets(data: np.ndarray, offsets: np.ndarray, width: int = SHINGLE_WORDS) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Sorted distinct shingles of each text, how often each occurs, and offsets."""
    sh, off = tb.shingles(data, offsets, width)
    parts, counts, sizes = [], [], [0]
    for a, b in zip(off[:-1], off[1:]):
        x = np.sort(sh[a:b])
        if len(x):
            new = np.flatnonzero(np.concatenate(([True], x[1:] != x[:-1])))
            parts.append(x[new])
            counts.append(np.diff(np.append(new, len(x))))
            sizes.append(len(new))
        else:
            sizes.append(0)
    if not parts:
        return np.zeros(0, U), np.zeros(0), np.cumsum(sizes)
    return np.concatenate(parts), np.concatenate(counts).astype(np.float64), np.cumsum(sizes)


def band_keys(sig: np.ndarray, bands: int, rows: int) -> np.ndarray:
    """One 64-bit key for each band of a signature, different bands never meeting."""
    x = sig.reshape(len(sig), bands, rows)
    out = np.zeros((len(sig), bands), U)
    for j in range(rows):
        out = tb.mix(out + x[:, :, j] * tb._FACTORS[j])
    return tb.mix(out + (np.arange(bands, dtype=U) + U(1)) * U(0x9E3779B97F4A7C15))


#: Bytes and texts in one numpy step: a fixed bound of memory, whatever the batch.
STEP_BYTES, STEP_TEXTS = 1 << 18, 128


def _signature_batches(bands: int, rows: int, width: int):
    def run(batches):
        for batch in batches:
            data, off = tb.text_bytes(batch.column("text"))
            keys, some = [], []
            for a, b in tb.portions(off, STEP_BYTES, STEP_TEXTS):
                el, w, so = weighted_sets(data[off[a] : off[b]], off[a : b + 1] - off[a], width)
                keys.append(band_keys(signatures(el, w, so, bands * rows), bands, rows))
                some.append(np.diff(so) > 0)
            k = np.concatenate(keys) if keys else np.zeros((0, bands), U)
            has = np.concatenate(some) if some else np.zeros(0, bool)
            k = k[has]
            lists = pa.ListArray.from_arrays(pa.array(np.concatenate(([0], np.cumsum(np.where(has, bands, 0)))).astype(np.int32)), pa.array(k.astype(np.int64).ravel()))
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), batch.column("text_key"), lists], ["doc_id", "text_key", "bands"])

    return run


def text_key():
    return F.unhex(F.md5(text_of().cast("binary")))


def signature_table(docs: DataFrame, bands: int = BANDS, rows: int = ROWS, width: int = SHINGLE_WORDS) -> DataFrame:
    """``doc_id, text_key`` (digest of the text) and ``bands`` (band keys; none without words)."""
    src = docs.select("doc_id", text_key().alias("text_key"), text_of().alias("text"))
    return src.mapInArrow(lean(_signature_batches(bands, rows, width)), "doc_id long, text_key binary, bands array<long>")


def _set_batches(width: int):
    def run(batches):
        for batch in batches:
            data, off = tb.text_bytes(batch.column("text"))
            h, c, m = [], [], []
            for a, b in tb.portions(off, STEP_BYTES, STEP_TEXTS):
                el, w, so = weighted_sets(data[off[a] : off[b]], off[a : b + 1] - off[a], width)
                for x, y in zip(so[:-1], so[1:]):
                    h.append(el[x:y].tobytes())
                    # counts only where some shingle comes twice
                    c.append(b"" if not np.any(w[x:y] > 1) else w[x:y].astype(np.uint32).tobytes())
                    m.append(int(w[x:y].sum()))
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(h, pa.binary()), pa.array(c, pa.binary()), pa.array(m, pa.int64())], ["doc_id", "h", "c", "m"])

    return run


def _element_batches(batches):
    for batch in batches:
        for d, h, c in zip(*(batch.column(n).to_pylist() for n in ("doc_id", "h", "c"))):
            x = np.frombuffer(h, np.int64)
            w = np.frombuffer(c, np.uint32).astype(np.int64) if c else np.ones(len(x), np.int64)
            yield pa.RecordBatch.from_arrays([pa.array(x), pa.array(w), pa.array(np.full(len(x), d))], ["element", "w", "doc"])


def _with_bounds(waiting: DataFrame, sets: DataFrame) -> DataFrame:
    """``waiting`` with each document's mass ``m`` and ``f``, the mass of its elements that some
    other waiting document has too: what it can share with any partner at most."""
    mine = sets.join(waiting.select(F.col("doc").alias("doc_id")).distinct(), "doc_id", "left_semi")
    alone = (
        mine.select("doc_id", "h", "c").mapInArrow(lean(_element_batches), "element long, w long, doc long")
        .groupBy("element").agg(F.count("*").alias("n"), F.min("doc").alias("doc"), F.sum("w").alias("w")).where("n = 1")
        .groupBy("doc").agg(F.sum("w").alias("alone"))
    )
    free = mine.select(F.col("doc_id").alias("doc"), "m").join(alone, "doc", "left").select("doc", "m", (F.col("m") - F.coalesce("alone", F.lit(0))).alias("f"))
    return waiting.join(free, "doc")


def _may_reach(least: float, left: str, right: str):
    """Whether two documents can be similar enough, by what they can share at most."""
    share = F.least(F.col(f"f{left}"), F.col(f"f{right}"))
    return share >= (F.col(f"m{left}") + F.col(f"m{right}")) * (least / (1 + least)) - 1e-9


def similarity(h1: bytes, c1: bytes, h2: bytes, c2: bytes) -> float:
    """Weighted Jaccard similarity of two sorted multisets."""
    a, b = np.frombuffer(h1, U), np.frombuffer(h2, U)
    if not len(a) or not len(b):
        return 0.0
    at = np.minimum(np.searchsorted(b, a), len(b) - 1)
    hit = b[at] == a
    if not c1 and not c2:
        both, total = float(hit.sum()), float(len(a) + len(b))
    else:
        x = np.frombuffer(c1, np.uint32).astype(np.float64) if c1 else np.ones(len(a))
        y = np.frombuffer(c2, np.uint32).astype(np.float64) if c2 else np.ones(len(b))
        both, total = float(np.minimum(x[hit], y[at[hit]]).sum()), float(x.sum() + y.sum())
    return both / (total - both)


def _similar_batches(least: float):
    def run(batches):
        for batch in batches:
            h1, c1, h2, c2 = (batch.column(n) for n in ("h1", "c1", "h2", "c2"))
            ok = [similarity(h1[i].as_py(), c1[i].as_py(), h2[i].as_py(), c2[i].as_py()) >= least for i in range(batch.num_rows)]
            keep = pa.array(ok, pa.bool_())
            yield pa.RecordBatch.from_arrays([batch.column("a").filter(keep), batch.column("b").filter(keep)], ["a", "b"])

    return run


def _confirm(pairs: DataFrame, sets: DataFrame, least: float) -> DataFrame:
    """Those (a, b) whose documents are similar enough; each side joined on its own key."""
    one = pairs.join(sets.select(F.col("doc_id").alias("a"), F.col("h").alias("h1"), F.col("c").alias("c1")), "a")
    two = one.join(sets.select(F.col("doc_id").alias("b"), F.col("h").alias("h2"), F.col("c").alias("c2")), "b")
    return two.mapInArrow(lean(_similar_batches(least)), "a long, b long")


def _crowded(members: DataFrame, sets: DataFrame, least: float) -> DataFrame:
    """Links between components inside large buckets, without listing pairs.

    Buckets that share documents form a group; its documents are dealt to blocks, and each
    pair of blocks is compared in a task of its own, which returns only links that join
    components it has not joined yet.  Work grows with the square of a group, as it must
    where hundreds of texts are almost, but not quite, similar enough; rows do not."""
    hung = members.where("doc != first").select(F.col("doc").alias("a"), F.col("first").alias("b"))
    group = star_components(hung)
    docs = members.select("doc", "r", "m", "f").distinct().join(group.select(F.col("node").alias("doc"), F.col("root").alias("g")), "doc")
    size = docs.groupBy("g").agg(F.greatest(F.ceil(F.count("*") / BLOCK_DOCS), F.ceil(F.sum("m") / BLOCK_SHINGLES)).cast("long").alias("nb"))
    dealt = docs.join(size, "g").withColumn("k", F.pmod(F.xxhash64("doc"), F.col("nb")))
    full = dealt.join(sets.select(F.col("doc_id").alias("doc"), "h", "c"), "doc")
    tasks = full.withColumn("o", F.explode(F.sequence(F.lit(0).cast("long"), F.col("nb") - 1))).select(
        "g", F.least("k", "o").alias("i"), F.greatest("k", "o").alias("j"), "k", "doc", "r", "m", "f", "h", "c",
    )
    return tasks.repartition("g", "i", "j").sortWithinPartitions("g", "i", "j").mapInArrow(lean(_block_links(least)), "a long, b long")


def _block_links(least: float):
    def links(rows: list[tuple]):
        """Links of one pair of blocks; rows: (g, i, j, k, doc, r, m, f, h, c)."""
        _, i, j = rows[0][:3]
        left = [r for r in rows if r[3] == i]
        right = left if i == j else [r for r in rows if r[3] == j]
        if not left or not right:
            return
        tok = [np.frombuffer(r[8], U) for r in right]
        wgt = [np.frombuffer(r[9], np.uint32).astype(np.float64) if r[9] else np.ones(len(t)) for r, t in zip(right, tok)]
        owner = np.repeat(np.arange(len(right)), [len(t) for t in tok])
        every, weight = np.concatenate(tok), np.concatenate(wgt)
        order = np.argsort(every, kind="stable")
        every, weight, owner = every[order], weight[order], owner[order]
        mass, free, doc = (np.array([r[n] for r in right], np.float64 if n < 8 and n > 5 else np.int64) for n in (6, 7, 4))
        up: dict[int, int] = {}

        def top(x: int) -> int:
            while up.get(x, x) != x:
                x = up[x]
            return x

        roots = [r[5] for r in right]
        for a in left:
            mine = top(a[5])
            can = np.minimum(free, a[7]) >= (mass + a[6]) * (least / (1 + least)) - 1e-9
            if i == j:
                can &= doc < a[4]
            can &= np.array([top(r) != mine for r in roots])
            if not can.any():
                continue
            t = np.frombuffer(a[8], U)
            w = np.frombuffer(a[9], np.uint32).astype(np.float64) if a[9] else np.ones(len(t))
            lo, hi = np.searchsorted(every, t, "left"), np.searchsorted(every, t, "right")
            n = hi - lo
            at = np.repeat(lo - np.cumsum(n) + n, n) + np.arange(int(n.sum()))
            share = np.bincount(owner[at], np.minimum(np.repeat(w, n), weight[at]), len(right))
            for b in np.flatnonzero(can & (share >= least * (mass + a[6] - share) - 1e-9)):
                if top(roots[b]) != top(a[5]):
                    up[top(roots[b])] = top(a[5])
                    yield max(a[4], int(doc[b])), min(a[4], int(doc[b]))

    names = ("g", "i", "j", "k", "doc", "r", "m", "f", "h", "c")

    def out(rows: list[tuple]) -> pa.RecordBatch:
        found = list(links(rows))
        return pa.RecordBatch.from_arrays([pa.array([x[0] for x in found], pa.int64()), pa.array([x[1] for x in found], pa.int64())], ["a", "b"])

    def run(batches):
        rows: list[tuple] = []
        for batch in batches:
            for r in zip(*(batch.column(n).to_pylist() for n in names)):
                if rows and r[:3] != rows[0][:3]:
                    yield out(rows)
                    rows = []
                rows.append(r)
        if rows:
            yield out(rows)

    return run


def near_duplicates(docs: DataFrame, least: float = SIMILARITY, bands: int = BANDS, rows: int = ROWS, width: int = SHINGLE_WORDS) -> DataFrame:
    """One row a document: ``doc_id, text_key`` (digest of its text), ``class_id`` (least id of its
    class), ``class_size`` (rows), ``copies`` (rows with its very text) and ``kept``: true for the
    one document of each class that stands for it (the least id, null last; then the least digest)."""
    spark = docs.sparkSession
    signed = stage(signature_table(docs, bands, rows, width), "dart-signatures")
    # all rows of a text have the same bands; the numbers of texts are fixed by writing them
    text = signed.groupBy("text_key").agg(F.min("doc_id").alias("rep"), F.count("*").alias("copies"), F.first("bands").alias("bands"))
    text = stage(text.withColumn("node", F.monotonically_increasing_id()), "dart-texts")

    # buckets with two texts at least; a text that is one of many copies enters once
    entry = text.select(F.explode("bands").alias("bucket"), F.col("node").alias("doc"))
    crowd = entry.groupBy("bucket").agg(F.min("doc").alias("leader"), F.max("doc").alias("last")).where("leader < last")
    opened = stage(entry.join(crowd.select("bucket", "leader"), "bucket"), "dart-buckets")

    # the text of one row a busy node: the one with the id that stands for it
    busy = text.select("text_key", "rep", "node").join(opened.select(F.col("doc").alias("node")).distinct(), "node")
    one = docs.select("doc_id", text_key().alias("key"), text_of().alias("text"))
    found = one.join(busy, (F.col("key") == F.col("text_key")) & F.col("doc_id").eqNullSafe(F.col("rep"))).select(F.col("node").alias("doc_id"), "text")
    sets = stage(found.mapInArrow(lean(_set_batches(width)), "doc_id long, h binary, c binary, m long").dropDuplicates(["doc_id"]), "dart-sets")

    # first the leader with which a document shares most bands, then its other leaders
    met = stage(opened.where("doc != leader").groupBy(F.col("doc").alias("a"), F.col("leader").alias("b")).agg(F.count("*").alias("shared")), "dart-leaders")
    best = met.groupBy("a").agg(F.max_by("b", F.struct("shared", -F.col("b"))).alias("b"))
    links = write_stage(_confirm(best, sets, least), "dart-links")
    comp_path = write_stage(star_components(spark.read.parquet(links)), "dart-components")
    drop_path(spark, links)

    def root(df: DataFrame, col: str, out: str) -> DataFrame:
        r = spark.read.parquet(comp_path).select(F.col("node").alias(col), F.col("root").alias(out))
        return df.join(r, col, "left").withColumn(out, F.coalesce(out, col))

    def add(pairs: DataFrame, confirmed: bool = False) -> None:
        """Confirm pairs of different components, and join the components of new links."""
        nonlocal comp_path
        if not confirmed:
            pairs = _confirm(root(root(pairs, "a", "ra"), "b", "rb").where("ra != rb").select("a", "b"), sets, least)
        links = write_stage(pairs, "dart-links")
        new = root(root(spark.read.parquet(links), "a", "ra"), "b", "rb").select(F.col("ra").alias("a"), F.col("rb").alias("b"))
        forest = spark.read.parquet(comp_path).select(F.col("node").alias("a"), F.col("root").alias("b"))
        old, comp_path = comp_path, write_stage(star_components(forest.unionByName(new)), "dart-components")
        drop_path(spark, old)
        drop_path(spark, links)

    add(met.select("a", "b").join(best, ["a", "b"], "left_anti"))

    # then the buckets that still hold several components: one with a member apart from its
    # leader.  Members that cannot share enough with anybody there leave first (exact bound).
    apart = root(root(met.select("a", "b"), "a", "ra"), "b", "rb").where("ra != rb").select(F.col("a").alias("doc"), F.col("b").alias("leader"))
    mixed = opened.join(apart, ["doc", "leader"], "left_semi").select("bucket").distinct()
    waiting = stage(root(opened.join(mixed, "bucket").select("bucket", "doc"), "doc", "r"), "dart-waiting")
    if not waiting.isEmpty():
        able = _with_bounds(waiting, sets).where(F.col("f") >= F.col("m") * least - 1e-9)
        able = stage(able, "dart-waiting")
        size = able.groupBy("bucket").agg(F.min("r").alias("lo"), F.max("r").alias("hi"), F.min("doc").alias("first"), F.count("*").alias("n")).where("lo < hi")
        able = stage(able.join(size.select("bucket", "first", "n"), "bucket"), "dart-waiting")
        few = able.where(F.col("n") <= SMALL_BUCKET)
        one = few.select("bucket", F.col("doc").alias("a"), F.col("r").alias("r1"), F.col("m").alias("m1"), F.col("f").alias("f1"))
        two = few.select(F.col("bucket").alias("bucket2"), F.col("doc").alias("b"), F.col("r").alias("r2"), F.col("m").alias("m2"), F.col("f").alias("f2"))
        pairs = one.join(two, (F.col("bucket") == F.col("bucket2")) & (F.col("r1") != F.col("r2")) & (F.col("a") > F.col("b")) & _may_reach(least, "1", "2"))
        add(stage(pairs.select("a", "b").distinct(), "dart-pairs"))
        many = able.where(F.col("n") > SMALL_BUCKET)
        if not many.isEmpty():
            add(_crowded(root(many.drop("r"), "doc", "r"), sets, least), confirmed=True)

    by_text = root(text.drop("bands"), "node", "root")
    first = F.min(F.struct(F.col("rep").isNull().alias("none"), "rep", "text_key"))
    classes = by_text.groupBy("root").agg(F.min("rep").alias("class_id"), F.sum("copies").alias("class_size"), first.alias("first"))
    by_text = by_text.join(classes, "root").select("text_key", "class_id", "class_size", "copies", "first")
    stands = F.col("doc_id").eqNullSafe(F.col("first.rep")) & (F.col("text_key") == F.col("first.text_key"))
    return signed.select("doc_id", "text_key").distinct().join(by_text, "text_key").select("doc_id", "text_key", "class_id", "class_size", "copies", stands.alias("kept"))


def keep_representatives(docs: DataFrame, classes: DataFrame) -> DataFrame:
    """The documents that stay: one of each class.  Of rows that repeat its id and text, the one
    with the least other columns stays."""
    key, keep_id, keep_key = fresh_names(docs.columns, "_key", "_keep_id", "_keep_key")
    keep = classes.where("kept").select(F.col("doc_id").alias(keep_id), F.col("text_key").alias(keep_key))
    keyed = docs.withColumn(key, text_key())
    named = keyed.join(keep, (F.col(key) == F.col(keep_key)) & F.col("doc_id").eqNullSafe(F.col(keep_id)), "left_semi")
    plain = [f.name for f in docs.schema.fields if f.name not in ("doc_id", "text") and "map<" not in f.dataType.simpleString() and "variant" not in f.dataType.simpleString()]
    whole = F.struct(*[F.col(f"`{c}`") for c in docs.columns])
    least = F.min_by(whole, F.struct(*[F.col(f"`{c}`") for c in plain])) if plain else F.first(whole)
    return named.groupBy("doc_id", key).agg(least.alias(key + "_row")).select(f"{key}_row.*")
