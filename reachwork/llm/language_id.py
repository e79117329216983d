"""Language identification by Bayesian fusion of evidence.

Sources of evidence for a row: its text (byte-trigram likelihoods, learned from a bounded
sample of labelled documents), the language that its markup declares, the suffix of its
address, and what else its host holds.  Posteriors from the text alone are summed by
grouped aggregation over all rows: by declared language and by suffix (likelihoods of both
given a language) and by host, domain and in all (host prior, shrunk to the domain's,
which is shrunk to the global one).  A row's own share is taken out of its host's sums, so
it is not evidence for itself.  The posterior is the product of all four, normalised.

Defined results: null and empty texts give no text evidence, the others decide; a row
without any evidence gets the global prior; null or unknown declarations, suffixes and
hosts count as absent (no factor, no group); ties go to the first language in alphabetical
order; repeated rows are rows of their own; an empty table gives an empty result; extra
columns are kept, and those named like an output (``language, probability, text_language``)
are replaced.
"""

from __future__ import annotations

import html as html_lib
import re

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from reachwork.llm import textbytes as tb
from reachwork.llm.common import fresh_names, lean, stage, text_of

GRAMS = 1 << 16
#: Labelled documents that the text model is learned from, at most.
MAX_TRAINING_ROWS = 20_000
#: Weight of a trigram, and trigrams that count at most: neighbours repeat each other's evidence.
GRAM_WEIGHT, GRAM_LIMIT = 0.3, 200.0
#: Pseudo-rows of a parent's distribution, at host and domain, and in the likelihoods.
HOST_STRENGTH, DOMAIN_STRENGTH, LIKELIHOOD_STRENGTH = 5.0, 20.0, 2.0

_FOLD = np.full(256, 0x20, np.uint8)
for _c in range(256):
    if chr(_c).isalpha() and _c < 128:
        _FOLD[_c] = ord(chr(_c).lower())
    elif _c >= 128:
        _FOLD[_c] = _c

_HIDDEN = re.compile(r"<(script|style)\b", re.I | re.A)
_ENDS = {"script": re.compile(r"</script\s*>", re.I), "style": re.compile(r"</style\s*>", re.I)}


def visible_text(page: str) -> str:
    """A page's text without markup, scripts, styles and comments.

    One pass: an end that is not found once is not looked for again, so the time is linear in
    the page, whatever it holds.  What has no end is cut like a plain tag; behind the last ``>``
    everything is text."""
    out, at, missing = [], 0, set()

    def end(kind: str, start: int) -> int:
        """Behind the first end of ``kind`` from ``start`` on, or -1."""
        if kind in missing:
            return -1
        if kind in _ENDS:
            m = _ENDS[kind].search(page, start)
            found = m.end() if m else -1
        else:
            found = page.find(kind, start)
            found += len(kind) if found >= 0 else 0
        if found < 0:
            missing.add(kind)
        return found

    while (i := page.find("<", at)) >= 0:
        stop = -1
        if page.startswith("<!--", i):
            stop = end("-->", i + 4)
        elif m := _HIDDEN.match(page, i):
            stop = end(m.group(1).lower(), m.end())
        if stop < 0:
            stop = end(">", i + 1)
        if stop < 0:
            break
        out += [page[at:i], " "]
        at = stop
    return html_lib.unescape("".join(out) + page[at:])


def _grams(data: np.ndarray) -> np.ndarray:
    x = _FOLD[data].astype(np.uint32)
    if len(x) < 3:
        return np.zeros(0, np.int64)
    h = (x[:-2] * np.uint32(0x9E3779B1)) ^ (x[1:-1] * np.uint32(0x85EBCA77)) ^ (x[2:] * np.uint32(0xC2B2AE3D))
    h ^= h >> np.uint32(15)
    return ((h * np.uint32(0x27D4EB2F)) >> np.uint32(16)).astype(np.int64)


def _gram_counts(batches):
    seen: dict[str, np.ndarray] = {}
    for batch in batches:
        data, off = tb.text_bytes(batch.column("text"))
        for i, lang in enumerate(batch.column("lang").to_pylist()):
            g = _grams(data[off[i] : off[i + 1]])
            total = seen.setdefault(lang, np.zeros(GRAMS, np.int64))
            np.add.at(total, g, 1)
    for lang, total in seen.items():
        hit = np.flatnonzero(total)
        yield pa.RecordBatch.from_arrays([pa.array([lang] * len(hit), pa.string()), pa.array(hit), pa.array(total[hit])], ["lang", "gram", "n"])


class TextModel:
    """Log-likelihoods of hashed trigrams, a row for each language."""

    def __init__(self, counts: dict[str, np.ndarray]):
        self.languages = sorted(counts)
        c = np.array([counts[x] for x in self.languages], np.float64).reshape(len(self.languages), GRAMS) + 0.5
        self.table = np.ascontiguousarray(np.log(c / c.sum(axis=1, keepdims=True)).T.astype(np.float32))

    def score(self, data: np.ndarray, offsets: np.ndarray) -> np.ndarray:
        """Tempered log-likelihoods (texts x languages) relative to the best one."""
        out = np.zeros((len(offsets) - 1, len(self.languages)))
        for i in range(len(out)):
            total, n = np.zeros(len(self.languages)), 0
            for a in range(int(offsets[i]), int(offsets[i + 1]), 1 << 18):
                g = _grams(data[a : min(a + (1 << 18) + 2, int(offsets[i + 1]))])
                total += self.table[g].sum(axis=0, dtype=np.float64)
                n += len(g)
            if n:
                s = total * (GRAM_WEIGHT * min(1.0, GRAM_LIMIT / n))
                out[i] = s - s.max()
        return out


def learn_text_model(docs: DataFrame, max_rows: int = MAX_TRAINING_ROWS) -> TextModel:
    """From documents with a ``lang`` (whole texts, lowest hash of the id first)."""
    ids = docs.where(F.col("lang").isNotNull() & F.col("doc_id").isNotNull()).select("doc_id").orderBy(F.xxhash64("doc_id"), "doc_id").limit(max_rows)
    picked = docs.select("doc_id", "lang", text_of().alias("text")).join(F.broadcast(ids.distinct()), "doc_id").where("lang IS NOT NULL")  # bounded by max_rows
    rows = picked.select("lang", "text").mapInArrow(lean(_gram_counts), "lang string, gram long, n long").groupBy("lang", "gram").agg(F.sum("n").alias("n")).collect()
    counts: dict[str, np.ndarray] = {}
    for r in rows:  # languages x trigram slots at most
        counts.setdefault(r["lang"], np.zeros(GRAMS))[r["gram"]] = r["n"]
    return TextModel(counts)


def _evidence_batches(state, names: list[str], text_name: str, scores: str, markup: bool):
    def run(batches):
        model = state.value
        for batch in batches:
            text = batch.column(text_name)
            if markup:
                text = pa.array([visible_text(t) for t in text.to_pylist()], pa.large_string())
            data, off = tb.text_bytes(text)
            s = model.score(data, off)
            lists = pa.ListArray.from_arrays(pa.array((np.arange(len(s) + 1) * s.shape[1]).astype(np.int32)), pa.array(s.ravel()))
            yield pa.RecordBatch.from_arrays([*(batch.column(n) for n in names), lists], [*names, scores])

    return run


def declared_language(page: Column) -> Column:
    """Primary subtag of the ``lang`` attribute of the first html element, in lower case.

    The tag is cut out first, by an expression that never goes back, so the time is linear."""
    tag = F.regexp_extract(page, r"(?is)<html\b([^>]*+)", 1)
    x = F.lower(F.regexp_extract(tag, r"(?is)\blang\s*+=\s*+[\"']?([A-Za-z]{2,3})", 1))
    return F.when(x != "", x)


def host_of(url: Column) -> Column:
    x = F.lower(F.regexp_extract(url, r"^(?:[A-Za-z][A-Za-z0-9+.\-]*:)?//(?:[^/?#@]*@)?([^/?#:]+)", 1))
    return F.when(x != "", x)


def _softmax(scores: Column) -> Column:
    top = F.array_max(scores)
    return _normal(F.transform(scores, lambda x: F.exp(x - top)))


def _normal(weights: Column) -> Column:
    total = F.aggregate(weights, F.lit(0.0), lambda a, x: a + x)
    return F.transform(weights, lambda x: x / total)


def identify(rows: DataFrame, model: TextModel, text: str = "text", declared: Column | None = None, host: Column | None = None, markup: bool = False) -> DataFrame:
    """``rows`` (without the text) with ``language, probability, text_language``."""
    n = len(model.languages)
    if not n:
        raise ValueError("no labelled documents to learn languages from")
    state = rows.sparkSession.sparkContext.broadcast(model)  # languages x 65,536 numbers
    rows = rows.drop("language", "probability", "text_language")
    names = [c for c in rows.columns if c != text]
    t, decl, h, suffix, domain, ll, own, hs, ds, fs, fd, x, dd, hh, dn, hn, par, po = fresh_names(
        rows.columns, "_text", "_decl", "_host", "_suffix", "_domain", "_ll", "_q", "_hs", "_ds", "_fs", "_fd", "_x", "_d", "_h", "_dn", "_hn", "_parent", "_p"
    )
    nothing = F.lit(None).cast("string")
    dotted = lambda parts: F.when(F.col(h).contains("."), F.substring_index(h, ".", -parts))
    prepared = rows.select(
        *[F.col(f"`{c}`") for c in names], text_of(f"`{text}`").alias(t), (nothing if declared is None else declared).alias(decl), (nothing if host is None else host).alias(h),
    ).withColumn(suffix, dotted(1)).withColumn(domain, F.coalesce(dotted(2), F.col(h)))
    keep = [*names, decl, h, suffix, domain]
    schema = T.StructType([*(f for f in prepared.schema.fields if f.name != t), T.StructField(ll, T.ArrayType(T.DoubleType()))])
    scored = prepared.mapInArrow(lean(_evidence_batches(state, keep, t, ll, markup)), schema)
    scored = stage(scored.withColumn(own, _softmax(F.col(ll))), "language-evidence")

    sums = [F.sum(F.get(own, F.lit(i))).alias(f"_s{i}") for i in range(n)]  # grouped rows hold no column of the input
    packed = F.array(*[F.col(f"_s{i}") for i in range(n)])

    def by(key: str, out: str) -> DataFrame:
        return scored.where(F.col(key).isNotNull()).groupBy(F.col(key).alias("_k")).agg(*sums).select(F.col("_k").alias(key), packed.alias(out))

    overall = scored.agg(*sums).select(packed.alias("a")).first()["a"]
    world = [(x or 0.0) + 1.0 for x in overall]
    world = [x / sum(world) for x in world]
    g = F.array(*[F.lit(x) for x in world])

    def likelihood(table: DataFrame, name: str, out: str) -> DataFrame:
        """P(value | language) up to a constant: share of the value's rows by language over the world's."""
        total = F.aggregate(name, F.lit(0.0), lambda a, x: a + x)
        post = F.zip_with(name, g, lambda s, p: (s + LIKELIHOOD_STRENGTH * p) / (total + LIKELIHOOD_STRENGTH))
        return table.select(table.columns[0], F.zip_with(post, g, lambda s, p: F.log(s / p)).alias(out))

    # the host's row also brings its domain's sums and its suffix's factor: one join a row
    hosts = scored.where(F.col(h).isNotNull()).select(F.col(h).alias("_k1"), F.col(domain).alias("_k2"), F.col(suffix).alias("_k3"), F.col(own).alias(own))
    hosts = hosts.groupBy("_k1", "_k2", "_k3").agg(*sums).select(F.col("_k1").alias(h), F.col("_k2").alias(domain), F.col("_k3").alias(suffix), packed.alias(hs))
    domains = by(domain, ds)
    hosts = hosts.join(domains, domain).join(likelihood(by(suffix, x), x, fs), suffix, "left").select(h, hs, ds, fs)
    stated = likelihood(by(decl, x), x, fd)
    out = scored.join(hosts, h, "left").join(stated, decl, "left")

    zero = F.array(*[F.lit(0.0)] * n)
    q = F.col(own)
    less = lambda s: F.zip_with(s, q, lambda a, b: F.greatest(a - b, F.lit(0.0)))
    total = lambda a: F.aggregate(a, F.lit(0.0), lambda s, x: s + x)
    out = out.withColumn(dd, less(F.coalesce(ds, q))).withColumn(hh, less(F.coalesce(hs, q))).withColumn(dn, total(F.col(dd))).withColumn(hn, total(F.col(hh)))
    out = out.withColumn(par, F.zip_with(dd, g, lambda s, p: (s + DOMAIN_STRENGTH * p) / (F.col(dn) + DOMAIN_STRENGTH)))
    prior = F.zip_with(hh, par, lambda s, p: F.log((s + HOST_STRENGTH * p) / (F.col(hn) + HOST_STRENGTH)))
    add = lambda a, b: F.zip_with(a, b, lambda x, y: x + y)
    score = add(add(F.col(ll), prior), add(F.coalesce(fs, zero), F.coalesce(fd, zero)))
    langs = F.array(*[F.lit(x) for x in model.languages])
    best = lambda a: F.get(langs, (F.array_position(a, F.array_max(a)) - 1).cast("int"))
    return out.withColumn(po, _softmax(score)).select(
        *[F.col(f"`{c}`") for c in names], best(F.col(po)).alias("language"), F.array_max(po).alias("probability"), best(q).alias("text_language"),
    )
