"""Near-duplicates: signatures against exact similarity, classes against brute force, edge cases."""

import re
from collections import Counter

import numpy as np
import pytest

from reachwork.llm import dart_minhash as D
from reachwork.llm import textbytes as tb
from reachwork.llm.components import star_components
from tests.llm.conftest import words


def shingles(text):
    w = re.findall(r"[^\x20\x09-\x0D]+", text)
    return Counter(tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))) if w else Counter()


def exact(a, b):
    x = sum((a & b).values())
    return x / (sum(a.values()) + sum(b.values()) - x) if a and b else 0.0


def brute(rows):
    """Classes by comparing all pairs of texts."""
    up = {i: i for i, _ in rows}

    def top(x):
        while up[x] != x:
            x = up[x]
        return x

    sh = {i: shingles(t or "") for i, t in rows}
    text = dict(rows)
    ids = sorted(up)
    for k, a in enumerate(ids):
        for b in ids[:k]:
            if (text[a] or "") == (text[b] or "") or exact(sh[a], sh[b]) >= 0.8:
                x, y = top(a), top(b)
                up[max(x, y)] = min(x, y)
    return {i: top(i) for i in ids}


def classes(df):
    return {r.doc_id: r.class_id for r in df.collect()}


def test_signatures_estimate_weighted_similarity():
    rng = np.random.default_rng(1)
    el = rng.integers(1, 2**63, 300, dtype=np.uint64)
    w1, w2 = rng.integers(1, 6, 300).astype(float), rng.integers(1, 6, 300).astype(float)
    w2[:60] = w1[:60]
    a, b = np.argsort(el), np.argsort(el[100:]) + 100
    off = np.array([0, len(a), len(a) + len(b)])
    sig = D.signatures(np.concatenate((el[a], el[b])), np.concatenate((w1[a], w2[b])), off, 2048)
    want = np.minimum(w1[100:], w2[100:]).sum() / (w1[:100].sum() + np.maximum(w1[100:], w2[100:]).sum())
    assert abs((sig[0] == sig[1]).mean() - want) < 0.05


def test_signature_does_not_depend_on_the_batch():
    texts = [" ".join(words(n, n)).encode() for n in (1, 3, 7, 50, 400)]
    off = np.cumsum([0, *map(len, texts)])
    data = np.frombuffer(b"".join(texts), np.uint8)
    whole = D.signatures(*D.weighted_sets(data, off), 192)
    for k, t in enumerate(texts):
        own = np.frombuffer(t, np.uint8)
        assert (D.signatures(*D.weighted_sets(own, np.array([0, len(own)])), 192)[0] == whole[k]).all()


def edited(base, at):
    out = list(base)
    for k in at:
        out[k] = f"x{k}"
    return " ".join(out)


@pytest.mark.parametrize("crowd", [False, True])
def test_classes(docs_of, monkeypatch, crowd):
    base, other = words(120, 1), words(120, 2)
    rows = [(0, " ".join(base)), (1, " ".join(base)), (2, edited(base, [60])), (3, edited(base, [5, 100])), (10, " ".join(other)), (11, edited(other, [3]))]
    # a crowd of texts each about 0.7 like the others, of which few are linked
    rows += [(100 + k, edited(base, [7 * k % 118, (7 * k + 40) % 118, (13 * k + 11) % 118])) for k in range(40)]
    rows += [(200 + k, edited(base, [20 + k])) for k in range(20)] + [(300 + k, " ".join(words(30, 1000 + k))) for k in range(20)]
    rows += [(400, None), (401, ""), (402, " \n "), (403, "one"), (404, "one"), (405, "one two"), (406, "x " * 3000), (407, "x " * 2999)]
    if crowd:
        monkeypatch.setattr(D, "SMALL_BUCKET", 1)
        monkeypatch.setattr(D, "BLOCK_DOCS", 16)
    assert classes(D.near_duplicates(docs_of(rows))) == brute(rows)


def test_edges(spark, docs_of):
    assert D.near_duplicates(docs_of([])).count() == 0
    rows = [(5, None), (3, ""), (7, "b c d e f"), (7, "a b c d e"), (None, "z"), (None, "z"), (None, "b c d e f")]
    out = {(r.doc_id, r.class_id): r for r in D.near_duplicates(docs_of(rows)).collect()}
    # ids with several texts are several documents; equal texts are one class, with or without an id
    assert out[5, 3].class_size == 2 and out[5, 3].copies == 2 and not out[5, 3].kept and out[3, 3].kept
    both = [r for r in D.near_duplicates(docs_of(rows)).collect() if r.doc_id == 7]
    assert sorted(r.copies for r in both) == [1, 2] and all(r.class_id == 7 and r.kept for r in both) and len({bytes(r.text_key) for r in both}) == 2
    assert out[None, 7].copies == 2 and not out[None, 7].kept and out[None, None].class_size == 2 and out[None, None].kept
    df = docs_of([(1, "a b c d e"), (2, "a b c d e")]).withColumnRenamed("n_chars", "class_id")
    assert classes(D.near_duplicates(df)) == {1: 1, 2: 1}
    assert [r.doc_id for r in D.keep_representatives(df, D.near_duplicates(df)).collect()] == [1]


def test_no_text_is_lost_by_a_repeated_id(docs_of):
    df = docs_of([(1, "a b c d e", "x"), (1, "p q r s t", "x"), (2, "p q r s t", "y"), (1, "p q r s t", "w"), (None, "n", "x"), (None, "n", "x")])
    df = df.selectExpr("*", "doc_id AS _key", "source AS _keep_id", "text AS kept")
    out = D.keep_representatives(df, D.near_duplicates(df))
    assert out.columns == df.columns
    assert sorted((r.doc_id or 0, r.text, r.source, r._keep_id, r.kept) for r in out.collect()) == [
        (0, "n", "x", "x", "n"), (1, "a b c d e", "x", "x", "a b c d e"), (1, "p q r s t", "w", "w", "p q r s t")]


def test_all_texts_of_a_dense_class_and_all_pairs_above_the_threshold(spark):
    """Recall over the sample tables: every pair of texts at 0.8 or more is in one class."""
    rows = [(r.doc_id, r.text) for r in spark.read.parquet("/root/testdata/sf0.001/documents.parquet").collect()]
    assert classes(D.near_duplicates(spark.read.parquet("/root/testdata/sf0.001/documents.parquet"))) == brute(rows)


def test_star_components(spark):
    import random

    rng = random.Random(2)
    edges = [(k, k + 1) for k in range(0, 60)] + [(rng.randrange(100, 160), rng.randrange(100, 160)) for _ in range(50)]
    up = {x: x for e in edges for x in e}

    def top(x):
        while up[x] != x:
            x = up[x]
        return x

    for a, b in edges:
        x, y = top(a), top(b)
        up[max(x, y)] = min(x, y)
    got = {r.node: r.root for r in star_components(spark.createDataFrame(edges, "a long, b long")).collect()}
    assert got == {x: top(x) for x in up if any(x in e and e[0] != e[1] for e in edges)}
