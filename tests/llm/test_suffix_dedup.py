"""Repeated strings against a brute-force count of all windows."""

import hashlib
import random
from collections import Counter

import numpy as np
import pytest

from reachwork.llm import suffix_dedup as S


def brute(texts, width=S.WIDTH):
    raw = [(t or "").encode() for t in texts]
    seen = Counter(b[i : i + width] for b in raw for i in range(len(b) - width + 1))
    out = []
    for b in raw:
        gone = np.zeros(len(b), bool)
        for i in range(len(b) - width + 1):
            if seen[b[i : i + width]] > 1:
                gone[i : i + width] = True
        kept = bytes(x for x, g in zip(b, gone) if not g)
        spans = int((gone & ~np.concatenate(([False], gone[:-1]))).sum()) if len(b) else 0
        out.append((len(b), int(gone.sum()), spans, hashlib.sha256(kept).hexdigest(), kept))
    return out


def noise(n, seed):
    rng = random.Random(seed)
    return "".join(rng.choice("abcdefghij klmnop é") for _ in range(n))


def test_cover():
    assert S.covers(S.COVER, S.PERIOD)


@pytest.mark.parametrize("small", [False, True])
def test_spans(docs_of, monkeypatch, small):
    if small:
        monkeypatch.setattr(S, "BLOCK_BYTES", 1500)
        monkeypatch.setattr(S, "BUCKET_BYTES", 4000)
        monkeypatch.setattr(S, "SORT_ROWS", 50)
    p, q = noise(230, 1), noise(500, 2)
    texts = [noise(300, 3) + p + noise(100, 4), p + noise(50, 5), noise(77, 6) + p[10:], q + noise(10, 7) + q, noise(199, 8), noise(199, 8), noise(200, 9), noise(200, 9), None, "", "a" * 450, "ab" * 300,
             p[:199] + noise(20, 10), noise(1000, 11), noise(1000, 11), noise(999, 11) + "z", "é" * 150, q[100:350], noise(3000, 12) + q[:250]]
    texts += [noise(5, 100 + k) + noise(260, 13) + noise(k, 200 + k) for k in range(40)]
    rows = S.repeated_spans(docs_of(list(enumerate(texts)))).collect()
    want = brute(texts)
    assert {r.doc_id: (r.n_bytes, r.n_removed, r.n_spans, r.kept_sha256) for r in rows} == {i: w[:4] for i, w in enumerate(want)}
    left = {r.doc_id: r.text for r in S.remove_repeats(docs_of(list(enumerate(texts)))).collect()}
    assert {i: (left[i] or "") for i in left} == {i: w[4].decode("utf-8", "ignore") for i, w in enumerate(want)}


def test_random_corpora(docs_of):
    rng = random.Random(5)
    pool = [noise(rng.randint(150, 320), 50 + k) for k in range(6)]
    texts = ["".join(rng.choice(pool)[rng.randint(0, 40) :] + noise(rng.randint(0, 60), rng.random()) for _ in range(rng.randint(0, 4))) for _ in range(60)]
    rows = S.repeated_spans(docs_of(list(enumerate(texts)))).collect()
    assert {r.doc_id: (r.n_bytes, r.n_removed, r.n_spans, r.kept_sha256) for r in rows} == {i: w[:4] for i, w in enumerate(brute(texts))}


def test_edges(docs_of):
    assert S.repeated_spans(docs_of([])).count() == 0
    rows = S.repeated_spans(docs_of([(1, "a" * 300), (1, "a" * 300), (None, "b" * 100)])).collect()
    assert sorted((r.doc_id or -1, r.n_removed) for r in rows) == [(-1, 0), (1, 300), (1, 300)]
    with pytest.raises(ValueError):
        S.repeated_texts(docs_of([]), width=100)


def test_portions_of_long_texts(docs_of):
    """Portions overlap, so that a long text has the same strings as when taken whole."""
    for off, most in (([0, 5000], 700), ([0, 300, 300, 5000, 5100], 400), ([0, 699, 900], 700), ([0, 701], 700), ([0, 100], 10)):
        off = np.array(off)
        seen = Counter()
        for _, low, high, local in S.portions(off, 200, most):
            assert high - low <= most + 199 and local[-1] == high - low
            for a, b in zip(local[:-1], local[1:]):
                seen.update(range(low + a, low + b - 199))
        assert seen == Counter(i for a, b in zip(off[:-1], off[1:]) for i in range(a, b - 199))
    p = noise(600, 1)
    texts = [noise(1990, 2) + p + noise(4000, 3) + p[100:] + noise(900, 4), p[:350], noise(300, 5), noise(3000, 6)]
    found = {r.n_bytes: r for r in S.repeated_texts(docs_of(list(enumerate(texts))), most=500).collect()}
    for w in brute(texts):
        assert (found[w[0]].n_removed, found[w[0]].n_spans, found[w[0]].kept_sha256) == w[1:4]


def test_clashing_columns_and_no_table_left(spark, docs_of):
    df = docs_of([(1, "a" * 300), (2, "a" * 250), (3, "b")]).selectExpr("*", "doc_id AS _key", "doc_id AS _Kept", "doc_id AS key")
    out = S.remove_repeats(df)
    assert out.columns == df.columns and all(r._key == r._Kept == r.key == r.doc_id for r in out.collect())
    assert not [t for t in spark.catalog.listTables() if t.name.startswith("reachwork_blocks")]
