"""Packing: exact pieces, no overlap, as few sequences as best fit needs."""

import random
import zlib

import numpy as np
from reachwork import _tokenizer_assets
from tokenizers import Tokenizer

from reachwork.llm import bestfit_pack as B


def best_fit(sizes, capacity):
    """Best fit decreasing, piece by piece."""
    from bisect import bisect_left, insort

    rooms, n = [], 0
    for s in sorted(sizes, reverse=True):
        k = bisect_left(rooms, s)
        if k < len(rooms):
            r = rooms.pop(k)
        else:
            r, n = capacity, n + 1
        if r > s:
            insort(rooms, r - s)
    return n


def test_plan_is_best_fit():
    rng = random.Random(1)
    for t in range(60):
        cap = rng.choice([10, 50, 1024])
        sizes = [rng.randint(1, cap) for _ in range(rng.randint(0, 400))]
        hist = {s: sizes.count(s) for s in set(sizes)}
        runs = B.plan_runs(hist, cap)
        used = {}
        for size, first, count, seq, off in runs:
            for k in range(count):
                used.setdefault(seq + k, []).append((off, size))
        for v in used.values():
            v.sort()
            assert [o for o, _ in v] == [sum(s for _, s in v[:k]) for k in range(len(v))] and sum(s for _, s in v) <= cap
        assert sorted(s for v in used.values() for _, s in v) == sorted(sizes)
        assert len(used) == best_fit(sizes, cap)
        ranks = {}
        for size, first, count, *_ in sorted(runs):
            assert first == ranks.get(size, 0)
            ranks[size] = first + count


TEXTS = [None, "", "hello world", "a <|endoftext|> b", "é ü 😀 " * 50, "word " * 1023, "word " * 1024, "word " * 5000, "x" * 30_000, "hello world", "  \n\n\t "]


def test_pieces_and_places(docs_of):
    tok = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))
    rows = list(enumerate(TEXTS)) + [(100 + k, f"number {k} " * (k % 90)) for k in range(300)]
    out = B.pack_documents(docs_of(rows)).collect()
    by_doc = {}
    for r in out:
        by_doc.setdefault(r.doc_id, []).append(r)
    for i, t in rows:
        ids = np.array([*tok.encode(t or "", add_special_tokens=False).ids, 2], "<u4")
        mine = sorted(by_doc[i], key=lambda r: r.piece)
        assert [r.piece for r in mine] == list(range(len(mine)))
        at = 0
        for r in mine:
            assert r.start == at and r.ids_crc32 == zlib.crc32(ids[at : at + r.length].tobytes())
            at += r.length
        assert at == len(ids)
        assert len(mine) == -(-len(ids) // 1024) and all(r.length == 1024 for r in mine[1:])
    seqs = {}
    for r in out:
        seqs.setdefault(r.sequence_id, []).append((r.offset, r.length))
    for v in seqs.values():
        v.sort()
        assert [o for o, _ in v] == [sum(n for _, n in v[:k]) for k in range(len(v))] and sum(n for _, n in v) <= 1024
    assert len(seqs) == best_fit([r.length for r in out], 1024)


def test_edges(docs_of):
    assert B.pack_documents(docs_of([])).count() == 0
    out = B.pack_documents(docs_of([(1, "a"), (1, "a"), (None, "b")]).withColumnRenamed("n_chars", "length")).collect()
    assert len(out) == 3 and len({(r.sequence_id, r.offset) for r in out}) == 3


def test_long_runs_of_one_kind():
    enc = B.Encoder(_tokenizer_assets.path("byte_bpe_50k.json"), _tokenizer_assets.path("byte_bpe_50k.tiktoken"), _tokenizer_assets.PATTERN)
    tok = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))
    for t in (" " * 1_000_000, "a" * 1_000_000, "\n" * 1_000_000, "x" + " " * 4095 + "y", " \t" * 100_000, "\u3000" * 50_000, "!" * 100_000):
        assert enc.ids(t) == tok.encode(t, add_special_tokens=False).ids
