"""The mix decides which pieces of a size go first and how sequences are numbered."""

import corpus_pipeline as P
from pyspark.sql import functions as F


def test_mix_takes_effect(spark, docs_of, monkeypatch):
    rows = [(i, "word " * (500 if i % 3 else 300), "hot" if i % 4 else "rare") for i in range(80)] + [(100, "word " * 5000, "rare")]
    docs = docs_of(rows)
    at = {r.doc_id: r.position for r in P.mixed(docs).collect()}
    assert {r.doc_id: r.position for r in P.mixed(P.mix(spark, docs, "")).collect()} == at  # found again behind the stage
    places = lambda: {(r.doc_id, r.piece): (r.sequence_id, r.offset, r.length) for r in P.packing(spark, docs, "").collect()}
    one = places()
    least = {}
    for (d, _), (s, *_) in one.items():
        least[s] = min(least.get(s, at[d]), at[d])
    assert sorted(least) == list(range(len(least)))
    assert [least[s] for s in sorted(least)] == sorted(least.values())
    forward = P.mixed
    monkeypatch.setattr(P, "mixed", lambda d: forward(d).withColumn("position", F.lit(max(at.values())) - F.col("position")))
    back = places()
    assert back.keys() == one.keys() and back != one
    spans = {}
    for s, o, n in back.values():
        spans.setdefault(s, []).append((o, n))
    for v in spans.values():
        v.sort()
        assert [o for o, _ in v] == [sum(n for _, n in v[:k]) for k in range(len(v))] and sum(n for _, n in v) <= 1024
