"""Schedules against a slot-by-slot simulation, and the deviation bound."""

import heapq
import math
from collections import Counter
from fractions import Fraction

import pytest

from reachwork.llm import pfair_mix as P


def simulate(shares, slots):
    """Earliest deadline first over released blocks, one slot after the other."""
    n = sum(shares)
    done, out = [0] * len(shares), []
    for t in range(slots):
        ready = [(-(-(done[i] + 1) * n // a), i) for i, a in enumerate(shares) if done[i] * n // a <= t]
        _, i = heapq.nsmallest(1, ready)[0]
        done[i] += 1
        out.append(i)
    return out


@pytest.mark.parametrize("shares", [[1], [1, 1], [5, 3, 2], [97, 1, 1, 1], [333, 333, 334], [1, 2, 3, 4, 5, 6, 7], [500, 250, 125, 60, 40, 25]])
def test_period(shares):
    got = list(P.deadline_first(shares))
    assert got == simulate(shares, sum(shares))
    seen, n = Counter(), sum(shares)
    for t, i in enumerate(got, 1):
        seen[i] += 1
        for k, a in enumerate(shares):
            assert abs(seen[k] - Fraction(a * t, n)) < 1


def test_quantize():
    q = P.quantize({"a": 5, "b": 1, "c": Fraction(1, 1000)}, 100)
    assert sum(q.values()) == 100 and q["c"] >= 1 and q["a"] > 4 * q["b"]
    assert sum(P.quantize({k: 1 for k in range(150)}, 100).values()) == 150


def test_mixing(spark, docs_of):
    rows = [(k, f"t{k}", "abc"[0 if k % 10 < 6 else 1 if k % 10 < 9 else 2]) for k in range(400)] + [(1000, "n", None), (1001, None, None)]
    df = docs_of(rows)
    out = P.mix_sources(df, {"a": 1, "b": 2, "c": 1, None: 1}, block_docs=2, shares=40).collect()
    assert sorted(r.doc_id for r in out) == sorted(r[0] for r in rows)
    assert len({(r.slot) for r in out}) == len({(r.source, r.block) for r in out})  # a slot holds one block
    assert len({r.position for r in out}) == len(out)
    # until the first source has run out every source stays within one block of its target
    blocks = sorted({(r.slot, r.source) for r in out}, key=lambda x: x[0])
    share = P.quantize({"=a": 1, "=b": 2, "=c": 1, "": 1}, 40)
    last = {s: max(t for t, x in blocks if x == s) for s in ("a", "b", "c", None)}
    end = min(last.values())
    seen = Counter()
    for t, s in blocks:
        seen[s] += 1
        if t >= end:
            break
        for k in ("a", "b", "c", None):
            w = Fraction(share["" if k is None else f"={k}"], 40)
            assert abs(seen[k] - w * (t + 1)) < 1
    assert [t for t, _ in blocks] == list(range(len(blocks)))  # no slot stays empty


def test_edges(spark, docs_of):
    assert P.mix_sources(docs_of([])).count() == 0
    one = P.mix_sources(docs_of([(1, "a"), (1, "a"), (None, None)])).collect()
    assert sorted(r.position for r in one) == [0, 1, 2]
    with pytest.raises(ValueError, match="no target"):
        P.mix_sources(docs_of([(1, "a", "x")]), {"y": 1})
    df = docs_of([(1, "a")]).withColumnRenamed("n_chars", "slot")
    assert P.mix_sources(df).first()["slot"] == 0


def test_deviation_report(docs_of):
    out = P.deviation(P.mix_sources(docs_of([(k, "t", "ab"[k % 2]) for k in range(40)]))).collect()
    assert sum(r["rows"] for r in out) == 40 and math.isclose(sum(r.blocks for r in out), 10)


@pytest.mark.parametrize("weights", [{"a": 0.5} | {f"s{k}": 0.5 / 99 for k in range(99)}, {"a": 0.9, "b": 0.1}, {"a": 0.123457, "b": 0.876543}, {"a": Fraction(1, 3), "b": Fraction(2, 7), "c": Fraction(8, 21)}])
def test_given_weights_are_kept(weights):
    exact = {s: P.exact_weight(w) for s, w in weights.items()}
    assert all(abs(float(exact[s]) - w) <= 1e-16 for s, w in weights.items())
    total = sum(exact.values())
    slots = 100_000
    slot_of = {}
    for s, first, t0, size, share, own in P.phases({s: slots for s in weights}, weights):
        if t0 == 0:
            for j in range(slots):
                t = j // share * size + own[j % share] if j % share < len(own) else slots
                if t >= slots:
                    break
                slot_of[t] = s
    assert sorted(slot_of) == list(range(slots))
    seen = Counter()
    for t in range(slots):
        seen[slot_of[t]] += 1
        if t % 997 < 3:
            assert all(abs(seen[s] - w * (t + 1) / total) < 1 for s, w in exact.items())


def test_many_sources(docs_of):
    out = P.mix_sources(docs_of([(k, "t", f"s{k % 1500}") for k in range(3000)]), block_docs=1).collect()
    assert sorted(r.slot for r in out) == list(range(3000))


def test_fine_weights_are_rounded_only_beyond_the_resolution():
    w = {"a": Fraction(1, 3_000_017), "b": 1 - Fraction(1, 3_000_017)}
    one = P.phases({"a": 3, "b": 50}, w, 64)
    assert [x[4] for x in one[:1]] == [3_000_016]  # a phase of 53 slots is exact
    assert {x[3] for x in P.phases({"a": 1000, "b": 1000}, w, 64)[:2]} == {64}


def test_clashing_columns_and_bad_weights(docs_of):
    df = docs_of([(k, "t", "ab"[k % 2]) for k in range(10)])
    plain = {r.doc_id: r.position for r in P.mix_sources(df).collect()}
    odd = df.selectExpr("*", "doc_id AS _n", "doc_id AS _s", "doc_id AS _B", "doc_id AS _phases", "doc_id AS _p", "doc_id AS _base", "doc_id AS _f", "doc_id AS _o", "doc_id AS _c")
    out = P.mix_sources(odd)
    assert out.columns == [*odd.columns, "block", "slot", "position"] and all(r._n == r.doc_id == r._p for r in out.collect())
    assert {r.doc_id: r.position for r in out.collect()} == plain
    with pytest.raises(ValueError, match="positive"):
        P.mix_sources(df, {"a": 0, "b": 1})
