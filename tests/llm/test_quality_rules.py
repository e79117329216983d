"""Measures against a plain counting of words, the learner on planted rules, edge cases."""

import random
import re

import pytest

from reachwork.llm import quality_rules as Q

WORD = re.compile(r"[^\x20\x09-\x0D]+")


def brute(text):
    text = text or ""
    w = WORD.findall(text)
    where = {}
    for i in range(len(w) - 4):
        where.setdefault(tuple(w[i : i + 5]), []).append(i)
    hit = {j for v in where.values() if len(v) > 1 for i in v for j in range(i, i + 5)}
    lines = [x for x in text.split("\n") if WORD.search(x)]
    n = (len(w), sum(map(len, w)), len(re.findall(r"[#*$%&|<>]", text)), len(lines) - len(set(lines)), len(hit))
    return (*n, n[0] < 10 or 100 * n[4] > 20 * n[0])


TEXTS = [
    None, "", "  \n\t", "one", "a b c d e f g h i j", "a a a a a a a", "x y z x y z x y z x y z", "l one\nl one\n\nl one\n \nl two", "## $% & <b> | *" * 4,
    "é ü ß " * 30, "a\x0bb\x0cc\rd e f g", "😀".encode("utf-16", "surrogatepass").decode("utf-16") * 3 + " b c d e f g h i", "w " * 20_000, " ".join(f"t{k}" for k in range(20_000)),
    " ".join(f"t{k % 50}" for k in range(500)), "p q r s t u v w x y " + "k l m n o " + "1 2 3 k l m n o",
]


def test_measures(docs_of):
    df = Q.apply_rules(docs_of(list(enumerate(TEXTS))), Q.DecisionList())
    got = {r.doc_id: tuple(r[c] for c in Q.COUNTS) + (r.base_failed,) for r in df.collect()}
    assert got == {i: brute(t) for i, t in enumerate(TEXTS)}
    assert {r.doc_id: r.kept for r in df.collect()} == {i: not brute(t)[5] for i, t in enumerate(TEXTS)}


def test_filters_after_the_measures(docs_of):
    df = Q.apply_rules(docs_of(list(enumerate(TEXTS))), Q.DecisionList()).where("kept AND n_repeat_words = 0")
    assert {r.doc_id for r in df.collect()} == {i for i, t in enumerate(TEXTS) if not brute(t)[5] and brute(t)[4] == 0}


def rows_of(n, seed):
    rng = random.Random(seed)
    out = []
    for _ in range(n):
        r = {k: rng.random() for k in Q.RATIOS}
        r["bad"] = int(r["symbol_share"] > 0.8 or (r["upper_share"] > 0.7 and r["word_length"] < 0.3))
        out.append(r)
    return out


def test_planted_rules_are_found():
    rules = Q.learn_list(rows_of(3000, 1))
    test = rows_of(2000, 2)
    right = sum(rules.keeps(r) == (not r["bad"]) for r in test) / len(test)
    assert right > 0.97 and 2 <= len(rules.rules) <= 12
    assert all(str(r).endswith("good)") for r in rules.rules)


@pytest.mark.parametrize("rows", [[], rows_of(0, 1), [{k: 0.5 for k in Q.RATIOS} | {"bad": 0}] * 10, [{k: 0.5 for k in Q.RATIOS} | {"bad": 1}] * 10, rows_of(300, 3)[:5]])
def test_learner_edges(rows):
    assert len(Q.learn_list(rows).rules) <= 12


def test_noise_is_not_learned():
    rng = random.Random(9)
    rows = [{k: rng.random() for k in Q.RATIOS} | {"bad": int(rng.random() < 0.1)} for _ in range(2000)]
    rules = Q.learn_list(rows)
    assert sum(not rules.keeps(r) for r in rows) < 40


def test_case_expression_agrees_with_the_list(spark):
    rules = Q.learn_list(rows_of(2000, 4))
    rows = rows_of(300, 5)
    df = spark.createDataFrame([{k: r[k] for k in Q.RATIOS} for r in rows], ", ".join(f"{k} double" for k in sorted(Q.RATIOS)))
    from pyspark.sql import functions as F

    got = [tuple(r) for r in df.select(*Q.RATIOS, rules.verdict({k: F.col(k) for k in Q.RATIOS}).alias("kept")).collect()]
    assert sorted(got) == sorted((*[r[k] for k in Q.RATIOS], rules.keeps(r)) for r in rows)


def test_on_given_tables(spark):
    sf = "/root/testdata/sf0.01"
    docs, labels = (spark.read.parquet(f"{sf}/{t}.parquet") for t in ("documents", "labels"))
    rules = Q.learn_rules(docs, labels)
    kept = Q.apply_rules(docs, rules).join(labels, "doc_id").where("NOT base_failed")
    n = {(r["quality"], r["kept"]): r["count"] for r in kept.groupBy("quality", "kept").count().collect()}
    assert n.get((1, False), 0) <= 0.02 * n[1, True]
    assert n.get((0, False), 0) >= 0.7 * (n.get((0, False), 0) + n.get((0, True), 0))


def test_no_labels(spark, docs_of):
    labels = spark.createDataFrame([], "doc_id long, quality int, toxic int")
    assert Q.learn_rules(docs_of([(1, "a b")]), labels).rules == []


def test_clashing_columns(docs_of):
    df = docs_of([(1, "a b c\nd e f g h i j k a b c d e f")]).selectExpr("*", "doc_id AS _t", "doc_id AS _w", "doc_id AS _LINES", "doc_id AS _h", "doc_id AS _win", "doc_id AS _sorted")
    out = Q.text_measures(df)
    assert set(df.columns) <= set(out.columns) and out.first()._t == out.first()._LINES == 1 and out.first().n_words == 17
