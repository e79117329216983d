"""The pipeline's stages against plain versions of them."""

import corpus_pipeline as P
from reachwork.llm import quality_rules as Q
from tests.llm.test_dart_minhash import brute as near_classes
from tests.llm.test_suffix_dedup import brute as suffix_brute

SF = "/root/testdata/sf0.001"


def test_stages(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    columns = docs.columns
    one = P.quality(spark, docs, SF)
    rules = Q.learn_rules(docs, spark.read.parquet(f"{SF}/labels.parquet"))
    assert {r.doc_id for r in one.collect()} == {r.doc_id for r in Q.apply_rules(docs, rules).collect() if r.kept}
    two = P.near_dedup(spark, one, SF)
    rows = [(r.doc_id, r.text) for r in one.collect()]
    want = near_classes(rows)
    assert {r.doc_id for r in two.collect()} == {i for i, c in want.items() if i == c}
    three = P.repeated_passages(spark, two, SF)
    before = two.orderBy("doc_id").collect()
    want = suffix_brute([r.text for r in before])
    after = {r.doc_id: r for r in three.collect()}
    for r, w in zip(before, want):
        assert after[r.doc_id].text == w[4].decode("utf-8", "ignore") and after[r.doc_id].n_chars == len(after[r.doc_id].text)
    four = P.mix(spark, three, SF)
    assert sorted(map(tuple, four.collect())) == sorted(map(tuple, three.collect()))
    assert all(x.columns == columns for x in (one, two, three, four))
    five = P.packing(spark, four, SF)
    assert {r.doc_id for r in five.collect()} == set(after)


def test_stage_names():
    assert [n for n, _ in P.STAGES] == ["quality_rules", "near_dedup", "suffix_dedup", "source_mixing", "best_fit_packing"]


def test_entry_lists_all_queries():
    import __spark_entry__ as E

    names = set(E.queries())
    assert "pipeline" in names and {n.split("_")[0] for n in names if n.startswith("op")} >= {f"op{k}" for k in range(1, 11)}
    assert set(E.oracle_sql()) <= names


def sentence(k, n=40):
    return " ".join(f"w{k}x{i} is good" for i in range(n)) + "."


def test_edge_rows_through_all_stages(spark, docs_of):
    plain = [(k, sentence(k), "s" + str(k % 3)) for k in range(12)]
    odd = [(20, None), (21, ""), (None, sentence(90)), (None, sentence(91)), (5, sentence(92)), (3, sentence(3)), (3, sentence(3)), (40, sentence(7)), (41, sentence(93, 4000), None)]
    names = ["kept", "n_words", "_t", "_key", "_kept", "position", "block", "slot", "_s", "bucket", "length", "sequence_id", "class_id"]
    docs = docs_of(plain + odd).selectExpr("*", *[f"n_chars AS {c}" for c in names])
    columns, now = docs.columns, docs
    for name, stage in P.STAGES[:-1]:
        now = P.stage(stage(spark, now, SF), f"test-{name}")
        assert now.columns == columns
        assert all(r[c] == r.kept for r in now.collect() for c in names)
    got = sorted(((r.doc_id, r.text) for r in now.collect()), key=str)
    # gone: empty texts, rows that repeat, the copy of 7; kept: both texts of id 5, rows without an id
    assert sorted((str(i) for i, _ in got)) == sorted([*map(str, range(12)), "5", "None", "None", "41"])
    packed = P.packing(spark, now, SF).collect()
    assert len({(r.sequence_id, r.offset) for r in packed}) == len(packed) and sum(r.doc_id == 41 for r in packed) > 1
    assert sum(r.doc_id is None for r in packed) == 2 and sum(r.doc_id == 5 for r in packed) == 2


def test_empty_table(spark, docs_of):
    now = docs_of([])
    for name, stage in P.STAGES:
        now = P.stage(stage(spark, now, SF), f"test-{name}")
        assert now.count() == 0
