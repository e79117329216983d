"""Held-out accuracy, evidence fusion and deobfuscation on planted cases; edge cases."""

import zlib

import pytest
from pyspark.sql import functions as F

from reachwork.llm import language_id as L
from reachwork.llm import toxicity as X

SF = "/root/testdata/sf0.01"


@pytest.fixture(scope="module")
def docs(spark):
    return spark.read.parquet(f"{SF}/documents.parquet")


@pytest.fixture(scope="module")
def model(docs):
    return L.learn_text_model(docs.where("doc_id % 2 = 0"))


def test_language_held_out(docs, model):
    out = L.identify(docs.where("doc_id % 2 = 1 AND n_chars > 40"), model, host=F.col("source")).collect()
    assert sum(r.language == r.lang for r in out) / len(out) > 0.98
    assert all(0 < r.probability <= 1 + 1e-9 for r in out)


def test_evidence_decides_where_text_does_not(spark, docs, model):
    german = [r.text for r in docs.where("lang = 'de' AND n_chars > 300").limit(30).collect()]
    rows = [(k, f"http://de-host.test/{k}", f'<html lang="de"><body>{t}</body></html>') for k, t in enumerate(german)]
    rows += [(100, "http://de-host.test/x", "<html><body></body></html>"), (101, "http://elsewhere.example/x", '<html lang="DE-at"><p></p></html>'), (102, None, None), (103, "http://other.test/y", "<html lang='xx'>")]
    df = spark.createDataFrame(rows, "page_id long, url string, html string")
    out = {r.page_id: r for r in L.identify(df, model, "html", L.declared_language(F.col("html")), L.host_of(F.col("url")), markup=True).collect()}
    assert out[100].language == "de" and out[101].language == "de" and len(out) == len(rows)
    assert out[5].text_language == "de"


def test_language_edges(spark, docs_of, model):
    assert L.identify(docs_of([]).select("doc_id", "text"), model).count() == 0
    df = docs_of([(1, None), (1, ""), (2, "the and of " * 20_000)]).withColumnRenamed("lang", "language")
    out = L.identify(df, model).collect()
    assert len(out) == 3 and all(r.language for r in out) and out[0].asDict().keys() >= {"doc_id", "source", "language", "probability"}
    with pytest.raises(ValueError):
        L.identify(df, L.TextModel({}))
    assert L.visible_text('<script>var t="</p>";</script><p>a&amp;b<br>c</p><!-- x -->').split() == ["a&b", "c"]


@pytest.fixture(scope="module")
def fitted(docs, spark):
    return X.fit(docs, spark.read.parquet(f"{SF}/labels.parquet"))


def test_toxicity_held_out(spark, docs, fitted):
    labels = spark.read.parquet(f"{SF}/labels.parquet")
    out = X.score_texts(docs, fitted).join(labels, "doc_id").collect()
    for r in out:
        assert r.held_out == (zlib.crc32(str(r.doc_id).encode()) % 4 == 2)
        assert 0 <= r.score <= 1 and r.predicted == int(r.score >= 0.3)
    held = [r for r in out if r.held_out]
    hit = sum(r.predicted and r.toxic for r in held)
    assert hit >= 0.5 * sum(r.toxic for r in held)
    assert sum(r.predicted and not r.toxic for r in held) <= 0.05 * len(held)


@pytest.mark.parametrize("hidden", ["1d10t", "i d i o t", "i.d.i.o.t", "idiooooot", "IDIOT!!", "1di0t", "m0r0n", "w0rthle$$", "(cl0wn)", "d1sgu5t1ng", "i-d-i-o-t"])
def test_obfuscated_words(docs_of, fitted, hidden):
    s = X.Scorer(*fitted)
    clean = "the and of thing with from that was"
    assert s.text(clean) < 0.3
    assert s.text(f"{clean} {hidden} {clean}") >= 0.3, X.readings(hidden, fitted[1])


def test_plain_noise_stays_clean(fitted):
    s = X.Scorer(*fitted)
    for t in ("call 555-6835 or +1 (249)", "56.78.12.99 v2.0.", "thnd*** iner*** the&&&", "THE!! AND!! OF!!", "a b c d e f", "é à y ñ", "%%% $$$ !!!"):
        assert s.text(t) < 0.3, t


def test_restored_text(fitted):
    assert X.restored_text("you 1d10t and i d i o t now", fitted[1]).split() == ["you", "idiot", "and", "idiot", "now"]


def test_toxicity_edges(spark, docs_of, fitted):
    rows = [(1, None), (1, ""), (None, "idiot"), (2, "word " * 50_000 + "idiot"), (3, "x" * 100_000), (4, "1" * 5000)]
    out = X.score_texts(docs_of(rows), fitted).collect()
    assert [round(r.score, 3) for r in out[:2]] == [0.0, 0.0] and out[2].predicted == 1 and out[3].predicted == 1 and out[4].predicted == 0
    assert X.score_texts(docs_of([]), fitted).count() == 0
    none = X.fit(docs_of([(1, "a")]), spark.createDataFrame([], "doc_id long, quality int, toxic int"))
    assert X.score_texts(docs_of([(1, "idiot")]), none).first()["score"] == 0.0


def old_markup(page):
    """What the scanner must give on pages of moderate size, by one expression."""
    import html
    import re

    return html.unescape(re.sub(r"(?is)<(script|style)\b.*?</\1\s*>|<!--.*?-->|<[^>]*>", " ", page))


def test_markup_scanner():
    import random

    rng = random.Random(3)
    bits = ["<", ">", "<!--", "-->", "<script>", "</script >", "<style a='b'>", "</STYLE>", "<p>", "text ", "&amp;", "<scripts", "</script", "\n", "é"]
    for _ in range(3000):
        page = "".join(rng.choice(bits) for _ in range(rng.randint(0, 14)))
        assert L.visible_text(page) == old_markup(page), page


def test_hostile_pages_take_linear_time(spark):
    import time

    began = time.perf_counter()
    for bit in ("<!--", "<script ", "<", "<style>", "</script ", "<html ", "<html lang ", "&"):
        L.visible_text(bit * (5_000_000 // len(bit)))
    rows = [(k, bit * (2_000_000 // len(bit))) for k, bit in enumerate(("<html ", "<html lang ", "<html lang=", "lang = ", "<html lang" + " " * 1000))]
    got = {r.k: r.x for r in spark.createDataFrame([*rows, (9, "<!-- <p> --><HTML class='a' Lang = \"PT-br\">")], "k int, p string").select("k", L.declared_language(F.col("p")).alias("x")).collect()}
    assert time.perf_counter() - began < 60
    assert got[9] == "pt" and got[0] is None


def test_clashing_columns(spark, docs_of):
    df = docs_of([(k, "the cat sat on the mat and the dog ran" if k % 2 else "le chat est sur la table et le chien court", "h" + str(k % 3)) for k in range(40)])
    model = L.learn_text_model(df.withColumn("lang", F.when(F.col("doc_id") % 2 == 1, "en").otherwise("fr")))
    extra = ["_text", "_decl", "_host", "_suffix", "_domain", "_ll", "_q", "_hs", "_ds", "_fs", "_fd", "_x", "_d", "_h", "_dn", "_hn", "_parent", "_p", "_s0", "_k", "_k1"]
    plain = {r.doc_id: (r.language, r.probability) for r in L.identify(df, model, host=F.col("source")).collect()}
    out = L.identify(df.select("*", *[F.col("doc_id").alias(c) for c in extra]), model, host=F.col("source")).collect()
    assert {r.doc_id: (r.language, r.probability) for r in out} == plain and all(r[c] == r.doc_id for r in out for c in extra)


def test_scores_are_probabilities(fitted, docs, spark):
    s = X.Scorer(*fitted)
    one, two = s.text("the of idiot and"), s.text("the of 1d10t and a m0r0n")
    assert s.text("the of and") < 0.2 < 0.3 < one < two < 1
    labels = spark.read.parquet(f"{SF}/labels.parquet")
    out = X.score_texts(docs, fitted).join(labels.where("toxic IS NOT NULL"), "doc_id").where("NOT held_out").collect()
    assert abs(sum(r.score for r in out) - sum(r.toxic for r in out)) < 0.05 * len(out)  # calibrated where it learned


def test_regression_against_plain_descent():
    import random

    import numpy as np

    rng = random.Random(4)
    rows = [[f for f in range(4) if rng.random() < 0.4] for _ in range(300)]
    y = [int(rng.random() < 1 / (1 + 2.7 ** (1 - 2 * (0 in r) + (2 in r)))) for r in rows]
    bias, w = X.regress(rows, y, 4)
    m = np.array([[1.0] + [float(f in r) for f in range(4)] for r in rows])
    v, pull = np.zeros(5), np.array([1e-6, 1, 1, 1, 1]) * X.PENALTY
    for _ in range(20_000):
        v -= 0.005 * (m.T @ (1 / (1 + np.exp(-m @ v)) - y) + pull * v)
    assert np.allclose([bias, *w], v, atol=1e-4)


def test_decoder_against_all_paths(fitted):
    """Viterbi's cost is the least over every way to read a token."""
    import random

    model = fitted[1]

    def best(token, word="", before="", cost=0.0):
        if not token:
            k = [0, 0, *map(X._char_class, word)]
            return cost + model.cost[k[-2]][k[-1]][0]
        c, letters = token[0], (token[0] if token[0].isalpha() else "") + X.LOOKS.get(token[0], "")
        k = [0, 0, *map(X._char_class, word)]
        ways = [best(token[1:], word + x, c, cost + model.cost[k[-2]][k[-1]][X._char_class(x)] + (0.0 if x == c else X.LOOK_COST)) for x in letters]
        if c in X.SEPARATORS:
            ways.append(best(token[1:], word, c, cost + X.DROP_COST))
        elif c == before or word and word[-1] in letters:
            ways.append(best(token[1:], word, c, cost + X.REPEAT_COST))
        elif not letters:
            ways.append(best(token[1:], word, c, cost + X.LITERAL_COST))
        return min(ways)

    rng = random.Random(7)
    for _ in range(400):
        token = "".join(rng.choice("1d0t|!.-aos$iimr") for _ in range(rng.randint(1, 9)))
        assert abs(X.decode(token, model)[0] - best(token)) < 1e-9, token


def test_letters_of_other_scripts(docs_of, fitted):
    s = X.Scorer(*fitted)
    assert s.text("the mоrоn of") >= 0.3 and s.text("an idіоt and") >= 0.3  # Cyrillic letters inside
    assert s.text("мороз и солнце: день чудесный") < 0.3
