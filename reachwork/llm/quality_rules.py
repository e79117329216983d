"""Learned decision lists over text statistics (native: DataFrame functions only).

``text_measures`` computes the statistics, ``learn_rules`` runs sequential covering
(grow a conjunction of thresholds by information gain, prune it on held-back rows,
take the rows it covers away, repeat) on a bounded sample of labelled rows, and
``DecisionList.verdict`` emits the rules as one ordered CASE expression.

Defined results: a null or empty text has no words and fails the base rule; repeated
rows each get their own result; rows without a label, or whose label is null, are never
learned from; with no labelled rows (or only one class) the list is empty and keeps
everything that the base rule keeps.  Extra columns of the input are carried along by
``apply_rules`` unless they are named like one of its outputs, which then win.
"""

from __future__ import annotations

import math
from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from reachwork.llm.common import fresh_names, text_of, word_array

#: Words in a window that counts as repeated.
WINDOW = 5
#: Labelled rows that the rules are learned from, at most (lowest hash of the id first).
MAX_TRAINING_ROWS = 20_000

COUNTS = ["n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words"]
RATIOS = ["word_length", "symbol_share", "dup_line_share", "repeat_share", "upper_share", "bang_share", "words_total"]


def _count(text: Column, keep: str) -> Column:
    """Code points of ``text`` in the character class ``keep``."""
    return F.char_length(F.regexp_replace(text, f"[^{keep}]+", "")).cast("long")


def _pin() -> Column:
    """Zero, but not foldable: keeps later filters above the projection that computes the
    measures.  Pushed below, a filter would hold copies of the array expressions inside
    their own lambdas, and so evaluate them once for each word."""
    return F.least(F.spark_partition_id(), F.lit(0)).cast("long")


def text_measures(docs: DataFrame, text_col: str = "text") -> DataFrame:
    """``docs`` with the five counts, ``n_lines``, ``n_upper`` and ``n_bangs``.

    Everything is computed inside the row: no shuffle, whatever the skew.
    """
    t, w, lines, hashes, wins, ordered = fresh_names(docs.columns, "_t", "_w", "_lines", "_h", "_win", "_sorted")
    out = docs.withColumn(t, text_of(text_col))
    out = out.withColumn(w, word_array(F.col(t)))
    out = out.withColumn(lines, F.filter(F.split(F.col(t), "\n"), lambda x: x.rlike(r"[^\x20\x09-\x0D]")))
    out = out.withColumn(hashes, F.when(F.size(w) > WINDOW, F.transform(w, lambda x: F.xxhash64(x))))
    h = F.col(hashes)
    # hash of each window, from the hashes of its words
    out = out.withColumn(
        wins,
        F.when(h.isNotNull(), F.transform(F.sequence(F.lit(0), F.size(w) - WINDOW), lambda i: F.xxhash64(*[F.get(h, i + k) for k in range(WINDOW)]))),
    )
    win = F.col(wins)
    # only texts in which some window comes back pay for the sort
    out = out.withColumn(
        ordered,
        F.when(F.size(F.array_distinct(win)) < F.size(win), F.sort_array(F.transform(win, lambda x, i: F.struct(x.alias("x"), i.alias("i"))))),
    )
    s = F.col(ordered)
    again = F.sort_array(
        F.filter(
            F.transform(s, lambda e, k: F.when((F.get(s, k - 1)["x"] == e["x"]) | (F.get(s, k + 1)["x"] == e["x"]), e["i"])),
            lambda i: i.isNotNull(),
        )
    )
    covered = F.aggregate(
        again,
        F.struct(F.lit(0).alias("n"), F.lit(0).alias("end")),
        lambda acc, i: F.struct((acc["n"] + i + WINDOW - F.greatest(acc["end"], i)).alias("n"), (i + WINDOW).alias("end")),
        lambda acc: acc["n"],
    )
    out = (
        out.withColumn("n_words", F.size(w).cast("long"))
        .withColumn("word_chars", F.char_length(F.array_join(w, "")).cast("long"))
        .withColumn("n_symbols", _count(F.col(t), "#*$%&|<>"))
        .withColumn("n_dup_lines", (F.size(lines) - F.size(F.array_distinct(lines))).cast("long"))
        .withColumn("n_repeat_words", F.when(s.isNull(), F.lit(0)).otherwise(covered).cast("long") + _pin())
        .withColumn("n_lines", F.size(lines).cast("long"))
        .withColumn("n_upper", _count(F.col(t), r"\p{Lu}"))
        .withColumn("n_bangs", _count(F.col(t), "!"))
    )
    return out.drop(t, w, lines, hashes, wins, ordered)


def base_failed() -> Column:
    return (F.col("n_words") < 10) | (100 * F.col("n_repeat_words") > 20 * F.col("n_words"))


def ratio_columns() -> dict[str, Column]:
    """The learner's inputs as expressions over the counts."""

    def per(a: str, b: str) -> Column:
        return F.when(F.col(b) > 0, F.col(a) / F.col(b)).otherwise(F.lit(0.0))

    return {
        "word_length": per("word_chars", "n_words"),
        "symbol_share": per("n_symbols", "n_words"),
        "dup_line_share": per("n_dup_lines", "n_lines"),
        "repeat_share": per("n_repeat_words", "n_words"),
        "upper_share": per("n_upper", "word_chars"),
        "bang_share": per("n_bangs", "n_words"),
        "words_total": F.col("n_words").cast("double"),
    }


@dataclass(frozen=True)
class Threshold:
    name: str
    above: bool
    value: float

    def holds(self, row: dict) -> bool:
        return row[self.name] >= self.value if self.above else row[self.name] < self.value

    def column(self, inputs: dict[str, Column]) -> Column:
        return inputs[self.name] >= F.lit(self.value) if self.above else inputs[self.name] < F.lit(self.value)

    def __str__(self) -> str:
        return f"{self.name} {'>=' if self.above else '<'} {self.value:.6g}"


@dataclass
class Rule:
    tests: list[Threshold]
    covered_bad: int = 0
    covered_good: int = 0

    def holds(self, row: dict) -> bool:
        return all(t.holds(row) for t in self.tests)

    def __str__(self) -> str:
        return " AND ".join(map(str, self.tests)) + f" -> reject ({self.covered_bad} bad, {self.covered_good} good)"


@dataclass
class DecisionList:
    rules: list[Rule] = field(default_factory=list)

    def verdict(self, inputs: dict[str, Column] | None = None) -> Column:
        """True (keep) unless a rule fires; rules are tried in the order learned."""
        inputs = inputs or ratio_columns()
        out: Column | None = None
        for rule in self.rules:
            test = rule.tests[0].column(inputs)
            for t in rule.tests[1:]:
                test = test & t.column(inputs)
            out = F.when(test, F.lit(False)) if out is None else out.when(test, F.lit(False))
        return F.lit(True) if out is None else out.otherwise(F.lit(True))

    def keeps(self, row: dict) -> bool:
        return not any(r.holds(row) for r in self.rules)


def _information(bad: int, good: int) -> float:
    return math.log2(bad / (bad + good)) if bad else -math.inf


def _best_threshold(rows: list[dict], names: list[str], cuts: dict[str, list[float]]) -> tuple[float, Threshold | None]:
    """The test with the largest gain: bad rows kept times the rise in information."""
    from bisect import bisect_right

    bad = sum(r["bad"] for r in rows)
    before = _information(bad, len(rows) - bad)
    best: tuple[float, Threshold | None] = (0.0, None)
    for name in names:
        c = cuts[name]
        n_bad, n_all = [0] * (len(c) + 1), [0] * (len(c) + 1)
        for r in rows:  # bin b: value >= c[b - 1]
            b = bisect_right(c, r[name])
            n_all[b] += 1
            n_bad[b] += r["bad"]
        low_bad = low_all = 0
        for b, value in enumerate(c):
            low_bad += n_bad[b]
            low_all += n_all[b]
            for above, p, t in ((False, low_bad, low_all), (True, bad - low_bad, len(rows) - low_all)):
                if p and t < len(rows):
                    gain = p * (_information(p, t - p) - before)
                    if gain > best[0] + 1e-12:
                        best = (gain, Threshold(name, above, value))
    return best


def _worth(rule: list[Threshold], rows: list[dict]) -> float:
    p = n = 0
    for r in rows:
        if all(t.holds(r) for t in rule):
            p += r["bad"]
            n += 1 - r["bad"]
    return (p - n) / (p + n) if p + n else -1.0


def learn_list(rows: list[dict], names: list[str] | None = None, max_rules: int = 12, max_tests: int = 4, bins: int = 48, least_precision: float = 0.8) -> DecisionList:
    """Sequential covering over ``rows`` (dicts of inputs and ``bad`` 0/1), in their order.

    Every third row is held back for pruning.  A rule is accepted only while it is right
    for at least ``least_precision`` of the rows that it covers, both on the rows it grew
    on and on those held back.
    """
    names = names or RATIOS
    grow, held = [r for i, r in enumerate(rows) if i % 3], [r for i, r in enumerate(rows) if not i % 3]
    cuts = {}
    for name in names:
        values = sorted({r[name] for r in grow})
        at = {values[min(len(values) - 1, (k * len(values)) // bins)] for k in range(1, bins)} if values else set()
        by_rank = sorted(r[name] for r in grow)
        at |= {by_rank[min(len(by_rank) - 1, (k * len(by_rank)) // bins)] for k in range(1, bins)} if by_rank else set()
        cuts[name] = sorted(at)
    out = DecisionList()
    while len(out.rules) < max_rules and any(r["bad"] for r in grow):
        tests: list[Threshold] = []
        inside = grow
        while len(tests) < max_tests and any(not r["bad"] for r in inside):
            gain, test = _best_threshold(inside, names, cuts)
            if test is None or gain <= 0:
                break
            tests.append(test)
            inside = [r for r in inside if test.holds(r)]
        if not tests:
            break
        # prune: drop last tests while that does not hurt on the rows held back
        best = max(range(1, len(tests) + 1), key=lambda k: (_worth(tests[:k], held), -k))
        tests = tests[:best]
        p = sum(r["bad"] for r in grow if all(t.holds(r) for t in tests))
        n = sum(1 - r["bad"] for r in grow if all(t.holds(r) for t in tests))
        if p < 2 or p < least_precision * (p + n) or _worth(tests, held) < 2 * least_precision - 1:
            break
        out.rules.append(Rule(tests, p, n))
        grow = [r for r in grow if not all(t.holds(r) for t in tests)]
        held = [r for r in held if not all(t.holds(r) for t in tests)]
    return out


def learn_rules(docs: DataFrame, labels: DataFrame, max_rows: int = MAX_TRAINING_ROWS, **options) -> DecisionList:
    """Learn from at most ``max_rows`` labelled documents that pass the base rule.

    The sample is the labelled ids with the lowest hash, so it is a uniform one and the
    same in every run.  Its statistics (a few numbers a row, bounded by ``max_rows``)
    come to the driver; the texts do not.
    """
    spark = docs.sparkSession
    picked = (
        labels.where(F.col("quality").isNotNull() & F.col("doc_id").isNotNull())
        .groupBy("doc_id").agg(F.min("quality").alias("quality"))
        .orderBy(F.xxhash64("doc_id"), "doc_id").limit(max_rows)
    )
    wanted = spark.createDataFrame([tuple(r) for r in picked.collect()], "doc_id long, quality int")
    stats = text_measures(docs.select("doc_id", "text").join(F.broadcast(wanted), "doc_id"))  # bounded by max_rows
    inputs = ratio_columns()
    found = stats.select(F.xxhash64("doc_id").alias("h"), "doc_id", "quality", base_failed().alias("failed"), *[c.alias(n) for n, c in inputs.items()])
    # sorted here: a sort in the plan would measure every text twice, once to find its ranges
    rows = [{n: r[n] for n in RATIOS} | {"bad": 1 - int(r["quality"] > 0)} for r in sorted(found.collect()) if not r["failed"]]
    return learn_list(rows, **options)


def apply_rules(docs: DataFrame, rules: DecisionList, text_col: str = "text") -> DataFrame:
    """``docs`` with all measures, ``base_failed`` and ``kept``."""
    out = text_measures(docs, text_col).withColumn("base_failed", base_failed())
    return out.withColumn("kept", ~F.col("base_failed") & rules.verdict())
