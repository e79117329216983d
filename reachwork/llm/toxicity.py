"""Toxicity of texts after noisy-channel deobfuscation.

Tokens with digits, symbols or repetitions (of two too), and runs of single spaced
characters (punctuation at their edges aside; words of a run may end anywhere), become lattices: a character may stand for itself, for a letter that it
resembles, for nothing (a separator or one more of a repetition).  Viterbi decoding under
a character trigram model picks the restored word.  The model is counted over all
documents; words that the classifier has learned are added to it.

The classifier is linear over what it reads in the restored text: the words that stand there,
those behind lattices and spaced runs, and their first four to six letters.  Which of these
features count is learned by covering (those that explain the toxic training documents,
weighed by their share of toxic ones); their weights come from a logistic regression with a
squared penalty (towards the odds of each feature by itself), trained on the same restored reading of the training texts, so a score is an
estimate of the probability of the label, and more evidence scores higher.  Both learn from at
most ``MAX_TRAINING_ROWS`` labelled rows (lowest hash of the id first).

Defined results: null and empty texts score 0; rows without a ``doc_id`` are scored and
count as not held out; repeated rows are scored each; with no training labels all scores
are 0; several labels of one id count as the largest; extra columns are ignored by
``score_texts``; texts and tokens of any length are processed whole.
"""

from __future__ import annotations

import heapq
import math
import re

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from reachwork.llm import textbytes as tb
from reachwork.llm.common import lean, stage, text_of

MAX_TRAINING_ROWS = 20_000
THRESHOLD = 0.3
#: Toxic training documents that a feature needs at least, its least share of toxic ones, and
#: how many missed documents a false alarm is worth.
LEAST_DOCS, LEAST_SHARE, ALARM_COST = 3, 0.8, 3.0
#: Support, against the best chosen feature's, and share of toxic documents from which a
#: feature is taken even if it explains nothing new.
STRONG_PART, STRONG_SHARE = 0.2, 0.98

# Letters that a character may stand for.
LOOKS = {
    "0": "o", "1": "il", "2": "z", "3": "e", "4": "a", "5": "s", "6": "g", "7": "t", "8": "b", "9": "g",
    "@": "a", "$": "s", "!": "i", "|": "il", "+": "t", "(": "c", "<": "c", "€": "e", "£": "l", "¡": "i",
    "а": "a", "е": "e", "о": "o", "р": "p", "с": "c", "у": "y", "х": "x", "і": "i", "ѕ": "s", "ԁ": "d", "к": "k", "м": "m", "т": "t", "ο": "o", "α": "a", "ι": "i", "ν": "v",
}
SEPARATORS = set(".-_*~'`^=/\\·•,:;#%&")
#: Penalty of the squared distance of the regression's weights from what each feature tells by
#: itself, and how far it is solved.
PENALTY, STEPS, TOLERANCE = 1.0, 60, 1e-8

#: Tokens whose features a worker remembers.
KNOWN_TOKENS = 100_000
# Costs (natural logarithms) of the channel.
LOOK_COST, DROP_COST, REPEAT_COST, LITERAL_COST = 0.7, 0.3, 0.4, 12.0

CLASSES = 28  # boundary, a to z, other letters
_CLASS = np.zeros(256, np.int64)
for _i in range(26):
    _CLASS[ord("a") + _i] = _CLASS[ord("A") + _i] = _i + 1
_CLASS[128:] = 27


def _char_class(c: str) -> int:
    return ord(c) - 96 if "a" <= c <= "z" else (27 if c.isalpha() else 0)


def _count_batches(batches):
    total = np.zeros(CLASSES**3, np.int64)
    for batch in batches:
        data, off = tb.text_bytes(batch.column("text"))
        for a in range(0, max(0, len(data) - 2), 1 << 20):
            c = _CLASS[data[a : a + (1 << 20) + 2]]
            total += np.bincount((c[:-2] * CLASSES + c[1:-1]) * CLASSES + c[2:], minlength=CLASSES**3)
    hit = np.flatnonzero(total)
    yield pa.RecordBatch.from_arrays([pa.array(hit), pa.array(total[hit])], ["gram", "n"])


def character_counts(docs: DataFrame) -> np.ndarray:
    """Trigram counts over the bytes of all texts: one array of fixed size a task, summed."""
    rows = docs.select(text_of().alias("text")).mapInArrow(lean(_count_batches), "gram long, n long").groupBy("gram").agg(F.sum("n").alias("n")).collect()
    out = np.zeros(CLASSES**3, np.float64)
    for r in rows:  # at most 28 ** 3 rows
        out[r["gram"]] = r["n"]
    return out


class CharacterModel:
    """Trigrams backed off to bigrams, as negative logarithms."""

    def __init__(self, counts: np.ndarray, words: dict[str, float] | None = None, share: float = 0.3):
        c = counts.reshape(CLASSES, CLASSES, CLASSES) + 0.01
        if words:
            extra = np.zeros_like(c)
            for w, weight in words.items():
                k = [0, 0, *(_char_class(x) for x in w), 0]
                for i in range(len(k) - 2):
                    extra[k[i], k[i + 1], k[i + 2]] += weight
            c = c / c.sum() * (1 - share) + extra / max(extra.sum(), 1e-9) * share
        else:
            c = c / c.sum()
        two = c.sum(axis=0)
        two = two / two.sum(axis=1, keepdims=True)
        three = c / np.maximum(c.sum(axis=2, keepdims=True), 1e-300)
        self.cost = (-np.log(0.9 * three + 0.1 * two[None])).tolist()


def restore(token: str, model: CharacterModel, boundaries: bool = False) -> str:
    """The likeliest word behind a token of lower-case characters; with ``boundaries`` the
    likeliest words, with spaces between."""
    return decode(token, model, boundaries)[1]


def decode(token: str, model: CharacterModel, boundaries: bool = False) -> tuple[float, str]:
    """(cost, word) of the likeliest word."""
    # state: (last two classes) -> (cost, word, last letter)
    beams: dict[tuple[int, int], tuple[float, str]] = {(0, 0): (0.0, "")}
    cost = model.cost
    before = ""
    for c in token:
        nxt: dict[tuple[int, int], tuple[float, str]] = {}
        letters = (c if c.isalpha() else "") + LOOKS.get(c, "")
        if boundaries:
            # the last word may end here
            ends = [(total + cost[a][b][0], word + " ") for (a, b), (total, word) in beams.items() if b]
            if ends and ((0, 0) not in beams or min(ends)[0] < beams[0, 0][0]):
                beams = beams | {(0, 0): min(ends)}
        for (a, b), (total, word) in beams.items():
            for x in letters:
                k = _char_class(x)
                v = total + cost[a][b][k] + (0.0 if x == c else LOOK_COST)
                if (b, k) not in nxt or v < nxt[b, k][0]:
                    nxt[b, k] = (v, word + x)
            if c in SEPARATORS or c == " ":
                drop = DROP_COST
            elif c == before or (word and word[-1] in letters):
                drop = REPEAT_COST
            elif not letters:
                drop = LITERAL_COST
            else:
                continue
            if (a, b) not in nxt or total + drop < nxt[a, b][0]:
                nxt[a, b] = (total + drop, word)
        beams, before = nxt or beams, c
    return min((total + cost[a][b][0], word) for (a, b), (total, word) in beams.items())


_EDGES = ".,;:?\"'()[]{}<>…*#%&-_~/\\«»"
_TAIL = re.compile(r"([!$@|+])\1+$")
_LONG_RUN = re.compile(r"(.)\1\1")
_DOUBLE = re.compile(r"(.)\1+")


def inner(token: str) -> str:
    """A token without its outer punctuation, in lower case, but with look-alikes at its end."""
    return token.lower().strip(_EDGES)


def squeezed(word: str) -> str:
    """A word with one letter for each repetition."""
    return _DOUBLE.sub(r"\1", word)


def core(token: str) -> str:
    """A token without its outer punctuation, in lower case."""
    t = token.lower().strip(_EDGES)
    t = _TAIL.sub("", t).strip(_EDGES)
    return t


def suspicious(t: str) -> bool:
    """Letters with something else among them, or three equal letters in a row."""
    if t.isalpha():
        return _LONG_RUN.search(t) is not None or not t.isascii() and any("a" <= c <= "z" for c in t) and any(c in LOOKS for c in t)
    return len(t) > 2 and any(c.isalpha() for c in t) or len(t) > 3 and t[0] in LOOKS and any(c in "@$!|" for c in t)


def readings(token: str, model: CharacterModel, may=lambda word: True) -> tuple[list[str], list[str]]:
    """The words that a token may be: those that stand there (itself, and the parts between its
    symbols), and those behind lattices (of the token with and without look-alikes at its end).
    ``may``: whether a token of plain letters with repetitions is worth a lattice."""
    t, full = core(token), inner(token)
    if not full:
        return [], []
    behind = [restore(x, model) for x in dict.fromkeys((t, full)) if x and (may(x) if x.isascii() and x.isalpha() and _DOUBLE.search(x) else suspicious(x) or x.isalpha() and _DOUBLE.search(x))]
    if not suspicious(t):
        t = t.rstrip("!|$@+")
        if not t or t.isalpha():
            return [t] if t else [], behind
    return [x for x in re.split(r"[\W\d_]+", t) if x], behind


def single(token: str) -> str:
    """The character that is left of a token without its outer punctuation, if it is one; else nothing."""
    if len(token) == 1:
        return token
    if token[0] not in _EDGES and token[-1] not in _EDGES:
        return ""
    t = token.strip(_EDGES)
    return t if len(t) == 1 else ""


def spaced_runs(tokens: list[str]) -> list[str]:
    """Runs of three or more single characters that spaces have torn apart, joined."""
    left = [single(t) for t in tokens]
    marks = "".join("1" if t else "0" for t in left)
    return ["".join(left[m.start() : m.end()]).lower() for m in re.finditer("1{3,}", marks)] if "111" in marks else []


def restored_text(text: str, model: CharacterModel) -> str:
    """The text with every suspicious token and spaced run replaced by its restoration."""
    out, i = [], 0
    tokens = text.split()
    while i < len(tokens):
        j = i
        while j < len(tokens) and single(tokens[j]):
            j += 1
        if j - i >= 3:
            out.append(restore("".join(map(single, tokens[i:j])).lower(), model, boundaries=True))
            i = j
            continue
        t = core(tokens[i])
        out.append(restore(t, model) if t and suspicious(t) else tokens[i])
        i += 1
    return " ".join(out)


def features(word: str) -> list[str]:
    return [word] + ["^" + word[:k] for k in (4, 5, 6) if len(word) > k]


_NOTHING: frozenset[str] = frozenset()
_LOOKING = frozenset(c for c in LOOKS if c.isalpha()) | frozenset(c.upper() for c in LOOKS if c.isalpha())


class Reader:
    """The learned features that a text shows, remembered by token from text to text (the
    memory is bounded)."""

    def __init__(self, names, model: CharacterModel):
        self.names, self.model, self.known = set(names), model, {}
        # words behind lattices have lost repetitions that belong to them
        self.squeezed: dict[str, list[str]] = {}
        for f in sorted(self.names):
            if not f.startswith("^"):
                self.squeezed.setdefault(squeezed(f), []).append(f)
        self.heads = {squeezed(f.lstrip("^")) for f in self.names}
        self.lengths = sorted({len(h) for h in self.heads})
        # how words with such beginnings may begin themselves
        self.starts = {h[:2] for h in self.heads} | {h[:1] * 2 for h in self.heads}

    def may(self, word: str) -> bool:
        """Whether a word that has only lost repetitions of letters can show a feature: its letters
        without any repetition begin like one.  (Restoring such a word does not change these.)"""
        s = squeezed(word)
        return any(s[:k] in self.heads for k in self.lengths if k <= len(s))

    def behind(self, word: str) -> set[str]:
        """Features of a restored word."""
        return {f for f in features(word) if f in self.names}.union(self.squeezed.get(squeezed(word), ()))

    def token(self, token: str) -> frozenset[str]:
        bare = token.strip(_EDGES)
        if bare.isalpha() and (bare.isascii() or _LOOKING.isdisjoint(bare)):
            # letters that stand for themselves: a feature shows only behind a beginning like its own
            word = bare.lower()
            if len(word) > 1 and word[:2] not in self.starts or not self.may(word):
                return _NOTHING
        s = self.known.get(token)
        if s is None:
            plain, behind = readings(token, self.model, self.may)
            s = frozenset(f for r in plain for f in features(r) if f in self.names).union(*map(self.behind, behind))
            if len(self.known) > KNOWN_TOKENS:
                self.known.clear()
            self.known[token] = s
        return s

    def text(self, text: str) -> set[str]:
        tokens = text.split()
        out = set().union(*map(self.token, set(tokens)))
        for run in spaced_runs(tokens):
            # a run may begin or end with a word of one letter
            for a in (0, 1):
                for b in (len(run), len(run) - 1):
                    if b - a >= 3:
                        out |= self.behind(restore(run[a:b], self.model))
                        for x in restore(run[a:b], self.model, True).split():
                            if len(x) > 2:
                                out |= self.behind(x)
        return out


class Scorer:
    """Probability of the label: ``weights`` (logarithms of odds) of the features shown, and ``bias``."""

    def __init__(self, weights: dict[str, float], model: CharacterModel, bias: float = -3.0):
        self.weights, self.bias, self.reader = weights, bias, Reader(weights, model)

    def text(self, text: str) -> float:
        shown = self.reader.text(text)
        if not shown and (not text or not self.weights):
            return 0.0
        return 1 / (1 + math.exp(-(self.bias + math.fsum(self.weights[f] for f in shown))))


def own_odds(names: list[str], shares: dict[str, float], bias: float) -> np.ndarray:
    """What each feature adds to ``bias`` by itself, so that its share of toxic documents comes
    out; a word and its prefixes show together and divide it."""
    chain = lambda f: f.lstrip("^")[:4]
    size: dict[str, int] = {}
    for f in names:
        size[chain(f)] = size.get(chain(f), 0) + 1
    return np.array([(math.log(shares[f] / (1 - shares[f])) - bias) / size[chain(f)] for f in names])


def regress(rows: list[list[int]], labels: list[int], n: int, prior: np.ndarray | None = None) -> tuple[float, np.ndarray]:
    """(bias, weights) of a logistic regression over ``n`` features with a squared penalty on the
    distance from ``prior`` (the bias goes free), by Newton's method; ``rows`` list the features of
    each example.  Words that always come with stronger ones keep what they tell by themselves."""
    goal = np.concatenate(([0.0], np.zeros(n) if prior is None else prior))
    owner = np.repeat(np.arange(len(rows)), [len(r) for r in rows])
    column = np.array([f for r in rows for f in r], np.int64) + 1
    y, w, pull = np.array(labels, np.float64), goal.copy(), np.full(n + 1, PENALTY)
    pull[0] = 1e-6
    for _ in range(STEPS):
        z = w[0] + np.bincount(owner, w[column], len(rows))
        p = 1 / (1 + np.exp(-np.clip(z, -30, 30)))
        v = p * (1 - p) + 1e-9
        slope = np.concatenate(([np.sum(p - y)], np.bincount(column, (p - y)[owner], n + 1)[1:])) + pull * (w - goal)
        # the curvature from the pairs of features inside each row (few features a row)
        curve = np.diag(pull)
        curve[0, 0] += v.sum()
        np.add.at(curve, (0, column), v[owner])
        np.add.at(curve, (column, 0), v[owner])
        for r, own in enumerate(rows):
            if own:
                at = np.array(own) + 1
                curve[np.ix_(at, at)] += v[r]
        step = np.linalg.solve(curve, slope)
        w -= step * min(1.0, 4.0 / max(1e-12, np.abs(step).max()))
        if np.abs(step).max() < TOLERANCE:
            break
    return float(w[0]), w[1:]


_WORDS = re.compile(r"[^\W\d_]+")


def document_features(text: str) -> set[str]:
    out: set[str] = set()
    for w in set(_WORDS.findall(text.lower())):
        out.update(features(w))
    return out


def _feature_batches(wanted):
    """Documents that have each feature (of ``wanted``, if given) by partition."""

    def run(batches):
        seen: dict[str, int] = {}
        for batch in batches:
            for t in batch.column("text").to_pylist():
                own = document_features(t)
                for f in own if wanted is None else own & wanted:
                    seen[f] = seen.get(f, 0) + 1
        keys = list(seen)
        for a in range(0, len(keys), 50_000):
            part = keys[a : a + 50_000]
            yield pa.RecordBatch.from_arrays([pa.array(part, pa.string()), pa.array([seen[k] for k in part], pa.int64())], ["feature", "n"])

    return run


def held_out():
    return F.coalesce(F.crc32(F.col("doc_id").cast("string").cast("binary")) % 4 == 2, F.lit(False))


def learn(docs: DataFrame, labels: DataFrame, max_rows: int = MAX_TRAINING_ROWS) -> tuple[dict[str, float], DataFrame | None]:
    """The features that count, each with its share of toxic documents, from labelled rows outside
    the held-out ones; and these rows (``text, toxic``), staged."""
    spark = docs.sparkSession
    picked = (
        labels.where(F.col("toxic").isNotNull() & F.col("doc_id").isNotNull()).where(~held_out())
        .groupBy("doc_id").agg(F.max("toxic").alias("toxic")).orderBy(F.xxhash64("doc_id"), "doc_id").limit(max_rows).collect()
    )
    if not any(r["toxic"] for r in picked):
        return {}, None
    chosen = F.broadcast(spark.createDataFrame([(r["doc_id"], int(r["toxic"] > 0)) for r in picked], "doc_id long, toxic int"))  # bounded by max_rows
    # copies of a text count once; the sample is small enough to be dealt anew by text
    rows = stage(docs.select("doc_id", text_of().alias("text")).join(chosen, "doc_id").groupBy("text").agg(F.max("toxic").alias("toxic")), "toxicity-sample")

    def count(flag: int, wanted) -> DataFrame:
        return rows.where(F.col("toxic") == flag).select("text").mapInArrow(lean(_feature_batches(wanted)), "feature string, n long").groupBy("feature").agg(F.sum("n").alias("n"))

    toxic = {r["feature"]: r["n"] for r in count(1, None).where(F.col("n") >= LEAST_DOCS).collect()}  # bounded by the sample
    clean = {r["feature"]: r["n"] for r in count(0, frozenset(toxic)).collect()}
    base = sum(r["toxic"] > 0 for r in picked) / len(picked)
    least = least_support(len(toxic), base)
    pure = sorted(f for f, n in toxic.items() if n >= max(least, LEAST_SHARE * (n + clean.get(f, 0))))
    held = [r["own"] for r in rows.where("toxic = 1").select("text").mapInArrow(lean(_own_batches(pure)), "own array<int>").collect()]  # toxic rows of the sample
    chosen = set(cover(pure, held, toxic, clean))
    # and those that are as common and as pure, though others have explained their documents
    often = STRONG_PART * max((toxic[f] for f in chosen), default=0)
    chosen |= {f for f in pure if toxic[f] >= often and toxic[f] >= STRONG_SHARE * (toxic[f] + clean.get(f, 0))}
    return {f: (toxic[f] + 1) / (toxic[f] + clean.get(f, 0) + 2) for f in sorted(chosen)}, rows


def least_support(tried: int, base: float) -> int:
    """Toxic documents from which a feature met in no other is unlikely to be luck, given how
    many features were tried."""
    return max(LEAST_DOCS, math.ceil(math.log(10 * max(tried, 1)) / -math.log(min(max(base, 1e-6), 0.9))))


def _own_batches(wanted: list[str]):
    at = {f: i for i, f in enumerate(wanted)}

    def run(batches):
        for batch in batches:
            own = [[at[f] for f in document_features(t) if f in at] for t in batch.column("text").to_pylist()]
            yield pa.RecordBatch.from_arrays([pa.array(own, pa.list_(pa.int32()))], ["own"])

    return run


def cover(names: list[str], documents: list[list[int]], toxic: dict[str, int], clean: dict[str, int]) -> list[str]:
    """Features that explain the toxic documents: again and again the one that most documents
    without a chosen feature have, less ``ALARM_COST`` for each clean document of its part
    (ties: the more frequent, then the longer one), as long as there is one that gains.
    Words that merely keep toxic company, or stand in copies of one toxic text, explain
    nothing new and are left out."""
    has: dict[int, set[int]] = {}
    for d, own in enumerate(documents):
        for f in own:
            has.setdefault(f, set()).add(d)
    gain = lambda f, new: new * (1 - ALARM_COST * clean.get(names[f], 0) / toxic[names[f]])
    heap = [(-gain(f, len(docs)), -toxic[names[f]], -len(names[f]), names[f], f) for f, docs in has.items()]
    heapq.heapify(heap)
    done: set[int] = set()
    chosen = []
    while heap:
        g, *rest, f = heapq.heappop(heap)
        now = gain(f, len(has[f] - done))
        if now <= 0:
            continue
        if now < -g:  # counted before others were chosen
            heapq.heappush(heap, (-now, *rest, f))
            continue
        chosen.append(names[f])
        done |= has[f]
    return chosen


def _score_batches(state):
    def run(batches):
        weights, model, bias = state.value
        scorer = Scorer(weights, model, bias)
        for batch in batches:
            scores = [scorer.text(t) for t in batch.column("text").to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), batch.column("held_out"), pa.array(scores, pa.float64())], ["doc_id", "held_out", "score"])

    return run


def _read_batches(state):
    def run(batches):
        names, model = state.value
        at, reader = {f: i for i, f in enumerate(names)}, Reader(names, model)
        for batch in batches:
            own = [sorted(at[f] for f in reader.text(t)) for t in batch.column("text").to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column("toxic"), pa.array(own, pa.list_(pa.int32()))], ["toxic", "own"])

    return run


def fit(docs: DataFrame, labels: DataFrame, max_rows: int = MAX_TRAINING_ROWS) -> tuple[dict[str, float], CharacterModel, float]:
    """(weights, character model, bias)."""
    shares, rows = learn(docs, labels, max_rows)
    words = {f: w for f, w in shares.items() if w >= THRESHOLD and not f.startswith("^")}
    model = CharacterModel(character_counts(docs), words)
    if not shares:
        return {}, model, 0.0
    names = sorted(shares)
    state = docs.sparkSession.sparkContext.broadcast((names, model))  # features of a bounded sample, and a table of fixed size
    read = sorted((list(r["own"]), r["toxic"]) for r in rows.select("text", "toxic").mapInArrow(lean(_read_batches(state)), "toxic int, own array<int>").collect())  # bounded by max_rows
    silent = [t for r, t in read if not r]
    quiet = (sum(silent) + 1) / (len(silent) + 2)  # share of toxic ones where nothing shows
    prior = own_odds(names, shares, math.log(quiet / (1 - quiet)))
    bias, weights = regress([r for r, _ in read], [t for _, t in read], len(names), prior)
    return dict(zip(names, weights.tolist())), model, bias


def score_texts(docs: DataFrame, fitted: tuple[dict[str, float], CharacterModel, float], threshold: float = THRESHOLD) -> DataFrame:
    """``doc_id, held_out, score, predicted``."""
    state = docs.sparkSession.sparkContext.broadcast(fitted)  # features of a bounded sample, and a table of fixed size
    out = docs.select("doc_id", held_out().alias("held_out"), text_of().alias("text")).mapInArrow(lean(_score_batches(state)), "doc_id long, held_out boolean, score double")
    return out.withColumn("predicted", (F.col("score") >= threshold).cast("int"))


def restore_texts(docs: DataFrame, model: CharacterModel) -> DataFrame:
    """``doc_id, restored``: the texts as the classifier reads them."""
    state = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches):
        for batch in batches:
            done = [restored_text(t, state.value) for t in batch.column("text").to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(done, pa.string())], ["doc_id", "restored"])

    return docs.select("doc_id", text_of().alias("text")).mapInArrow(lean(run), "doc_id long, restored string")
