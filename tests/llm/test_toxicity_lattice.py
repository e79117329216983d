"""Repetitions of two, look-alikes at the end, and punctuated or successive spaced words."""

import numpy as np
import pytest

from reachwork.llm import toxicity as T

WEIGHTS = {"idiot": 5.0, "stupid": 5.0, "ass": 5.0}
CLEAN = "the committee will discuss a good letter about small apples as soon as all books arrive!! I see a b c here"


def scorer():
    counts = np.zeros(T.CLASSES**3)
    text = np.frombuffer((CLEAN + " ").encode() * 20, np.uint8)
    c = T._CLASS[text]
    np.add.at(counts, (c[:-2] * T.CLASSES + c[1:-1]) * T.CLASSES + c[2:], 1)
    return T.Scorer(WEIGHTS, T.CharacterModel(counts, WEIGHTS))


@pytest.mark.parametrize("text", ["you iidiott", "so stuupid", "an a$$ he is", "i d i o t.", '"i d i o t"', "s t u p i d i d i o t", "S T U P I D, I D I O T!"])
def test_found(text):
    assert scorer().text(text) >= T.THRESHOLD


def test_clean_stays_clean():
    assert scorer().text(CLEAN) < T.THRESHOLD


def test_plain_repetitions_lose_nothing_by_the_filter():
    """The filter of words with repetitions never hides a feature that decoding would show."""
    import random

    r = scorer().reader
    rng = random.Random(3)
    for _ in range(2000):
        word = "".join(c * rng.choice((1, 1, 1, 2, 3)) for c in rng.choice(["idiot", "stupid", "ass", "assorted", "letter", "idiom", "pass", "élan", "idîot", "a", "i"])) + rng.choice(["", "", "s", "ee", "!", ",", "é"])
        word = rng.choice(["", "", "(", "'"]) + (word if rng.random() < 0.8 else word.upper())
        plain, behind = T.readings(word, r.model)
        want = {f for w in plain for f in T.features(w) if f in r.names}.union(*map(r.behind, behind))
        assert r.token(word) == want, word
