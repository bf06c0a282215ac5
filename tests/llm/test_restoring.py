"""Viterbi against all paths of its lattice; a fit does not hang on the order of rows."""

import random
from itertools import product

import numpy as np
import pytest

from lexdep.llm import toxicity as T


def cost_of(path, costs, log_chance):
    """Channel and language model along one choice of letters, a blank behind it; repeated edges count once."""
    code = lambda c: ord(c) - 97 if "a" <= c <= "z" else T.EDGE if c == " " else T.OTHER
    x = y = T.EDGE
    total = sum(costs)
    for c in "".join(path) + " ":
        if code(c) == T.EDGE == y:
            continue
        total += log_chance[x, y, code(c)]
        x, y = y, code(c)
    return total


@pytest.mark.parametrize("token", ["m0r0n", "l o s e r", "1d10t", "stuuupid", "a-b", "h3ll00 6", "x  x x", "é1a", "0", "ss|!1"])
def test_viterbi_finds_the_best_of_all_paths(token):
    rnd = np.random.default_rng(len(token))
    log_chance = np.log(rnd.dirichlet(np.ones(T.CLASSES), (T.CLASSES, T.CLASSES)))
    options = T.lattice(token)
    best = max((cost_of([c for c, _ in path], [p for _, p in path], log_chance), "".join(c for c, _ in path).strip()) for path in product(*options))
    found = T.viterbi(token, log_chance)
    same = {"".join(c for c, _ in path).strip() for path in product(*options) if cost_of([c for c, _ in path], [p for _, p in path], log_chance) > best[0] - 1e-9}
    assert found in same


def test_fit_does_not_hang_on_the_rows_order(spark):
    random.seed(2)
    words = ["table", "chair", "idiot", "moron", "river", "stone", "cloud", "tree"]
    texts = [(i, " ".join(random.choices(words, k=12)) + f" t{i % 40}") for i in range(80)]
    texts = [(i, texts[i % 40][1]) for i in range(80)]  # every text twice, under both labels
    labels = [(i, 1 if i < 40 or "idiot" in t else 0) for i, t in texts]
    fits = []
    for turn in (1, -1):
        docs, marks = spark.createDataFrame(texts[::turn], "doc_id long, text string"), spark.createDataFrame(labels[::turn], "doc_id long, toxic int")
        m = T.fit(docs.repartition(3 + turn), marks)
        fits.append((m.words.tolist(), m.weights.tolist(), m.offset, m.slope))
    assert fits[0] == fits[1]


def test_weights_are_log_odds_of_telling_words(spark):
    good, bad = [f"calm words here number{i}" for i in range(60)], [f"rotten words here number{i}" for i in range(60, 120)]
    docs = spark.createDataFrame(list(enumerate(good + bad)), "doc_id long, text string")
    m = T.fit(docs, spark.createDataFrame([(i, int(i >= 60)) for i in range(120)], "doc_id long, toxic int"))
    from lexdep.llm.arrow_text import Joined

    assert m.words.tolist() == Joined([b"rotten"]).word_hash().tolist() and m.weights.tolist() == pytest.approx([np.log(60.5 / 61) - np.log(0.5 / 61)])
    sums = T.weight_sums([b"Rotten r0tten things", b"calm", b""], T.Reader(m.log_chance), m.words, m.weights)
    assert sums.tolist() == pytest.approx([m.weights[0], 0, 0])
