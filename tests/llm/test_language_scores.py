"""Scores of the language model against plain Python; equal texts score equally; long texts take little memory."""

import math
import random
import subprocess
import sys
from pathlib import Path

from lexdep.llm import language_id

BITS = 10


def bucket(gram, bits=BITS):
    h = 0
    for i, c in enumerate(gram, 1):
        h = (h * 0x01000193 + ord(c) + i) & 0xFFFFFFFF
    return (h * 0x9E3779B1 & 0xFFFFFFFF) >> (32 - bits)


def grams(text):
    t = text.lower()
    return [t[i : i + n] for n in (1, 2, 3) for i in range(len(t) - n + 1)]


def test_scores_against_plain_python(spark, monkeypatch):
    learnt = [("der hund und die katze", "de"), ("ein mann ging nach hause", "de"), ("the cat sat on a mat", "en"), ("a man went home", "en"), ("le chat", "fr"), (None, "fr"), ("x", None)]
    asked = ["the dog went", "Der Mann", "", "123", "le", "katze sat home " * 40, "ẞtraße 🙂"]
    monkeypatch.setattr(language_id, "CHUNK", 7)
    model = language_id.fit(spark.createDataFrame(learnt, "text string, lang string"), BITS)
    counts, rows = {}, {}
    for text, lang in learnt:
        if text is not None and lang is not None:
            rows[lang] = rows.get(lang, 0) + 1
            for g in grams(text):
                counts.setdefault(lang, {})[bucket(g)] = counts.setdefault(lang, {}).get(bucket(g), 0) + 1
    names, scores = language_id.posterior(asked, model)
    for text, name, score in zip(asked, names, scores, strict=True):
        logs = {}
        for lang, own in counts.items():
            total = sum(own.values()) + 0.5 * (1 << BITS)
            logs[lang] = math.log(rows[lang] / sum(rows.values())) + sum(math.log((own.get(bucket(g), 0) + 0.5) / total) for g in grams(text))
        best = max(sorted(logs), key=logs.get)
        true = 1 / sum(math.exp(v - logs[best]) for v in logs.values())
        assert (name, score) == ("und", 0) if not any(map(str.isalpha, text)) else name == best and abs(score - true) < 1e-3


def test_equal_texts_score_equally_wherever_they_lie(spark):
    random.seed(4)
    texts = ["".join(random.choice("abcdefgh ") for _ in range(random.randint(1, 400))) for _ in range(40)] * 5
    rows = spark.createDataFrame([(i, t, "ab"[len(t) % 2]) for i, t in enumerate(texts)], "doc_id long, text string, lang string")
    model = language_id.fit(rows)
    for parts in (1, 3, 8):
        scored = {r["doc_id"]: (r["lang_pred"], r["score"]) for r in language_id.predict(rows.repartition(parts), model).collect()}
        assert all(scored[i] == scored[i % 40] for i in scored)
        if parts == 1:
            first = scored
        assert scored == first


def test_a_text_of_twenty_megabytes_takes_under_a_gigabyte():
    code = (
        "import numpy as np, resource; from lexdep.llm import language_id as L;"
        "m = L.LanguageModel(tuple('abcdefgh'), np.random.default_rng(1).random((1 << 15, 8)) - 9, np.zeros(8));"
        "before = resource.getrusage(resource.RUSAGE_SELF).ru_maxrss; L.posterior(['some words of a text ' * 1_000_000], m);"
        "print(resource.getrusage(resource.RUSAGE_SELF).ru_maxrss - before)"
    )
    out = subprocess.run([sys.executable, "-c", code], capture_output=True, text=True, check=True, cwd=Path(__file__).parents[2])
    assert int(out.stdout.split()[-1]) < 700_000
