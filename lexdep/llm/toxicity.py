"""Toxicity: noisy-channel deobfuscation, then a score of the restored text.

A character language model (interpolated trigrams over 28 classes) is counted over all texts. Tokens that look disguised
(letters mixed with digits or symbols that stand for letters, a letter three times or more, single letters with one separator between)
become lattices: each character offers what it may stand for, each run may be doubled letters or one, a separator may
be dropped or part words. Viterbi finds the likeliest path under channel and language model; the restored word joins the text's
own words. Words that toxic labelled texts have far more often than others (by the likelihood-ratio statistic, a text and its copies
counting once) carry their log odds, and are then mixed into the language model; a logistic curve over the sum of a text's weights gives the score.

Labels come from a bounded sample of labelled rows that are not held out; the language model has every text's counts.

Cases: a null or empty text has no words and gets the score of a text without any weight; without labelled rows of both kinds
every score is 0; a text whose copies carry both labels counts as toxic; texts are read whole, disguised tokens of any length too;
rows that repeat are scored alike; an empty table gives an empty result; other columns are not read.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from lexdep.functions.durable import cut
from lexdep.llm.arrow_text import Joined, as_bytes, blocks, column, map_arrow

#: Rows whose id's CRC-32 leaves this remainder modulo FOLDS are held out.
FOLDS, HELD_OUT = 5, 0
#: At most so many labelled rows, by smallest hash of the id, fit the weights.
MAX_LABELLED = 20_000
#: Least likelihood-ratio statistic of a word that carries weight.
LEAST_EVIDENCE = 20.0
#: Strength of a shorter context in the language model.
STRENGTH = 20.0
LEAST_SPACED = 4
#: Longest token, in bytes, whose restored form is remembered; longer ones are restored each time.
MAX_REMEMBERED = 100
#: Part of the words that carry weight in the language model that restores tokens for scoring.
VOCABULARY_SHARE = 0.5
#: Fixed: what a digit or symbol may stand for.
LOOKALIKES = {"0": "o", "1": "il", "2": "z", "3": "e", "4": "a", "5": "s", "6": "gb", "7": "t", "8": "b", "9": "g", "@": "a", "$": "s", "!": "i", "|": "il", "+": "t"}
SEPARATORS = " .-_*"
#: Log chances of the channel.
STANDS_FOR, STAYS, DOUBLED, SINGLE_OF_TWO, SINGLE_OF_MANY, DOUBLE_OF_MANY, PARTS = -0.3, -8.0, 0.0, -3.0, -0.2, -0.9, 0.0
#: Classes of the language model: a-z, any other letter, the edge of a word.
OTHER, EDGE, CLASSES = 26, 27, 28

_table = lambda chars: np.isin(np.arange(256), [ord(c) for c in chars])
_ALPHA = _table("abcdefghijklmnopqrstuvwxyz")
_LETTER = _ALPHA | (np.arange(256) >= 0x80)
_SYMBOL = _table("".join(c for c in LOOKALIKES if not c.isdigit()))
_DIGIT = _table("0123456789")
_SEPARATOR = _table(SEPARATORS)
_CLASS = np.full(256, EDGE, np.int32)
_CLASS[ord("a") : ord("z") + 1] = np.arange(26)
_CLASS[0x80:] = OTHER
#: Bytes inside a UTF-8 character are no characters of their own.
_LEADS = (np.arange(256) & 0xC0) != 0x80


@dataclass(frozen=True)
class ToxicityModel:
    log_chance: np.ndarray  # of a class after two classes
    words: np.ndarray  # sorted hashes of words that carry weight
    weights: np.ndarray
    offset: float
    slope: float


def trigram_counts(texts: list[bytes]) -> np.ndarray:
    data = np.frombuffer(b"\n\n" + b"\n\n".join([*texts, b""]), np.uint8)
    data = data[_LEADS[data]]
    code = _CLASS[data | (0x20 * ((data >= 0x41) & (data <= 0x5A))).astype(np.uint8)]
    code = code[np.concatenate(([True], (code[1:] != EDGE) | (code[:-1] != EDGE)))]  # one edge between words
    return np.bincount((code[:-2] * CLASSES + code[1:-1]) * CLASSES + code[2:], minlength=CLASSES**3)


def _counted(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    counts = np.zeros(CLASSES**3, np.int64)
    for batch in blocks(batches, "text"):
        counts += trigram_counts(as_bytes(column(batch, "text")))
    seen = np.flatnonzero(counts)
    yield pa.RecordBatch.from_arrays([pa.array(seen), pa.array(counts[seen])], ["gram", "n"])


def language_model(docs: DataFrame) -> np.ndarray:
    """Log chance of each class after each two, from the counts of all texts: at most 28**3 rows reach the driver."""
    found = map_arrow(docs.select("text"), _counted, "gram long, n long").groupBy("gram").agg(F.sum("n").alias("n")).toPandas()
    counts = np.zeros(CLASSES**3)
    counts[found["gram"]] = found["n"]
    three = counts.reshape(CLASSES, CLASSES, CLASSES)
    two, one = three.sum(0), three.sum((0, 1))
    p1 = (one + 1) / (one.sum() + CLASSES)
    p2 = (two + STRENGTH * p1) / (two.sum(1, keepdims=True) + STRENGTH)
    return np.log((three + STRENGTH * p2) / (three.sum(2, keepdims=True) + STRENGTH))


def with_vocabulary(log_chance: np.ndarray, words: list[bytes], share: float = VOCABULARY_SHARE) -> np.ndarray:
    """The language model mixed with that of the words to be recognised."""
    if not words:
        return log_chance
    counts = trigram_counts(words).reshape(CLASSES, CLASSES, CLASSES)
    seen = counts.sum(2, keepdims=True)
    own = np.where(seen > 0, counts / np.maximum(seen, 1), np.exp(log_chance))
    return np.log((1 - share) * np.exp(log_chance) + share * own)


def lattice(token: str) -> list[list[tuple[str, float]]]:
    """For each run of equal characters, and each separator between two, what it may stand for, with the channel's log chance."""
    runs: list[list] = []  # character, number, whether a separator stands inside, whether one stands before
    parted = False
    for c in token:
        if c in SEPARATORS:
            parted = True
            continue
        if runs and runs[-1][0] == c:
            runs[-1][1] += 1
            runs[-1][2] |= parted
        else:
            runs.append([c, 1, False, parted])
        parted = False
    out = []
    for i, (c, n, inside, before) in enumerate(runs):
        if before and i:
            out.append([("", 0.0), (" ", PARTS)])
        options = []
        for letter in LOOKALIKES.get(c, c):
            own = STANDS_FOR * n if c in LOOKALIKES else 0.0
            if n == 1:
                options.append((letter, own))
            elif n == 2:
                options += [(letter * 2, own + DOUBLED), (letter, own + SINGLE_OF_TWO)]
            else:
                options += [(letter, own + SINGLE_OF_MANY), (letter * 2, own + DOUBLE_OF_MANY)]
            if inside:
                options.append((f"{letter} {letter}", own + PARTS))
                if n > 2:
                    options += [(f"{letter * 2} {letter}", own + PARTS), (f"{letter} {letter * 2}", own + PARTS)]
        if c in LOOKALIKES:
            options.append((" ", STAYS))
        out.append(options)
    return out


def viterbi(token: str, log_chance: np.ndarray) -> str:
    """The likeliest restored form; blanks part words where a digit or symbol stays, or a separator parts them."""
    code = lambda c: ord(c) - 97 if "a" <= c <= "z" else EDGE if c == " " else OTHER
    best: dict[tuple[int, int], tuple[float, tuple | None]] = {(EDGE, EDGE): (0.0, None)}
    for options in [*lattice(token), [(" ", 0.0)]]:
        coded = [(letters, [code(c) for c in letters], cost) for letters, cost in options]
        onward: dict[tuple[int, int], tuple[float, tuple | None]] = {}
        for (a, b), (score, path) in best.items():
            for letters, codes, cost in coded:
                x, y, total = a, b, score + cost
                for z in codes:
                    if z == EDGE == y:
                        continue
                    total += log_chance[x, y, z]
                    x, y = y, z
                if (x, y) not in onward or total > onward[x, y][0]:
                    onward[x, y] = (total, (path, letters))
        best = onward
    path, parts = max(best.values(), key=lambda v: v[0])[1], []
    while path:
        path, letters = path
        parts.append(letters)
    return "".join(reversed(parts)).strip()


def disguised(block: Joined) -> tuple[np.ndarray, np.ndarray]:
    """Start and end of the spans of a block of lower-cased texts that look disguised."""
    data = block.data
    alpha, letter = _ALPHA[data], _LETTER[data]
    inner = letter | _DIGIT[data] | _SYMBOL[data]
    edge = np.flatnonzero(np.diff(np.concatenate(([False], inner, [False])).view(np.int8)))
    start, end = edge[::2], edge[1::2]
    # symbols behind a token are punctuation
    solid = np.concatenate(([0], np.maximum.accumulate(np.where(_SYMBOL[data], 0, np.arange(1, len(data) + 1)))))
    end = np.maximum(solid[end], start)
    total = lambda flags: np.concatenate(([0], np.cumsum(flags)))
    count = lambda sums: sums[end] - sums[start]
    letters, marks = count(total(letter)), count(total(inner & ~letter))
    thrice = np.zeros(len(data), bool)
    thrice[2:] = alpha[2:] & (data[2:] == data[1:-1]) & (data[1:-1] == data[:-2])
    mixed = (letters > 0) & (((marks > 0) & (letters >= marks / 2)) | (count(total(thrice)) > 0))
    # single letters, one separator apart
    edge = np.flatnonzero(np.diff(np.concatenate(([False], letter, [False])).view(np.int8)))
    one, after = edge[::2], edge[1::2]
    single = (after - one == 1) & alpha[one] if len(one) else np.zeros(0, bool)
    tied = single[:-1] & single[1:] & (one[1:] - after[:-1] == 1) & _SEPARATOR[data[after[:-1]]] if len(one) else np.zeros(0, bool)
    turn = np.flatnonzero(np.diff(np.concatenate(([False], tied, [False])).view(np.int8)))
    first, last = turn[::2], turn[1::2]
    long_enough = last - first + 1 >= LEAST_SPACED
    return np.concatenate((start[mixed], one[first[long_enough]])), np.concatenate((end[mixed], after[last[long_enough]]))


class Reader:
    """Words of texts, their own and the restored ones, as hashes with their documents."""

    def __init__(self, log_chance: np.ndarray):
        restored = lambda token: viterbi(token.decode("utf-8", "replace"), log_chance).encode()
        remembered = lru_cache(200_000)(restored)
        self._restore = lambda token: (remembered if len(token) <= MAX_REMEMBERED else restored)(token)

    def _read(self, texts: list[bytes]) -> tuple[Joined, Joined, np.ndarray]:
        """The texts, their restored tokens, and the text of each of these."""
        block = Joined([t.lower() for t in texts], _LETTER)
        start, end = disguised(block)
        raw = block.data.tobytes()
        restored = Joined([self._restore(raw[a:b]) for a, b in zip(start, end, strict=True)], _LETTER)
        return block, restored, np.searchsorted(block.starts, start, "right") - 1

    def words(self, texts: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
        block, restored, owner = self._read(texts)
        return np.concatenate((block.word_hash(), restored.word_hash())), np.concatenate((block.word_doc, owner[restored.word_doc]))

    def spellings(self, texts: list[bytes], words: np.ndarray) -> set[bytes]:
        """The words of the texts whose hashes are among the given ones."""
        found: set[bytes] = set()
        for block in self._read(texts)[:2]:
            raw = block.data.tobytes()
            hit = np.isin(block.word_hash(), words)
            found |= {raw[a:b] for a, b in zip(block.word_start[hit], block.word_end[hit], strict=True)}
        return found


def weight_sums(texts: list[bytes], reader: Reader, words: np.ndarray, weights: np.ndarray) -> np.ndarray:
    """Sum of the weights of each text's distinct words."""
    found, doc = reader.words(texts)
    if not len(words):
        return np.zeros(len(texts))
    at = np.minimum(np.searchsorted(words, found), len(words) - 1)
    hit = words[at] == found
    pairs = np.unique(doc[hit] * len(words) + at[hit])
    return np.bincount(pairs // len(words), weights=weights[pairs % len(words)], minlength=len(texts))


def _logistic(x: np.ndarray, y: np.ndarray) -> tuple[float, float]:
    """Offset and slope, by Newton's method with a little shrinkage."""
    beta = np.array([np.log((y.sum() + 0.5) / (len(y) - y.sum() + 0.5)), 0.0])
    design = np.stack((np.ones(len(x)), x), 1)
    for _ in range(50):
        p = 1 / (1 + np.exp(-np.clip(design @ beta, -30, 30)))
        step = np.linalg.solve((design * (p * (1 - p))[:, None]).T @ design + 0.01 * np.eye(2), design.T @ (y - p) - 0.01 * beta)
        beta = beta + np.clip(step, -5, 5)
        if abs(step).max() < 1e-9:
            break
    return float(beta[0]), float(beta[1])


def fit(docs: DataFrame, labels: DataFrame, limit: int = MAX_LABELLED) -> ToxicityModel:
    """labels: rows to learn from (doc_id, toxic). The sample of at most `limit` rows bounds the broadcast and the words."""
    log_chance = language_model(docs)
    order = F.xxhash64(F.col("doc_id"), F.lit(1))
    marked = labels.where(F.col("doc_id").isNotNull() & F.col("toxic").isin(0, 1)).groupBy("doc_id").agg(F.max("toxic").cast("int").alias("toxic"))
    sample = F.broadcast(marked.orderBy(order, "doc_id").limit(limit).withColumnRenamed("doc_id", "_labelled"))
    rows = docs.select("doc_id", "text").where("text is not null")
    texts = cut(rows.join(sample, rows["doc_id"] == sample["_labelled"]).select("text", "toxic", F.xxhash64("text").alias("h")).groupBy("h").agg(F.max("toxic").alias("toxic"), F.first("text").alias("text")).select("text", "toxic"))

    def spoken(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        reader = Reader(log_chance)
        for batch in blocks(batches, "text"):
            words, doc = reader.words(as_bytes(column(batch, "text")))
            pairs = np.unique(np.stack((words, doc.astype(np.uint64)), 1), axis=0)
            toxic = column(batch, "toxic").to_numpy(zero_copy_only=False)[pairs[:, 1].astype(np.int64)]
            yield pa.RecordBatch.from_arrays([pa.array(np.ascontiguousarray(pairs[:, 0]).view(np.int64)), pa.array(toxic.astype(np.int64))], ["word", "toxic"])

    size = texts.agg(F.count(F.lit(1)).alias("n"), F.coalesce(F.sum("toxic"), F.lit(0)).alias("t")).first()
    bad, good = float(size["t"]), float(size["n"] - size["t"])
    if not bad or not good:
        return ToxicityModel(log_chance, np.zeros(0, np.uint64), np.zeros(0), -30.0, 0.0)
    seen = map_arrow(texts, spoken, "word long, toxic long").groupBy("word").agg(F.sum("toxic").cast("double").alias("a"), F.sum(1 - F.col("toxic")).cast("double").alias("b"))
    a, b, both = F.col("a"), F.col("b"), F.col("a") + F.col("b")
    part = lambda x, whole: F.when(x > 0, x * F.log(x / whole)).otherwise(0.0)
    share = both / (bad + good)
    evidence = 2 * (part(a, share * bad) + part(b, share * good) + part(bad - a, (1 - share) * bad) + part(good - b, (1 - share) * good))
    odds = F.log((a + 0.5) / (bad + 1)) - F.log((b + 0.5) / (good + 1))
    kept = seen.where((a / bad > b / good) & (evidence >= LEAST_EVIDENCE)).select("word", odds.alias("weight")).toPandas()
    words, weights = kept["word"].to_numpy(np.int64).view(np.uint64), kept["weight"].to_numpy(float)
    words, weights = words[np.argsort(words)], weights[np.argsort(words)]

    def spelled(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        reader, found = Reader(log_chance), set()
        for batch in blocks(batches, "text"):
            found |= reader.spellings(as_bytes(column(batch, "text")), words)
        yield pa.RecordBatch.from_arrays([pa.array([w.decode() for w in sorted(found)], pa.string())], ["word"])

    known = [r["word"].encode() for r in map_arrow(texts, spelled, "word string").distinct().orderBy("word").collect()]
    log_chance = with_vocabulary(log_chance, known)

    def summed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        reader = Reader(log_chance)
        for batch in blocks(batches, "text"):
            yield pa.RecordBatch.from_arrays([pa.array(weight_sums(as_bytes(column(batch, "text")), reader, words, weights)), column(batch, "toxic")], ["x", "toxic"])

    learnt = map_arrow(texts, summed, "x double, toxic int").toPandas().sort_values(["x", "toxic"])  # sums must not hang on the rows' order
    return ToxicityModel(log_chance, words, weights, *_logistic(np.log1p(learnt["x"].to_numpy()), learnt["toxic"].to_numpy(float)))


def score(docs: DataFrame, model: ToxicityModel) -> DataFrame:
    """doc_id, score and predicted of every row of docs."""
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m = shared.value
        reader = Reader(m.log_chance)
        for batch in blocks(batches, "text"):
            x = np.log1p(weight_sums(as_bytes(column(batch, "text")), reader, m.words, m.weights))
            chance = 1 / (1 + np.exp(-np.clip(m.offset + m.slope * x, -30, 30)))
            yield pa.RecordBatch.from_arrays([column(batch, "doc_id"), pa.array(chance), pa.array((chance >= 0.5).astype(np.int32))], ["doc_id", "score", "predicted"])

    rows = docs.select("doc_id", "text")
    return map_arrow(rows, run, f"doc_id {rows.schema['doc_id'].dataType.simpleString()}, score double, predicted int")
