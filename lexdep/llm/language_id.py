"""Language identification: multinomial naive Bayes over hashed character n-grams.

Counts of n-grams of 1 to 3 lower-cased characters, by language, come from every learning row in one pass; the log
chances are one matrix of buckets by languages (2**BUCKET_BITS rows, so its broadcast is bounded by that and the
number of languages). A batch is scored as a sparse matrix of n-grams times that matrix, in chunks of characters, so a
text of any length takes little more memory than its characters.

The posterior says which language is nearest, not whether any is near. The filter therefore also asks for a least mean log
chance of the n-grams under that language: that of a background of the same characters out of order, the median of the
learning rows when each is read in strides. Noise and languages that were not learned are no likelier.

Cases: a null text, or one without a letter, gets `und` and score 0; long texts count whole; rows that repeat are
predicted alike to the last bit; with no learning row every text gets `und`; an empty table gives an empty result; other columns are not
read; ties go to the language first by code point.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from lexdep.llm.arrow_text import as_text, blocks, column, map_arrow

BUCKET_BITS = 15
SIZES = (1, 2, 3)
SMOOTHING = 0.5
UNKNOWN = "und"
#: Rows whose id's CRC-32 leaves this remainder modulo FOLDS are held out.
FOLDS, HELD_OUT = 4, 2
#: A filter rejects texts whose best language has a smaller posterior chance.
LEAST_SCORE = 0.5
#: Characters whose n-grams are handled at once, and parts of a unit in which log chances are summed.
CHUNK, UNITS = 100_000, 1 << 20
#: Step of the histogram of mean log chances; the stride that puts a text's characters out of order.
MEAN_STEP, STRIDE = 0.01, 7

_letters: np.ndarray | None = None


@dataclass(frozen=True)
class LanguageModel:
    names: tuple[str, ...]
    log_chance: np.ndarray  # buckets by languages
    log_prior: np.ndarray


def is_letter() -> np.ndarray:
    global _letters
    if _letters is None:
        _letters = np.fromiter((chr(i).isalpha() for i in range(0x110000)), bool, 0x110000)
    return _letters


def held_out(doc_id: Column, folds: int = FOLDS, rest: int = HELD_OUT) -> Column:
    """Whether crc32 of the id as text leaves the remainder; a null id is not held out."""
    return F.coalesce(F.crc32(doc_id.cast("string").cast("binary")) % folds == rest, F.lit(False))


class Characters:
    """The lower-cased characters of texts one after another, and their n-grams a chunk at a time."""

    def __init__(self, texts: list[str]):
        lowered = [t.lower() for t in texts]
        self.lengths = np.fromiter(map(len, lowered), np.int64, len(lowered))
        self.ends = np.cumsum(self.lengths)
        self.codes = np.frombuffer("".join(lowered).encode("utf-32-le", "surrogatepass"), np.uint32)
        assert not len(texts) or self.ends[-1] == len(self.codes)

    def lettered(self) -> np.ndarray:
        """Whether each text has a letter."""
        found = np.zeros(len(self.lengths), bool)
        for at in range(0, len(self.codes), CHUNK):
            letters = at + np.flatnonzero(is_letter()[self.codes[at : at + CHUNK]])
            found[np.searchsorted(self.ends, letters, "right")] = True
        return found

    def ngrams(self, bits: int) -> Iterator[tuple[np.ndarray, np.ndarray]]:
        """Bucket and text of the n-grams that begin in each chunk of characters, a size at a time; texts ascend."""
        for at in range(0, len(self.codes), CHUNK):
            codes = self.codes[at : at + CHUNK + max(SIZES) - 1]
            first, last = np.searchsorted(self.ends, [at, at + len(codes)], "right")
            own = np.minimum(self.ends[first : last + 1], at + len(codes)) - np.maximum(self.ends[first : last + 1] - self.lengths[first : last + 1], at)
            doc = np.repeat(np.arange(first, first + len(own)), own)
            rolling = np.zeros(len(codes), np.uint32)
            for size in range(1, max(SIZES) + 1):
                n = max(0, len(codes) - size + 1)
                rolling = rolling[:n] * np.uint32(0x01000193) + codes[size - 1 : size - 1 + n] + np.uint32(size)
                if size in SIZES:
                    whole = np.flatnonzero(doc[: min(n, CHUNK)] == doc[size - 1 : size - 1 + min(n, CHUNK)])
                    yield ((rolling[whole] * np.uint32(0x9E3779B1)) >> np.uint32(32 - bits)).astype(np.int64), doc[whole]


def _counted(bits: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        totals: dict[str, np.ndarray] = {}
        rows: dict[str, int] = {}
        for batch in blocks(batches, "text", 150_000):
            langs = np.array(column(batch, "lang").to_pylist(), object)
            texts = np.array(as_text(column(batch, "text")), object)
            for lang in dict.fromkeys(langs):
                own = texts[langs == lang].tolist()
                counts = totals.setdefault(lang, np.zeros(1 << bits, np.int64))
                for bucket, _ in Characters(own).ngrams(bits):
                    counts += np.bincount(bucket, minlength=1 << bits)
                rows[lang] = rows.get(lang, 0) + len(own)
        for lang, counts in totals.items():
            seen = np.flatnonzero(counts)
            bucket = np.concatenate((seen, [-1]))
            yield pa.RecordBatch.from_arrays([pa.array([lang] * len(bucket), pa.string()), pa.array(bucket), pa.array(np.concatenate((counts[seen], [rows[lang]])))], ["lang", "bucket", "n"])

    return run


def fit(docs: DataFrame, bits: int = BUCKET_BITS) -> LanguageModel:
    """Counts over every learning row of docs (columns text, lang): one row a language and bucket reaches the driver."""
    rows = docs.where("text is not null and lang is not null").select("text", "lang")
    found = map_arrow(rows, _counted(bits), "lang string, bucket long, n long").groupBy("lang", "bucket").agg(F.sum("n").alias("n")).toPandas()
    names = tuple(sorted(found["lang"].unique()))
    counts, seen = np.zeros((1 << bits, len(names))), np.zeros(len(names))
    for i, name in enumerate(names):
        own = found[found["lang"] == name]
        counts[own["bucket"][own["bucket"] >= 0], i] = own["n"][own["bucket"] >= 0]
        seen[i] = own["n"][own["bucket"] < 0].sum()
    return LanguageModel(names, np.log((counts + SMOOTHING) / (counts.sum(0) + SMOOTHING * len(counts))), np.log(seen / max(seen.sum(), 1)))


def _log_chances(texts: list[str], model: LanguageModel) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Log chance of each text's n-grams under each language, their number, whether the text has a letter.

    The rows of the sparse matrix of n-grams by texts meet the matrix of log chances a chunk at a time, in whole units of
    1 / UNITS: sums are exact, so equal texts score equally wherever they lie.
    """
    found = Characters(texts)
    units = np.rint(model.log_chance * UNITS).astype(np.int64)
    total, n = np.zeros((len(texts), len(model.names)), np.int64), np.zeros(len(texts), np.int64)
    for bucket, doc in found.ngrams(int(np.log2(len(units)))):
        if len(doc):
            starts = np.flatnonzero(np.concatenate(([True], doc[1:] != doc[:-1])))
            total[doc[starts]] += np.add.reduceat(units[bucket], starts, axis=0)
            n[doc[starts]] += np.diff(np.concatenate((starts, [len(doc)])))
    return total / UNITS, n, found.lettered()


def _judged(texts: list[str], model: LanguageModel) -> tuple[list[str], np.ndarray, np.ndarray, np.ndarray]:
    """Language of each text, its posterior chance, its number among the names and its mean log chance of an n-gram."""
    chances, n, lettered = _log_chances(texts, model)
    log = chances + model.log_prior
    log -= log.max(1, keepdims=True)
    chance = np.exp(log)
    chance /= chance.sum(1, keepdims=True)
    best, row = log.argmax(1), np.arange(len(texts))
    names = [model.names[i] if ok else UNKNOWN for i, ok in zip(best, lettered, strict=True)]
    return names, np.where(lettered, chance[row, best], 0.0), best, chances[row, best] / np.maximum(n, 1)


def posterior(texts: list[str], model: LanguageModel) -> tuple[list[str], np.ndarray]:
    """Language of each text and its posterior chance."""
    if not model.names:
        return [UNKNOWN] * len(texts), np.zeros(len(texts))
    return _judged(texts, model)[:2]


def calibrate(docs: DataFrame, model: LanguageModel) -> np.ndarray:
    """For each language the least mean log chance of a text in it: the median of every learning row out of order.

    One row a language and step of the histogram reaches the driver.
    """
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in blocks(batches, "text", 150_000):
            m = shared.value
            chances, n, lettered = _log_chances(["".join(t[i::STRIDE] for i in range(STRIDE)) for t in as_text(column(batch, "text"))], m)
            own = np.array([m.names.index(lang) for lang in column(batch, "lang").to_pylist()], np.int64)
            step = np.floor(chances[np.arange(len(own)), own] / np.maximum(n, 1) / MEAN_STEP).astype(np.int64)
            pairs, rows = np.unique(np.stack((own, step))[:, lettered], axis=1, return_counts=True)
            yield pa.RecordBatch.from_arrays([pa.array(pairs[0]), pa.array(pairs[1]), pa.array(rows)], ["own", "step", "n"])

    cuts = np.full(len(model.names), -np.inf)
    rows = docs.where("text is not null and lang is not null").select("text", "lang")
    found = map_arrow(rows, run, "own long, step long, n long").groupBy("own", "step").agg(F.sum("n").alias("n")).orderBy("own", "step").toPandas()
    for own, part in found.groupby("own"):
        reached = np.cumsum(part["n"].to_numpy()) / part["n"].sum()
        cuts[int(own)] = float(part["step"].to_numpy()[np.searchsorted(reached, 0.5)]) * MEAN_STEP
    return cuts


def predict(docs: DataFrame, model: LanguageModel) -> DataFrame:
    """doc_id, lang_pred and score of every row."""
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in blocks(batches, "text", 150_000):
            names, score = posterior(as_text(column(batch, "text")), shared.value)
            yield pa.RecordBatch.from_arrays([column(batch, "doc_id"), pa.array(names, pa.string()), pa.array(score)], ["doc_id", "lang_pred", "score"])

    rows = docs.select("doc_id", "text")
    return map_arrow(rows, run, f"doc_id {rows.schema['doc_id'].dataType.simpleString()}, lang_pred string, score double")


def keep_identified(docs: DataFrame, model: LanguageModel, cuts: np.ndarray, least: float = LEAST_SCORE) -> DataFrame:
    """The rows of docs, all columns, whose language is known with at least the given chance and whose n-grams are as
    likely in it as calibrate's cuts ask for."""
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in blocks(batches, "text", 150_000):
            if shared.value.names:
                names, score, best, mean = _judged(as_text(column(batch, "text")), shared.value)
                yield batch.filter(pa.array((score >= least) & (np.array(names, object) != UNKNOWN) & (mean >= cuts[best])))

    return map_arrow(docs, run, docs.schema)
