"""Quality rules: a hashed n-gram log-likelihood ratio of trusted against raw text, after countable base rules.

Two multinomials over hashed word unigrams and bigrams are compared: one of trusted texts (all rows of `labels` with
quality 1 in one fold of ids), one of all texts. A document's score is the mean over its n-grams of
log p_trusted - log p_raw. Every document is kept or rejected by one fixed threshold, fitted on all labelled rows of the
other fold, which the trusted multinomial has not seen; there is no random draw.

Cases: a null text has no words and fails the base rules, as an empty one does; rows that repeat are judged alike;
without trusted rows the ratio is 0 and only the base rules decide; an empty table gives an empty result; other
columns are not read.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from lexdep.functions.durable import cut
from lexdep.llm.arrow_text import Joined, as_bytes, blocks, column, map_arrow, mix

#: Hash buckets of the two multinomials.
BUCKET_BITS = 16
#: Pseudo-count of each bucket, times its share of the raw corpus.
SMOOTHING = 4096.0
MIN_WORDS = 10
MAX_REPEAT_PERCENT = 20
WINDOW = 5
#: A trusted document that is lost counts as so many rejects that are kept.
LOSS_WEIGHT = 20.0
SYMBOLS = b"#*$%&|<>"

_IS_SYMBOL = np.zeros(256, bool)
_IS_SYMBOL[list(SYMBOLS)] = True
DIGEST = "n_words long, word_chars long, n_symbols long, n_dup_lines long, n_repeat_words long, base_failed boolean"


@dataclass(frozen=True)
class QualityModel:
    """Log ratio of each bucket, and the least score that is kept."""

    log_ratio: np.ndarray
    threshold: float


def ngram_buckets(block: Joined, bits: int) -> tuple[np.ndarray, np.ndarray]:
    """Bucket and document of every word and of every two neighbouring words."""
    words, docs = block.word_hash(), block.word_doc
    pairs = mix(words[:-1] * np.uint64(3) + words[1:])
    inside = docs[:-1] == docs[1:]
    both = np.concatenate((mix(words), pairs[inside])) >> np.uint64(64 - bits)
    return both.astype(np.int64), np.concatenate((docs, docs[:-1][inside]))


def repeated_words(block: Joined, window: int = WINDOW) -> np.ndarray:
    """Words of each text that lie in a window of words found twice or more in that text."""
    words, docs = block.word_hash(), block.word_doc
    n = len(words) - window + 1
    if n <= 0:
        return np.zeros(block.n, np.int64)
    first = np.flatnonzero(docs[:n] == docs[window - 1 :])
    if not len(first):
        return np.zeros(block.n, np.int64)
    key = docs[first].astype(np.uint64)
    for i in range(window):
        key = mix(key + words[first + i])
    order = np.argsort(key)
    key = key[order]
    same = key[1:] == key[:-1]
    again = first[order[np.concatenate((same, [False])) | np.concatenate(([False], same))]]
    opened = np.bincount(again, minlength=len(words) + 1) - np.bincount(again + window, minlength=len(words) + 1)
    return block.count(docs[np.cumsum(opened[:-1]) > 0])


def repeated_lines(block: Joined) -> np.ndarray:
    """Lines of each text with a word that equal an earlier line of it."""
    ends = np.flatnonzero(block.data == 0x0A)
    starts = np.concatenate(([0], ends[:-1] + 1)) if len(ends) else ends
    spoken = np.searchsorted(block.word_start, ends) > np.searchsorted(block.word_start, starts)
    starts, ends = starts[spoken], ends[spoken]
    docs = np.searchsorted(block.starts, starts, "right") - 1
    key = mix(docs.astype(np.uint64) + mix(block.span_hash(starts, ends)))
    order = np.argsort(key)
    return block.count(docs[order[1:][key[order[1:]] == key[order[:-1]]]])


def base_measures(block: Joined) -> dict[str, np.ndarray]:
    n_words, repeats = block.count(block.word_doc), repeated_words(block)
    return {
        "n_words": n_words,
        "word_chars": block.per_doc(block.in_word & ((block.data & 0xC0) != 0x80)),
        "n_symbols": block.per_doc(_IS_SYMBOL[block.data]),
        "n_dup_lines": repeated_lines(block),
        "n_repeat_words": repeats,
        "base_failed": (n_words < MIN_WORDS) | (100 * repeats > MAX_REPEAT_PERCENT * n_words),
    }


def ratio_scores(block: Joined, log_ratio: np.ndarray) -> np.ndarray:
    """Mean log ratio over the n-grams of each text; 0 without any."""
    bucket, doc = ngram_buckets(block, int(np.log2(len(log_ratio))))
    total = np.bincount(doc, weights=log_ratio[bucket], minlength=block.n)
    return total / np.maximum(np.bincount(doc, minlength=block.n), 1)


def fold(doc_id: Column) -> Column:
    """0: the document may fit the multinomial; 1: the threshold."""
    return F.pmod(F.xxhash64(doc_id, F.lit(2)), F.lit(2)).cast("int")


def labelled_sample(labels: DataFrame) -> DataFrame:
    """doc_id, quality and fold of every labelled row, one an id."""
    rows = labels.where(F.col("doc_id").isNotNull() & F.col("quality").isin(0, 1)).groupBy("doc_id").agg(F.min("quality").cast("int").alias("quality"))
    return rows.select("doc_id", "quality", fold(F.col("doc_id")).alias("fold"))


def _counted(bits: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        counts = np.zeros(1 << bits, np.int64)
        for batch in blocks(batches, "text"):
            counts += np.bincount(ngram_buckets(Joined(as_bytes(column(batch, "text"))), bits)[0], minlength=1 << bits)
        seen = np.flatnonzero(counts)
        yield pa.RecordBatch.from_arrays([pa.array(seen), pa.array(counts[seen])], ["bucket", "n"])

    return run


def bucket_counts(docs: DataFrame, bits: int) -> np.ndarray:
    """Number of n-grams of all texts of docs in each bucket."""
    found = map_arrow(docs.select("text"), _counted(bits), "bucket long, n long").groupBy("bucket").agg(F.sum("n").alias("n")).toPandas()
    counts = np.zeros(1 << bits)
    counts[found["bucket"]] = found["n"]
    return counts


def choose_threshold(scored: DataFrame) -> float:
    """The cut with the least weighted loss over rows of score and quality; halfway between the neighbouring scores.

    Scores are laid out in ranges; a range's cuts start behind the rows of the ranges before it. A row a range reaches
    the driver, and the least loss of each.
    """
    good, bad = F.count_if(F.col("quality") == 1), F.count_if(F.col("quality") == 0)
    values = cut(scored.groupBy("score").agg(good.alias("good"), bad.alias("bad")).repartitionByRange("score").withColumn("_range", F.spark_partition_id()))
    sizes = values.groupBy("_range").agg(F.sum("good").alias("g"), F.sum("bad").alias("b")).orderBy("_range").collect()
    n_good, n_bad = sum(r["g"] for r in sizes), sum(r["b"] for r in sizes)
    if not n_good:
        return -np.inf
    heads, g, b = [], 0, 0
    for r in sizes:
        heads.append((r["_range"], g, b))
        g, b = g + r["g"], b + r["b"]
    before = Window.partitionBy("_range").orderBy("score").rowsBetween(Window.unboundedPreceding, -1)
    met = values.join(F.broadcast(scored.sparkSession.createDataFrame(heads, "_range int, _g long, _b long")), "_range")
    below = met.select("score", "good", *((F.coalesce(F.sum(c).over(before), F.lit(0)) + F.col(h)).alias(f"{c}_below") for c, h in (("good", "_g"), ("bad", "_b"))))
    if not n_bad:
        place = 0.002 * (n_good - 1)
        low, high = (below.where((F.col("good_below") <= k) & (F.col("good_below") + F.col("good") > k)).first()["score"] for k in (int(place), min(int(place) + 1, n_good - 1)))
        return float(low + (high - low) * (place - int(place)))
    loss = LOSS_WEIGHT * F.col("good_below") / n_good + 1 - F.col("bad_below") / n_bad
    least = below.agg(F.min(F.struct(loss.alias("loss"), "score"))).first()[0]["score"]
    last = values.where(F.col("score") < least).agg(F.max("score")).first()[0]
    return -np.inf if last is None else (last + least) / 2


def fit(docs: DataFrame, labels: DataFrame, bits: int = BUCKET_BITS) -> QualityModel:
    """Counts of all texts, and of the trusted ones of fold 0, give the ratio; the labelled rows of fold 1 the threshold.

    The fold is known from the id, so only fold 0's texts meet the labels, and of fold 1 the scores alone; the counts have
    2**bits rows.
    """
    labelled = labelled_sample(labels).withColumnRenamed("doc_id", "_labelled")
    rows = docs.select(F.col("doc_id"), F.col("text"))
    good = labelled.where("fold = 0 and quality = 1")
    own = rows.where(F.col("doc_id").isNotNull() & (fold(F.col("doc_id")) == 0))
    raw, target = bucket_counts(rows, bits), bucket_counts(own.join(good.hint("merge"), own["doc_id"] == good["_labelled"], "left_semi"), bits)
    share = (raw + 0.5) / (raw.sum() + 0.5 * len(raw))
    log_ratio = np.log((target + SMOOTHING * share) / (target.sum() + SMOOTHING) / share) if target.sum() else np.zeros(len(raw))
    shared = docs.sparkSession.sparkContext.broadcast(log_ratio)

    def scored(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in blocks(batches, "text"):
            block = Joined(as_bytes(column(batch, "text")))
            passed = ~base_measures(block)["base_failed"]
            yield pa.RecordBatch.from_arrays([column(batch, "doc_id").filter(pa.array(passed)), pa.array(ratio_scores(block, shared.value)[passed])], ["doc_id", "score"])

    held = rows.where(F.col("doc_id").isNotNull() & (fold(F.col("doc_id")) == 1))
    found = map_arrow(held, scored, f"doc_id {held.schema['doc_id'].dataType.simpleString()}, score double")
    return QualityModel(log_ratio, choose_threshold(found.join(labelled, F.col("doc_id") == F.col("_labelled")).select("score", "quality")))


def judge(docs: DataFrame, model: QualityModel) -> DataFrame:
    """doc_id with the base measures, the score and the verdict of every row."""
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in blocks(batches, "text"):
            block = Joined(as_bytes(column(batch, "text")))
            out = base_measures(block)
            score = ratio_scores(block, shared.value.log_ratio)
            kept = ~out["base_failed"] & (score >= shared.value.threshold)
            yield pa.RecordBatch.from_arrays([column(batch, "doc_id"), *map(pa.array, out.values()), pa.array(kept), pa.array(score)], ["doc_id", *out, "kept", "score"])

    rows = docs.select("doc_id", "text")
    return map_arrow(rows, run, f"doc_id {rows.schema['doc_id'].dataType.simpleString()}, {DIGEST}, kept boolean, score double")


def keep_good(docs: DataFrame, model: QualityModel) -> DataFrame:
    """The rows of docs, all columns, that pass the base rules and the threshold."""
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in blocks(batches, "text"):
            block = Joined(as_bytes(column(batch, "text")))
            kept = ~base_measures(block)["base_failed"] & (ratio_scores(block, shared.value.log_ratio) >= shared.value.threshold)
            yield batch.filter(pa.array(kept))

    return map_arrow(docs, run, docs.schema)


def word_count(text: Column) -> Column:
    """Words `[^\\x20\\x09-\\x0D]+` of a text; null has none."""
    return F.coalesce(F.regexp_count(text, F.lit(r"[^\x20\x09-\x0D]+")), F.lit(0)).cast("long")
