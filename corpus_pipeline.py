"""A corpus pipeline of five operators: quality rules, language identification, near-duplicates, mixing, byte-level BPE.

Each stage takes (spark, docs, sf_dir) and works on all rows that the stage before has kept; all but the last return the
columns of documents. run() writes each stage's rows to Parquet in the shared folder and rereads them for the next.
"""

from __future__ import annotations

import uuid

from lexdep import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession

from lexdep.functions.durable import discard, ensure_checkpoint_dir
from lexdep.llm import byte_bpe, language_id, quality_rules, simhash_dedup, source_mixing


def quality_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that fail the base rules or the likelihood ratio go."""
    labels = spark.read.parquet(f"{sf_dir}/labels.parquet")
    return quality_rules.keep_good(docs, quality_rules.fit(docs, labels))


def language_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without a language, with one of less than an even chance, or unlike all learned languages, go."""
    model = language_id.fit(docs)
    return language_id.keep_identified(docs, model, language_id.calibrate(docs, model))


def dedup_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near-duplicates (five-word shingles, similarity of 0.8 and more) stays: the smallest id's."""
    return simhash_dedup.keep_one_of_each(docs)


def mixing_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Each source's documents as often as its target asks for, shuffled inside shards."""
    return source_mixing.materialise(docs, source_mixing.plan(source_mixing.sized_rows(docs)))


def encoding_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token numbers and digests of the ids and of their decoding, a row a document of the mix."""
    vocabulary = byte_bpe.read_vocabulary(_tokenizer_assets.path("byte_bpe_50k.tiktoken"), _tokenizer_assets.PATTERN)
    return byte_bpe.encode_digest(docs, vocabulary)


STAGES = [
    ("quality rules", quality_stage), ("language ID", language_stage), ("SimHash near-dedup", dedup_stage),
    ("mixing to target weights", mixing_stage), ("byte-level BPE", encoding_stage),
]

#: SimHash components and byte-pair merges are beyond SQL; tests hold the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The rows of the last stage over all documents; a stage's folder goes once the next has read it."""
    folder = f"{ensure_checkpoint_dir(spark)}/pipeline-{uuid.uuid4().hex}"
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for i, (_, stage) in enumerate(STAGES):
        stage(spark, docs, sf_dir).write.parquet(f"{folder}/{i}")
        if i:
            discard(spark, f"{folder}/{i - 1}")
        docs = spark.read.parquet(f"{folder}/{i}")
    return docs
