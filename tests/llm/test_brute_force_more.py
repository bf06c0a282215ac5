"""The quality ratio and the byte sharding's places in plain Python."""

import hashlib
import math
from collections import Counter

import numpy as np
import pytest
from pyspark.sql import functions as F

from lexdep.llm import byte_sharding, quality_rules
from lexdep.llm.arrow_text import Joined, mix


def bucket(gram, bits):
    words = Joined([" ".join(gram).encode()]).word_hash()
    value = mix(words) if len(gram) == 1 else mix(words[:1] * np.uint64(3) + words[1:])
    return int(value[0] >> np.uint64(64 - bits))


def grams(text):
    words = (text or "").split()
    return [(w,) for w in words] + list(zip(words, words[1:]))


def test_op1_ratio_and_threshold(spark):
    bits = 8
    texts = [(i, " ".join(f"{'good' if i % 3 else 'poor'}{(i * j) % 17} w{j % 5}" for j in range(8 + i % 4))) for i in range(90)] + [(90, None), (91, "")]
    labels = [(i, int(i % 3 > 0)) for i in range(0, 90, 2)]
    docs, marks = spark.createDataFrame(texts, "doc_id long, text string"), spark.createDataFrame(labels, "doc_id long, quality int")
    model = quality_rules.fit(docs, marks, bits)
    fold = {r["doc_id"]: r["fold"] for r in quality_rules.labelled_sample(marks).collect()}
    raw, trusted = Counter(), Counter()
    for i, t in texts:
        own = [bucket(g, bits) for g in grams(t)]
        raw.update(own)
        if dict(labels).get(i) == 1 and fold[i] == 0:
            trusted.update(own)
    n, m = sum(raw.values()), sum(trusted.values())
    share = [(raw[b] + 0.5) / (n + 0.5 * (1 << bits)) for b in range(1 << bits)]
    ratio = [math.log((trusted[b] + quality_rules.SMOOTHING * share[b]) / (m + quality_rules.SMOOTHING) / share[b]) for b in range(1 << bits)]
    assert model.log_ratio.tolist() == pytest.approx(ratio)
    found = {r["doc_id"]: r for r in quality_rules.judge(docs, model).collect()}
    for i, t in texts:
        own = grams(t)
        score = sum(ratio[bucket(g, bits)] for g in own) / len(own) if own else 0.0
        assert found[i]["score"] == pytest.approx(score)
        assert found[i]["kept"] == (not found[i]["base_failed"] and found[i]["score"] >= model.threshold)
    held = [(found[i]["score"], q) for i, q in labels if fold[i] == 1 and not found[i]["base_failed"]]
    loss = lambda cut: quality_rules.LOSS_WEIGHT * np.mean([s < cut for s, q in held if q]) + np.mean([s >= cut for s, q in held if not q])
    assert loss(model.threshold) == pytest.approx(min(map(loss, [-np.inf, *(s + e for s, _ in held for e in (-1e-9, 1e-9))])))


def test_op9_places(spark, sf_dir):
    rows = [(r["doc_id"], r["text"].encode()) for r in spark.read.parquet(f"{sf_dir}/documents.parquet").collect()]
    rows += [(10_000 + i, b"the very same text") for i in range(400)]
    digits = lambda raw, n: hashlib.md5(raw).hexdigest()[:n]
    order = sorted(rows, key=lambda r: (digits(r[1], byte_sharding.TEXT_DIGITS), digits(str(r[0]).encode(), byte_sharding.SALT_DIGITS), r[0]))
    sizes = [len(raw) + byte_sharding.ROW_OVERHEAD for _, raw in order]
    whole, shards = sum(sizes), byte_sharding.SHARDS
    span, at = {}, 0
    for (_, raw), size in zip(order, sizes, strict=True):
        first, held = span.get(raw, (at, 0))
        span[raw] = first, held + size
        at += size
    want, slots, at = {}, Counter(), 0
    for (i, raw), size in zip(order, sizes, strict=True):
        first, held = span[raw]
        middle = 2 * at + size if held > whole / shards * byte_sharding.TOGETHER else 2 * first + held
        shard = min(middle * shards // (2 * whole), shards - 1)
        want[i], slots[shard], at = (shard, slots[shard]), slots[shard] + 1, at + size
    docs = spark.createDataFrame([(i, raw.decode()) for i, raw in rows], "doc_id long, text string").withColumn("shard", F.lit(0))
    assert {r["doc_id"]: (r["shard"], r["slot"]) for r in byte_sharding.shard(docs).collect()} == want
