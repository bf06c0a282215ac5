"""Syncmers, sketches and likeness in plain Python, from the definition."""

import struct

import pytest

from lexdep.llm import queries, syncmer_prints

M = 0xFFFFFFFF


def _mix(h, k):
    k = k * 0xCC9E2D51 & M
    k = ((k << 15 | k >> 17) & M) * 0x1B873593 & M
    h ^= k
    return ((h << 13 | h >> 19) & M) * 5 + 0xE6546B64 & M


def _end(h, n):
    h ^= n
    h = (h ^ h >> 16) * 0x85EBCA6B & M
    h = (h ^ h >> 13) * 0xC2B2AE35 & M
    h ^= h >> 16
    return h - (1 << 32) if h >> 31 else h


def hash_text(text, seed=42):
    raw = text.encode()
    h, whole = seed, len(raw) // 4 * 4
    for (word,) in struct.iter_unpack("<I", raw[:whole]):
        h = _mix(h, word)
    for (byte,) in struct.iter_unpack("b", raw[whole:]):
        h = _mix(h, byte & M)
    return _end(h, len(raw))


def hash_ints(*values):
    h = 42
    for v in values:
        h = _end(_mix(h & M, v & M), 4)
    return h


def sketch(text):
    """hash -> first place of the 64 least anchors."""
    k, s = syncmer_prints.K, syncmer_prints.S
    found = {}
    for i in range(len(text) - k + 1):
        inner = [hash_text(text[i + j : i + j + s]) for j in range(k - s + 1)]
        if min(inner[0], inner[-1]) <= min(inner[1:-1]):
            found.setdefault(hash_ints(inner[0], inner[s], inner[2 * s], inner[-1]), i)
    return dict(sorted(found.items())[: syncmer_prints.SKETCH]) if found else {hash_text(text): 0}


def likeness(a, b):
    least = sorted({*a, *b})[: syncmer_prints.SKETCH]
    places = sorted((a[x], b[x]) for x in least if x in a and x in b)
    return sum(i == 0 or places[i - 1][1] < y for i, (_, y) in enumerate(places)) / len(least)


def printed(s):
    return "".join(f"{h & M:08x}{p:08x}" for h, p in sorted(s.items()))


@pytest.mark.parametrize("repeated", [False, True])
def test_prints_against_plain_python(spark, sf_dir, repeated, tmp_path):
    rows = [(r["doc_id"], r["text"]) for r in spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text").collect() if len(r["text"]) < 4000]
    rows = sorted(rows)[:25] if not repeated else [(1, "ab" * 30), (2, None), (3, ""), (4, "short"), (9, "éèà🙂ß" * 9), (1000, "the same text here again " * 4), (2_000_000, "the same text here again " * 4), (2_000_001, "x" * 300)]
    spark.createDataFrame(rows, "doc_id long, text string").write.parquet(f"{tmp_path}/documents.parquet")
    found = {r["doc_id"]: r for r in queries.op7_syncmer_prints(spark, str(tmp_path)).collect()}
    texts = [t or "" for _, t in rows]
    for (i, _), text, after in zip(rows, texts, [*texts[1:], texts[0]], strict=True):
        cut = len(text) // 4
        own, edited = sketch(text), sketch(text[: len(text) - cut] + after[:cut])
        assert (found[i]["fingerprint"], found[i]["edited_fingerprint"]) == (printed(own), printed(edited))
        assert found[i]["near_edited"] == pytest.approx(likeness(own, edited)) and found[i]["near_next"] == pytest.approx(likeness(own, sketch(after)))


def test_order_matters(spark):
    words = [f"word{i * 7919 % 1000}" for i in range(60)]
    docs = spark.createDataFrame([(1, " ".join(words)), (2, " ".join(reversed(words)))], "doc_id long, text string")
    near = {r["doc_id"]: r["near_next"] for r in syncmer_prints.fingerprints(docs).collect()}
    assert near[1] < 0.2
