"""The near-duplicate stage: fingerprints, links, recall on five-word shingles, rows told apart by id and text."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from lexdep.llm import simhash_dedup as S
from lexdep.llm.arrow_text import Joined


def shingles(text):
    words = (text or "").lower().split()
    return {" ".join(words[i : i + 5]) for i in range(max(1, len(words) - 4))} if words else set()


def similar_pairs(texts, least=0.8):
    """All pairs of different texts with that Jaccard index, by an inverted list of shingles."""
    sets, held = {i: shingles(t) for i, t in texts.items()}, {}
    for i, own in sets.items():
        for x in own:
            held.setdefault(x, []).append(i)
    met = {(a, b) for own in held.values() if len(own) < 200 for a in own for b in own if a < b}
    return [(a, b) for a, b in met if texts[a] != texts[b] and len(sets[a] & sets[b]) >= least * len(sets[a] | sets[b])]


def test_bits_are_majorities():
    texts = [b"", b"one two", b"a b c d e f g a b c d e f g", ("word%d " * 700 % tuple(range(700))).encode()]
    prints, sectors = S.near_prints(Joined(texts))
    key, owner = S.shingle_keys(Joined(texts))
    assert [int((owner == i).sum()) for i in range(4)] == [0, 1, 7, 696] and not prints[0].any()
    for i in (1, 2, 3):
        for w in range(S.NEAR_WORDS):
            hashed = [int(x) for x in S.mix(key[owner == i] ^ S._SEEDS[w])]
            assert int(prints[i, w]) == sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hashed) > len(hashed))
        assert sectors[i].tolist() == [int(S.mix(key[owner == i] ^ S._SEEDS[S.NEAR_WORDS + j]).min()) for j in range(S.TABLES)]


def test_forest_equals_all_pairs():
    rnd = np.random.default_rng(5)
    middle = rnd.integers(0, 1 << 63, (6, S.NEAR_WORDS), dtype=np.uint64)
    prints = middle[rnd.integers(0, 6, 80)]
    for row in prints:
        for bit in rnd.integers(0, 512, rnd.integers(0, 70)):
            row[bit // 64] ^= np.uint64(1) << np.uint64(bit % 64)
    group, nodes = np.sort(rnd.integers(0, 3, 80)), np.arange(80)
    found = {int(a): int(b) for a, b in S.near_forest(group, nodes, prints)}
    root = list(range(80))
    for _ in range(80):
        for i in range(80):
            for j in range(i):
                if group[i] == group[j] and np.bitwise_count(prints[i] ^ prints[j]).sum() <= S.NEAR_THRESHOLD:
                    root[i] = root[j] = min(root[i], root[j])
    assert [found.get(i, i) for i in range(80)] == root


def test_recall_at_a_similarity_of_four_fifths(spark):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    texts = {r["doc_id"]: r["text"] for r in docs.collect()}
    rnd = np.random.default_rng(1)
    for i in [i for i, t in texts.items() if len((t or "").split()) >= 60][:150]:  # scattered and contiguous edits
        words = texts[i].split()
        for at in rnd.integers(0, len(words), max(1, len(words) // 70)):
            words[at] = "changed"
        texts[1_000_000 + i] = " ".join(words)
        texts[2_000_000 + i] = " ".join(texts[i].split()[: len(words) * 9 // 10])
    rows = spark.createDataFrame(list(texts.items()), "doc_id long, text string")
    prints = S.cut(S.near_fingerprints(rows))
    groups = S.near_groups(prints)
    root = {r["id"]: r["root"] for r in prints.join(groups.select("node", "root"), "node").select("id", "root").collect()}
    pairs = similar_pairs(texts)
    caught = sum(root[a] == root[b] for a, b in pairs)
    print("pairs", len(pairs), "caught", caught)
    assert len(pairs) > 200 and caught >= 0.95 * len(pairs)
    apart = [(a, b) for a, b in root.items() if a != b and a in texts and b in root and root[a] == root[b]]
    assert all(shingles(texts[a]) & shingles(texts[b]) for a, b in apart)


def test_blocks_of_a_crowded_place_meet(spark, monkeypatch):
    base = [f"w{i}" for i in range(120)]
    texts = [(i, " ".join([*base[: i % 110], f"edit{i}", *base[i % 110 + 1 :]])) for i in range(40)] + [(100 + i, " ".join(f"x{i}y{j}" for j in range(40))) for i in range(5)]
    monkeypatch.setattr(S, "BLOCK_ENTRIES", 4)
    assert {r["doc_id"] for r in S.keep_one_of_each(spark.createDataFrame(texts, "doc_id long, text string")).collect()} == {0, 100, 101, 102, 103, 104}


@pytest.mark.parametrize("more", [0, 1])
def test_repeated_ids_lose_no_text(spark, more):
    other = "completely different words stand here now and nowhere else at all"
    same = "one two three four five six seven eight nine ten eleven twelve"
    rows = [(3, same), (5, same), (5, other), (5, other), (None, same), (None, "alone " + other.upper() + " and so on with many more words of its own"), (None, None), (7, None)]
    docs = spark.createDataFrame(rows, "doc_id long, text string").withColumns({c: F.lit(1) for c in ("row", "id", "h", "_id", "_h", "node", "fp")[: 7 * more]})
    kept = S.keep_one_of_each(docs)
    assert kept.columns == docs.columns
    assert sorted(map(repr, ((r["doc_id"], r["text"]) for r in kept.collect()))) == sorted(map(repr, [(3, same), (5, other), rows[5], (7, None)]))
