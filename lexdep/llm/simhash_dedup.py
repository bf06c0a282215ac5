"""SimHash near-duplicates by anchor-point covering.

Links of few bits (op8). Anchors are the codewords of the Hamming code on the lower 63 bits: every 63-bit word has one
within 1 bit (covering radius R = 1). Let two fingerprints differ in at most t = 2 bits. A word half-way between them is
within t / 2 of both, and its codeword within R of it; so both lie within R + t / 2 = 2 bits of a common anchor, and
replicating every distinct fingerprint to all anchors within that radius loses no link. (R + t, the radius without the
half-way word, gives 652 replicas instead of 32 and the same links.) No anchor has more than
2 * (1 + 63 + 63 * 62 / 2) = 4034 distinct fingerprints, whatever the data. Per anchor all are compared; a spanning forest
of its links goes on.

Links of similar texts (the pipeline's stage). Sets of five-word shingles with a Jaccard index of 0.8 have SimHashes that
differ in 15 % of their bits, 78 of 512. No covering code alone both reaches so far and parts a large corpus. So the
corpus is parted TABLES times into sectors, a text's being the least of the table's hashes of its shingles (two texts
share it with the chance of their Jaccard index), and inside a sector fingerprints go to all codewords of the Hamming
code within 2 bits of the NEAR_BITS bits that are the table's. Fingerprints that meet anywhere are compared in all bits.

Rows with equal fingerprints are one node, so copies of any number cost one row after a partial aggregate. Components
come from alternating star contraction over node pairs, checkpointed each round; nothing is collected.

Cases: a null or empty text has fingerprint 0, which links like any other; texts shorter than a shingle are one shingle;
texts are read whole; in op8 a null doc_id links but is never a component's id, unless all its rows are null; rows that
repeat get equal results; an empty table gives an empty result; other columns are not read.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from lexdep.functions.durable import cut
from lexdep.llm.arrow_text import Joined, as_bytes, blocks, column, map_arrow, mix, ragged

SHINGLE, SEED, THRESHOLD = 3, 42, 2
#: Near-duplicates: words of a shingle, 64-bit words of a fingerprint, bits of them that may differ.
NEAR_SHINGLE, NEAR_WORDS, NEAR_THRESHOLD = 5, 8, 88
#: Tables of sectors, and bits of a fingerprint's word that its table covers by anchors.
TABLES, NEAR_BITS = 5, 15
#: Entries of one place that are compared at once.
BLOCK_ENTRIES = 2048

_SEEDS = mix(np.arange(1, NEAR_WORDS + TABLES + 1, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15))


def fingerprint(text: bytes) -> int:
    """64 bits: each set where over half of the shingles' XXH64 have it set."""
    words = text.lower().split()  # bytes: only A-Z change, only ASCII white space splits
    if not words:
        return 0
    joined = b" ".join(words)
    if len(words) <= SHINGLE:
        hashes = [xxhash.xxh64_intdigest(joined, SEED)]
    else:
        ends = np.cumsum(np.fromiter(map(len, words), np.int64, len(words)) + 1)
        starts = np.concatenate(([0], ends[: -SHINGLE])).tolist()
        digest = xxhash.xxh64_intdigest
        hashes = [digest(joined[a:b], SEED) for a, b in zip(starts, (ends[SHINGLE - 1 :] - 1).tolist(), strict=True)]
    votes = np.zeros(64, np.int64)
    values = np.array(hashes, np.uint64)
    for at in range(0, len(values), 65536):
        votes += np.unpackbits(values[at : at + 65536].view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(0, dtype=np.int64)
    return int.from_bytes(np.packbits(2 * votes > len(values), bitorder="little").tobytes(), "little")


def fingerprints(docs: DataFrame) -> DataFrame:
    """doc_id and fp (a signed long of the 64 bits) of every row."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in blocks(batches, "text"):
            found = np.fromiter(map(fingerprint, as_bytes(column(batch, "text"))), np.uint64, batch.num_rows)
            yield pa.RecordBatch.from_arrays([column(batch, "doc_id"), pa.array(found.view(np.int64))], ["doc_id", "fp"])

    rows = docs.select("doc_id", "text")
    return map_arrow(rows, run, f"doc_id {rows.schema['doc_id'].dataType.simpleString()}, fp long")


def _flips(syndrome: int, n_bits: int) -> list[int]:
    """Bits to flip, at most two at once, that lead from a word of that syndrome to a codeword."""
    bit = lambda i: 1 << (i - 1)
    if not syndrome:
        return [0]
    return [bit(syndrome), *(bit(i) | bit(i ^ syndrome) for i in range(1, n_bits + 1) if i < i ^ syndrome)]


def anchors(fp: Column, n_bits: int = 63) -> Column:
    """All codewords of the Hamming code within 2 bits of the lower n_bits (2**r - 1) of the fingerprint."""
    low = fp.bitwiseAND(F.lit((1 << n_bits) - 1))
    syndrome = F.lit(0)
    for j in range(n_bits.bit_length()):
        mask = sum(1 << (i - 1) for i in range(1, n_bits + 1) if i >> j & 1)  # the places whose number has bit j
        syndrome = syndrome + F.shiftleft(F.bit_count(low.bitwiseAND(F.lit(mask))) % 2, j)
    table = F.array(*(F.array(*(F.lit(m).cast("long") for m in _flips(s, n_bits))) for s in range(n_bits + 1)))
    return F.transform(F.element_at(table, syndrome + 1), lambda m: m.bitwiseXOR(low))


def _forest(values: np.ndarray) -> list[tuple[int, int]]:
    """Each value but a component's smallest, with that smallest, over links of at most THRESHOLD bits."""
    values = np.unique(values)
    root = np.arange(len(values))
    bits = values.view(np.uint64)
    for i in range(len(values) - 1):
        near = np.flatnonzero(np.bitwise_count(bits[i + 1 :] ^ bits[i]) <= THRESHOLD) + i + 1
        if len(near):
            met = np.unique(np.append(root[near], root[i]))
            if len(met) > 1:
                root[np.isin(root, met[1:])] = met[0]
    return [(int(values[i]), int(values[r])) for i, r in enumerate(root) if r != i]


def links(nodes: DataFrame) -> DataFrame:
    """Pairs (a, b), a > b, whose components are those of all links between the distinct fingerprints `fp`."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            found = [pair for group in batch.column(0) for pair in _forest(np.asarray(group.values, np.int64))]
            pairs = np.array(sorted(set(found)), np.int64).reshape(-1, 2)
            yield pa.RecordBatch.from_arrays([pa.array(pairs[:, 0]), pa.array(pairs[:, 1])], ["a", "b"])

    spread = nodes.repartition(int(nodes.sparkSession.conf.get("spark.sql.shuffle.partitions")), "fp")  # small rows, much work
    at = spread.select("fp", F.explode(anchors(F.col("fp"))).alias("anchor"))
    met = at.groupBy("anchor").agg(F.collect_list("fp").alias("fps")).where(F.size("fps") > 1).select("fps")
    return map_arrow(met, run, "a long, b long").distinct()


def components(pairs: DataFrame) -> DataFrame:
    """node and root, the smallest node reachable, of every node of pairs (columns a, b).

    Each round links, for every node, its larger neighbours and then its smaller ones to the smallest of all, until the
    pairs stop changing.
    """
    edges = cut(pairs.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).where("a <> b").distinct())
    before = None
    while True:
        both = edges.select("a", "b").union(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))
        least = both.groupBy("a").agg(F.min("b").alias("m")).withColumn("m", F.least("a", "m"))
        large = both.where("b > a").join(least, "a").select(F.col("b").alias("a"), F.col("m").alias("b")).where("a <> b").distinct()
        low = large.groupBy("a").agg(F.min("b").alias("m"))
        small = large.join(low, "a").select(F.explode(F.array(F.struct(F.col("a"), F.col("m").alias("b")), F.struct(F.col("b").alias("a"), F.col("m").alias("b")))).alias("e")).select("e.*").where("a <> b").distinct()
        edges = cut(small)
        now = edges.agg(F.count(F.lit(1)), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)"))).first()
        if now == before:
            return edges.select(F.col("a").alias("node"), F.col("b").alias("root"))
        before = now


def group(prints: DataFrame) -> DataFrame:
    """doc_id, fp and component_id of every row of prints (doc_id, fp); pass a table or a checkpoint."""
    nodes = prints.groupBy("fp").agg(F.min("doc_id").alias("least"))
    roots = components(links(nodes))
    linked = nodes.join(roots, nodes["fp"] == roots["node"], "left").select("fp", "least", F.coalesce("root", "fp").alias("root"))
    smallest = linked.groupBy("root").agg(F.min("least").alias("component_id"))
    named = linked.join(smallest, "root").select("fp", "component_id")
    return prints.join(named, "fp").select("doc_id", "fp", "component_id")


def near_duplicates(docs: DataFrame) -> DataFrame:
    """doc_id, fingerprint (16 hex digits) and component_id of every row of docs."""
    found = group(cut(fingerprints(docs)))
    return found.select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")


# The near-duplicate stage: larger thresholds, in sectors.

def shingle_keys(block: Joined) -> tuple[np.ndarray, np.ndarray]:
    """Hash and text of each distinct shingle of NEAR_SHINGLE words, in order; a shorter text is one shingle."""
    words, docs = block.word_hash(), block.word_doc
    held, n = block.count(docs), max(0, len(words) - NEAR_SHINGLE + 1)
    whole = np.flatnonzero(docs[:n] == docs[NEAR_SHINGLE - 1 : NEAR_SHINGLE - 1 + n])
    begins = np.concatenate(([0], np.cumsum(held)[:-1])).astype(np.int64)
    keys, owners = [], []
    for size in range(1, NEAR_SHINGLE + 1):
        at = whole if size == NEAR_SHINGLE else begins[held == size]
        key = np.full(len(at), size, np.uint64)
        for i in range(size):
            key = mix(key + words[at + i])
        keys.append(key)
        owners.append(docs[at])
    key, owner = np.concatenate(keys), np.concatenate(owners)
    order = np.lexsort((key, owner))
    key, owner = key[order], owner[order]
    new = np.concatenate(([True], (key[1:] != key[:-1]) | (owner[1:] != owner[:-1])))[: len(key)]
    return key[new], owner[new]


def near_prints(block: Joined) -> tuple[np.ndarray, np.ndarray]:
    """Of each text the NEAR_WORDS * 64 bits, each set where over half of the distinct shingles have it set, and for every
    table the least of its own hashes of the shingles; zeros for a text without words."""
    key, owner = shingle_keys(block)
    prints, sectors = np.zeros((block.n, NEAR_WORDS), np.uint64), np.zeros((block.n, TABLES), np.uint64)
    if not len(key):
        return prints, sectors
    starts = np.flatnonzero(np.concatenate(([True], owner[1:] != owner[:-1])))
    held = np.diff(np.concatenate((starts, [len(owner)])))
    texts = owner[starts]
    for j in range(TABLES):
        sectors[texts, j] = np.minimum.reduceat(mix(key ^ _SEEDS[NEAR_WORDS + j]), starts)
    # Bits are counted eight at once, one in each byte of a word, in runs of at most 255 shingles.
    runs = -(-held // 255)
    run_starts = np.repeat(starts, runs) + 255 * ragged(np.zeros(len(runs), np.int64), runs)
    first_run = np.concatenate(([0], np.cumsum(runs)[:-1]))
    ones = np.uint64(0x0101010101010101)
    for w in range(NEAR_WORDS):
        hashed = mix(key ^ _SEEDS[w])
        bits = np.zeros((len(texts), 8, 8), bool)
        for b in range(8):
            counted = np.add.reduceat((hashed >> np.uint64(b)) & ones, run_starts).view(np.uint8).reshape(-1, 8)
            bits[:, :, b] = 2 * np.add.reduceat(counted.astype(np.int64), first_run, axis=0) > held[:, None]
        prints[texts, w] = np.packbits(bits.reshape(-1, 64), axis=1, bitorder="little").view(np.uint64).ravel()
    return prints, sectors


def near_fingerprints(docs: DataFrame) -> DataFrame:
    """id, h (a hash of the text), node (a hash of the fingerprint), fp and sectors of every row of docs."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in blocks(batches, "text"):
            prints, sectors = near_prints(Joined([t.lower() for t in as_bytes(column(batch, "text"))]))
            node = np.zeros(len(prints), np.uint64)
            for w in range(NEAR_WORDS):
                node = mix(node * np.uint64(3) + prints[:, w])
            fp = pa.FixedSizeBinaryArray.from_buffers(pa.binary(8 * NEAR_WORDS), len(prints), [None, pa.py_buffer(prints.tobytes())]).cast(pa.binary())
            lists = pa.ListArray.from_arrays(pa.array(np.arange(len(prints) + 1, dtype=np.int32) * TABLES), pa.array(sectors.ravel().view(np.int64)))
            yield pa.RecordBatch.from_arrays([column(batch, "id"), column(batch, "h"), pa.array(node.view(np.int64)), fp, lists], ["id", "h", "node", "fp", "sectors"])

    rows = docs.select(docs["doc_id"].alias("id"), F.xxhash64(docs["text"]).alias("h"), docs["text"].alias("text"))
    return map_arrow(rows, run, f"id {rows.schema['id'].dataType.simpleString()}, h long, node long, fp binary, sectors array<long>")


def near_forest(group: np.ndarray, nodes: np.ndarray, prints: np.ndarray) -> np.ndarray:
    """Pairs (node, smallest of its component) over the links of at most NEAR_THRESHOLD bits inside each group.

    group: sorted group of each entry. Entry i meets entry i + d of its group, for all entries of all groups at once.
    """
    root = np.arange(len(nodes))
    left, right = [], []
    room = np.bincount(group)[group] - (np.arange(len(group)) - np.searchsorted(group, group))  # entries from here to the group's end
    at, d = np.flatnonzero(room > 1), 1
    while len(at):
        far = np.zeros(len(at), np.int64)
        for w in range(prints.shape[1]):
            far += np.bitwise_count(prints[at, w] ^ prints[at + d, w])
        near = at[far <= NEAR_THRESHOLD]
        near = near[root[near] != root[near + d]]  # those that are tied already add nothing
        if len(near):
            left.append(near)
            right.append(near + d)
            a, b = np.concatenate(left), np.concatenate(right)
            while True:
                least = np.minimum(root[a], root[b])
                np.minimum.at(root, root[a], least)
                np.minimum.at(root, root[b], least)
                root = root[root]
                if (root[a] == root[b]).all():
                    break
        d += 1
        at = at[room[at] > d]
    tied = np.flatnonzero(root != np.arange(len(root)))
    return np.unique(np.stack((nodes[tied], nodes[root[tied]]), 1), axis=0)


def near_links(nodes: DataFrame) -> DataFrame:
    """Pairs (a, b) whose components are those of all links found between the distinct fingerprints (node, fp, sectors).

    Entries that are alone at their sector and anchor go before their fingerprints are looked up. A place with many entries
    is split into blocks and every two blocks meet, so that no task holds more than two blocks of it.
    """
    spread = nodes.select("node", "fp", "sectors").repartition(int(nodes.sparkSession.conf.get("spark.sql.shuffle.partitions")), "node")

    def places(j: int) -> Column:
        word = F.conv(F.hex(F.substring("fp", 8 * j + 1, 2)), 16, 10).cast("long").bitwiseAND(F.lit((1 << NEAR_BITS) - 1))
        return F.transform(anchors(word, NEAR_BITS), lambda a: F.xxhash64(F.lit(j), F.get("sectors", F.lit(j)), a))

    at = spread.select("node", F.explode(F.flatten(F.array(*map(places, range(TABLES))))).alias("place"))
    crowded = at.groupBy("place").agg(F.count(F.lit(1)).alias("n")).where("n > 1")
    parts = F.ceil(F.col("n") / BLOCK_ENTRIES).cast("int")
    met = at.join(crowded, "place").select("node", "place", parts.alias("parts"), F.pmod(F.xxhash64("node"), parts).cast("int").alias("own"))
    pairs = F.transform(F.sequence(F.lit(0), F.col("parts") - 1), lambda o: F.struct(F.least(o, F.col("own")).alias("x"), F.greatest(o, F.col("own")).alias("y")))
    dealt = met.select("node", "place", F.inline(pairs))
    shown = dealt.join(nodes.select("node", "fp"), "node")
    groups = shown.groupBy("place", "x", "y").agg(F.collect_list(F.struct("node", "fp")).alias("entries")).select("entries")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            entries = batch.column(0)
            sizes = np.diff(entries.offsets.to_numpy())
            held = entries.flatten()
            node = held.field(0).to_numpy(zero_copy_only=False).astype(np.int64)
            prints = np.frombuffer(b"".join(held.field(1).to_pylist()), np.uint64).reshape(-1, NEAR_WORDS)
            found = near_forest(np.repeat(np.arange(len(sizes)), sizes), node, prints) if len(node) else np.zeros((0, 2), np.int64)
            yield pa.RecordBatch.from_arrays([pa.array(found[:, 0]), pa.array(found[:, 1])], ["a", "b"])

    return map_arrow(groups, run, "a long, b long").distinct()


def near_groups(prints: DataFrame) -> DataFrame:
    """node, fp, least and root of each distinct fingerprint: least is its first row (no_id, id, h), root names its component."""
    nodes = cut(prints.groupBy("node").agg(F.min(F.struct(F.col("id").isNull().alias("no_id"), "id", "h")).alias("least"), F.first("fp").alias("fp"), F.first("sectors").alias("sectors")))
    roots = components(near_links(nodes))
    return nodes.join(roots.withColumnRenamed("node", "_node"), F.col("node") == F.col("_node"), "left").select("node", "fp", "least", F.coalesce("root", "node").alias("root"))


def keep_one_of_each(docs: DataFrame) -> DataFrame:
    """The rows of docs, all columns, that stand for their group of near-duplicates: the smallest (doc_id, hash of the text),
    once; a row without a doc_id stands for its group where no row has one.

    Rows are told apart by id and text, so a repeated id loses no text. Only ids and hashes leave the grouping; texts are
    dealt once.
    """
    prints = cut(near_fingerprints(docs))
    chosen = near_groups(prints).groupBy("root").agg(F.min("least").alias("least")).select(F.col("least.id").alias("_id"), F.col("least.h").alias("_h"))
    rows = docs.select(F.struct(*(docs[c] for c in docs.columns)).alias("row"), docs["doc_id"].alias("id"), F.xxhash64(docs["text"]).alias("h"))
    kept = rows.join(chosen, rows["id"].eqNullSafe(F.col("_id")) & (rows["h"] == F.col("_h")), "left_semi")
    if prints.groupBy("id", "h").count().where("count > 1").limit(1).count():
        kept = kept.dropDuplicates(["id", "h"])
    return kept.select(*(F.col(f"row.`{c}`").alias(c) for c in docs.columns))
