"""Mixing sources to target weights with a multivariate-hypergeometric splitting tree.

Targets: the sources, in code point order (null last), weigh 3, 1, 2 in turn and share 150 % of all words; none exceeds
twice its own words, and the excess goes to the others by weight. Draws: each source's documents lie in the order of a
keyed hash; that permuted list is cut into blocks of about ROWS_PER_BLOCK documents. A source with a target of f whole
copies and a rest takes each document f times and, once more, those in front of the list up to the rest, so exact block
quotas follow. Shards: the drawn blocks of all sources are split among the output shards by a binary tree; each node
draws the left half's quotas from a multivariate hypergeometric distribution, down to one quota a source and shard.
A shard takes its quota as the next blocks of the source's permuted list; no block goes to two shards. Rows are then
shuffled inside their shard.

Blocks, not documents, are dealt: the driver holds a row a source (sizes) and a number a source and shard. A source of
a third of all rows has as many blocks as its rows ask for, and no task ever orders more than one block.

Cases: a null or empty text has size 0; a null source is a source, the last; rows with a null doc_id are ordered by their
texts; rows that repeat an id are drawn alike; an empty table gives an empty result; a source without words has target
0. The driver and a broadcast hold one row a source, as the weights do; all draws follow from seeds: reruns agree.
"""

from __future__ import annotations

from dataclasses import dataclass, replace

import numpy as np
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from lexdep.llm.quality_rules import word_count

WEIGHTS = (3, 1, 2)
SHARE, CAP = 1.5, 2
ROWS_PER_BLOCK = 1024
SHARDS = 32
SEED = 11
#: Bits of the order key; 2**KEY_BITS * blocks stays inside a long.
KEY_BITS = 40


@dataclass(frozen=True)
class SourceQuota:
    source: str | None
    size: int
    copies: int  # whole copies of the source
    target: float
    rest: float  # words beyond the whole copies
    blocks: int
    cut: int  # largest order key that is taken once more; -1 for none


def targets(sizes: list[int], weights: list[int], share: float = SHARE, cap: int = CAP) -> list[float]:
    """Each source's words in the mix: its weight times one common level, at most cap times its size."""
    room, weight = share * sum(sizes), sum(weights)
    out = [0.0] * len(sizes)
    for i in sorted(range(len(sizes)), key=lambda i: cap * sizes[i] / weights[i]):
        if weights[i] * room / weight >= cap * sizes[i]:
            out[i] = float(cap * sizes[i])
            room, weight = room - cap * sizes[i], weight - weights[i]
        else:
            out[i] = weights[i] * room / weight
    return out


def order_key(doc_id: str = "doc_id", text: str = "text") -> Column:
    """A keyed hash of a row's id, the source's permutation: the first 40 bits of an MD5; a null id takes the text's."""
    name = F.coalesce(F.col(doc_id).cast("string"), F.concat(F.lit("null-"), F.md5(F.coalesce(F.col(text).cast("binary"), F.lit("").cast("binary")))))
    return F.conv(F.substring(F.md5(F.concat(F.lit(f"{SEED}-"), name)), 1, KEY_BITS // 4), 16, 10).cast("long")


def sized_rows(docs: DataFrame) -> DataFrame:
    """doc_id, source, size and order key of every row, without its text."""
    return docs.select("doc_id", F.col("source").cast("string").alias("source"), word_count(F.col("text")).alias("size"), order_key().alias("key"))


def block_of(key: Column, blocks: Column) -> Column:
    return F.shiftright(key * blocks, KEY_BITS)


def _source_table(rows: DataFrame, found: list[SourceQuota], columns: str) -> DataFrame:
    """A broadcast of one row a source, with source renamed to _source."""
    kinds = {"size": "long", "target": "double", "copies": "int", "rest": "double", "blocks": "long", "cut": "long"}
    names = columns.split()
    schema = ", ".join(["_source string", *(f"{n} {kinds[n]}" for n in names)]).replace(" size ", " source_size ")
    return F.broadcast(rows.sparkSession.createDataFrame([(q.source, *(getattr(q, n) for n in names)) for q in found], schema))


def _with_source(rows: DataFrame, table: DataFrame) -> DataFrame:
    return rows.join(table, rows["source"].cast("string").eqNullSafe(table["_source"])).drop("_source")


def plan(sized: DataFrame, rows_per_block: int = ROWS_PER_BLOCK) -> list[SourceQuota]:
    """One entry a source: totals by one aggregate, block sums by another, then the cut inside one block a source.

    sized: what sized_rows gives; it is read three times, so pass a table or a checkpoint.
    """
    rows = sized.groupBy("source").agg(F.sum("size").alias("size"), F.count(F.lit(1)).alias("rows")).orderBy(F.asc_nulls_last("source")).collect()
    goals = targets([r["size"] for r in rows], [WEIGHTS[i % len(WEIGHTS)] for i in range(len(rows))])
    found = []
    for r, goal in zip(rows, goals, strict=True):
        copies = int(goal // r["size"]) if r["size"] else 0
        found.append(SourceQuota(r["source"], r["size"], copies, goal, goal - copies * r["size"], max(1, -(-r["rows"] // rows_per_block)), -1))
    if not found:
        return found
    keyed = _with_source(sized, _source_table(sized, found, "rest blocks")).withColumn("block", block_of(F.col("key"), F.col("blocks")))
    sums = keyed.groupBy("source", "block").agg(F.sum("size").alias("words"), F.first("rest").alias("rest")).withColumn("group", F.floor(F.col("block") / 4096))
    # A running sum over groups of 4096 blocks, then inside the group that holds the cut: no task orders all blocks.
    below = lambda *by: Window.partitionBy(*by[:-1]).orderBy(by[-1]).rowsBetween(Window.unboundedPreceding, -1)
    holds = lambda before, own: (F.col(before) <= F.col("rest")) & (F.col("rest") < F.col(before) + F.col(own))
    heads = sums.groupBy("source", "group").agg(F.sum("words").alias("all_words"), F.first("rest").alias("rest"))
    heads = heads.withColumn("head", F.coalesce(F.sum("all_words").over(below("source", "group")), F.lit(0))).where(holds("head", "all_words")).select(F.col("source").alias("_source"), F.col("group").alias("_group"), "head")
    inside = sums.join(F.broadcast(heads), sums["source"].eqNullSafe(F.col("_source")) & (sums["group"] == F.col("_group")))
    inside = inside.withColumn("before", F.col("head") + F.coalesce(F.sum("words").over(below("source", "block")), F.lit(0))).where(holds("before", "words"))
    cutting = inside.select(F.col("source").alias("_source"), F.col("block").alias("_block"), "before")
    last = keyed.join(F.broadcast(cutting), keyed["source"].eqNullSafe(F.col("_source")) & (keyed["block"] == F.col("_block")))
    tied = last.groupBy("source", "key").agg(F.sum("size").alias("size"), F.first("before").alias("before"), F.first("rest").alias("rest"))
    middle = F.col("before") + F.sum("size").over(Window.partitionBy("source").orderBy("key")) - F.col("size") / 2
    cut = F.coalesce(F.max(F.when(F.col("middle") <= F.col("rest"), F.col("key"))), F.min("key") - 1)
    cuts = {r["source"]: r["cut"] for r in tied.withColumn("middle", middle).groupBy("source").agg(cut.alias("cut")).collect()}
    return [replace(q, cut=cuts.get(q.source, -1) if q.copies < CAP and q.rest > 0 else -1) for q in found]


def splitting_tree(drawn: np.ndarray, shards: int, seed: int = SEED) -> np.ndarray:
    """Blocks of each source for each shard (shards by sources): every node splits its quotas in two by one draw."""
    if shards == 1:
        return drawn[None, :]
    left = shards // 2
    random = np.random.default_rng([seed, shards, *map(int, drawn)])
    draw = random.multivariate_hypergeometric(drawn, int(drawn.sum()) * left // shards, method="marginals")
    return np.concatenate((splitting_tree(draw, left, 2 * seed), splitting_tree(drawn - draw, shards - left, 2 * seed + 1)))


def shard_table(found: list[SourceQuota], shards: int = SHARDS) -> list[tuple[str | None, int, list[int]]]:
    """For each source and copy the end of every shard's run of blocks, by the splitting tree."""
    lists = [(q, c) for q in found for c in range(q.copies + (q.cut >= 0))]
    if not lists:
        return []
    quota = np.array([q.blocks if c < q.copies else (q.cut * q.blocks >> KEY_BITS) + 1 for q, c in lists], np.int64)
    ends = np.cumsum(splitting_tree(quota, shards), axis=0)
    return [(q.source, c, ends[:, j].tolist()) for j, (q, c) in enumerate(lists)]


def _dealt(rows: DataFrame, found: list[SourceQuota], shards: int) -> DataFrame:
    """rows (source, key) beside their source's quota, with `block` and, for every draw whose block the tree deals, its shard.

    The lists of a source are its whole copies and then, up to the cut, the rest.
    """
    runs: dict[str | None, list[list[int]]] = {q.source: [] for q in found}
    for source, _, ends in shard_table(found, shards):
        runs[source].append(ends)
    kept = [(q.source, q.size, q.target, q.copies, q.blocks, q.cut, runs[q.source]) for q in found]
    table = F.broadcast(rows.sparkSession.createDataFrame(kept, "_source string, source_size long, target double, copies int, blocks long, cut long, _runs array<array<long>>"))
    placed = _with_source(rows, table).withColumn("block", block_of(F.col("key"), F.col("blocks")))
    place = lambda ends, c: F.when((c < F.col("copies")) | (F.col("key") <= F.col("cut")), F.size(F.filter(ends, lambda e: e <= F.col("block"))))
    return placed.withColumn("shards", F.filter(F.transform("_runs", place), lambda s: s < shards)).drop("_runs", "copies", "blocks", "cut")


def mix(sized: DataFrame, found: list[SourceQuota], shards: int = SHARDS) -> DataFrame:
    """doc_id, size, source_size, target, taken, draws, block and shards (one a draw) of every row of sized.

    A document is taken as often as the tree deals its block to a shard: a projection beside a row a source.
    """
    draws = F.size("shards")
    return _dealt(sized, found, shards).select("doc_id", "size", "source_size", "target", (F.col("size") * draws).alias("taken"), draws.alias("draws"), "block", "shards")


def materialise(docs: DataFrame, found: list[SourceQuota], shards: int = SHARDS, told: str | None = None) -> DataFrame:
    """The rows of docs, all columns, as often as they are drawn, grouped by shard and shuffled inside it. told: name of a
    further column with the shard.

    Draws follow from the id and a row a source, so texts are dealt once and nothing is joined to them but that row.
    """
    names = docs.columns
    parts = int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    rows = docs.select(F.struct(*(docs[c] for c in names)).alias("_doc"), docs["source"].cast("string").alias("source"), order_key().alias("key"))
    copies = _dealt(rows, found, shards).select("_doc", "key", F.posexplode("shards").alias("_copy", "_shard"))
    dealt = copies.withColumn("_order", F.xxhash64("key", "_copy"))
    spread = dealt.repartition(parts, F.col("_shard"), F.pmod(F.col("_order"), F.lit(max(1, -(-2 * parts // shards)))))
    return spread.sortWithinPartitions("_shard", "_order").select(*(F.col(f"_doc.`{c}`").alias(c) for c in names), *([F.col("_shard").alias(told)] if told else []))
