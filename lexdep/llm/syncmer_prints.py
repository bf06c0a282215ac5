"""Document fingerprints from closed syncmers, native: DataFrame expressions only.

Every window of K characters has K - S + 1 inner substrings of S characters; it is an anchor if the least of their
hashes stands first or last. Whether a window is one depends on its characters alone, so an edit moves no anchor outside
it, and the anchors of a text glued from two parts are those of the parts and of the seam. A fingerprint is the sketch
of the SKETCH smallest distinct anchor hashes with their places. Matching is positional: likeness is the share of the
smallest hashes of both sketches that both have and that keep their order.

The neighbour of a document in the order of ids comes from equal steps between quantiles of the ids, as partitions of
about ROWS_PER_PART rows, and from a second copy of each partition's first row in the partition before: texts
are dealt once. There are at most MOST_PARTS partitions, whose first ids the driver holds; beyond 16 million rows they
grow instead, and Spark orders them on disk.

Cases: a text without anchors, as one of fewer than K characters (null counts as empty), counts as one itself; texts are read whole; rows that repeat an
id follow each other by their texts' hash; a row without an id has no next document: its prefix is empty and near_next 0; a
single document is its own next; an empty table gives an empty result; other columns are not read.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

K, S, SKETCH = 16, 5, 64
WINDOW = K - S + 1
ROWS_PER_PART = 250
QUANTILES, MOST_PARTS = 256, 65_536


def let(value: Column, body) -> Column:
    """body of value, which is computed once."""
    return F.element_at(F.transform(F.array(value), body), 1)


def placed(upper: Column, lower: Column) -> Column:
    """Two ints as one long that sorts by the first, then by the second, which is not negative."""
    return F.shiftleft(upper.cast("long"), 32).bitwiseOR(lower.cast("long"))


def upper(x: Column) -> Column:
    return F.shiftright(x, 32)


def lower(x: Column) -> Column:
    return x.bitwiseAND(F.lit(0xFFFFFFFF).cast("long"))


def syncmers(text: Column) -> Column:
    """Each anchor of a text that is not null, in order, as one long: its hash above, its place from 0 below (see placed)."""
    inner = F.transform(F.regexp_extract_all(text, F.lit("(?s)(?=(.{%d}))." % S), F.lit(1)), lambda x: F.hash(x))
    at = lambda h, i, k: F.get(h, i + k)
    # plain element reads: slicing out each window and taking its minimum costs twice as much
    edge = lambda h, i: F.least(F.get(h, i), at(h, i, WINDOW - 1)) <= F.least(*(at(h, i, k) for k in range(1, WINDOW - 1)))
    anchor = lambda h, i: placed(F.hash(F.get(h, i), at(h, i, S), at(h, i, 2 * S), at(h, i, WINDOW - 1)), i)
    places = lambda h: F.filter(F.sequence(F.lit(0), F.size(h) - WINDOW), lambda i: edge(h, i))
    found = let(inner, lambda h: F.transform(places(h), lambda i: anchor(h, i)))
    return F.when(F.length(text) >= K, found).otherwise(F.array().cast("array<long>"))


def sketch(anchors: Column, text: Column) -> Column:
    """The anchors of the smallest distinct hashes, each at its first place; the hash of the whole text, at place 0, if it
    has no anchor."""
    first = lambda s: F.filter(s, lambda x, i: (i == 0) | (upper(F.get(s, i - 1)) != upper(x)))
    least = F.slice(let(F.sort_array(anchors), first), 1, SKETCH)
    return F.when(F.size(anchors) > 0, least).otherwise(F.array(placed(F.hash(text), F.lit(0))))


def likeness(one: Column, other: Column) -> Column:
    """Share of the least hashes of both sketches that both have and that stand in the same order in both texts.

    Shared anchors are read in the order of the first text; one that stands before its predecessor in the second is out
    of place and does not count. Without that rule the share estimates the Jaccard index of the anchor sets.
    """
    hashes = lambda sketched: F.transform(sketched, upper)
    in_order = lambda s: F.size(F.filter(s, lambda x, i: (i == 0) | (lower(F.get(s, i - 1)) < lower(x))))

    def matched(a: Column, b: Column, own: Column, least: Column) -> Column:
        place = lambda x: lower(F.element_at(b, F.array_position(own, upper(x)).cast("int")))
        shared = F.filter(a, lambda x: (upper(x) <= F.element_at(least, -1)) & F.array_contains(own, upper(x)))
        return let(F.sort_array(F.transform(shared, lambda x: placed(lower(x), place(x)))), in_order) / F.size(least)

    least = F.slice(F.sort_array(F.array_union(hashes(one), hashes(other))), 1, SKETCH)
    return let(one, lambda a: let(other, lambda b: let(hashes(b), lambda own: let(least, lambda u: matched(a, b, own, u)))))


def printed(sketched: Column) -> Column:
    """Eight hex digits of each hash and eight of its place."""
    return F.lower(F.array_join(F.transform(sketched, lambda x: F.lpad(F.hex(x), 16, "0")), ""))


def with_next(docs: DataFrame) -> DataFrame:
    """Rows of (doc_id, text, part, turn, twin) in which each row's next document follows it by (turn, doc_id, h) in its part.

    twin rows are copies of the first row of the next part (turn 1 where the order starts anew) and are to be dropped.
    """
    known = docs.where("doc_id is not null")
    stats = known.agg(F.count(F.lit(1)).alias("n"), F.percentile_approx("doc_id", [i / QUANTILES for i in range(QUANTILES + 1)], 10_000).alias("q")).first()
    bounds = sorted(set(stats["q"] or [0]))
    steps = max(1, min(MOST_PARTS, -(-stats["n"] // ROWS_PER_PART)) // max(1, len(bounds) - 1))
    low = F.array(*(F.lit(int(b)) for b in bounds))
    part = F.lit(0)
    segment = F.greatest(F.lit(1), F.size(F.filter(low, lambda b: b <= F.col("doc_id"))))
    if len(bounds) > 1:
        width = F.coalesce(F.get(low, segment) - F.element_at(low, segment), F.lit(1))
        inside = F.floor((F.col("doc_id") - F.element_at(low, segment)).cast("double") / width * steps)
        part = (segment - 1) * steps + F.least(F.greatest(inside, F.lit(0)), F.lit(steps - 1))
    # A row without an id has no place in the order; it stands anywhere, apart: dealt out by its place in the input.
    anywhere = F.pmod(F.monotonically_increasing_id(), F.lit(max(1, steps * len(bounds))))
    rows = docs.select("doc_id", F.coalesce("text", F.lit("")).alias("text"), F.coalesce(part, anywhere).cast("long").alias("part"))
    # At most MOST_PARTS + QUANTILES rows: the first id of each part.
    firsts = sorted((r["first"], r["part"]) for r in known.select("doc_id", part.cast("long").alias("part")).groupBy("part").agg(F.min("doc_id").alias("first")).collect())
    twins = [(first, firsts[i - 1][1], int(i == 0)) for i, (first, _) in enumerate(firsts)]
    table = F.broadcast(docs.sparkSession.createDataFrame(twins, "_first long, _part long, _turn int"))
    places = F.array_compact(F.array(
        F.struct(F.col("part").alias("part"), F.lit(0).alias("turn"), F.lit(False).alias("twin")),
        F.when(F.col("_first").isNotNull(), F.struct(F.col("_part").alias("part"), F.col("_turn").alias("turn"), F.lit(True).alias("twin"))),
    ))
    return rows.join(table, rows["doc_id"] == F.col("_first"), "left").select("doc_id", "text", F.inline(places))


def fingerprints(docs: DataFrame) -> DataFrame:
    """doc_id, n_chars, edited_sha256, fingerprint, edited_fingerprint, near_edited and near_next of every row of docs."""
    rows = with_next(docs).withColumn("h", F.xxhash64("text")).withColumn("named", F.col("doc_id").isNotNull())
    order = Window.partitionBy("part", "named").orderBy("turn", "doc_id", "h")
    after = lambda c, none: F.when(F.col("named"), F.coalesce(F.lead(c).over(order), none)).otherwise(none)
    paired = rows.withColumn("next_text", after("text", F.lit("")))
    # n_chars, then the kept head, its last K - 1 characters, and the next text's prefix
    sized = paired.withColumn("n_chars", F.length("text"))
    cut = F.floor(F.col("n_chars") / 4).cast("int")
    split = sized.withColumn("head_chars", F.col("n_chars") - cut).withColumn("prefix", F.substring(F.col("next_text"), F.lit(1), cut)).withColumn("head", F.substring(F.col("text"), F.lit(1), F.col("head_chars")))
    found = split.withColumn("own", syncmers(F.col("text"))).withColumn("own_sketch", sketch(F.col("own"), F.col("text")))
    seam = F.concat(F.substring(F.col("text"), F.greatest(F.lit(1), F.col("head_chars") - (K - 2)), F.least(F.lit(K - 1), F.col("head_chars"))), F.col("prefix"))
    seamed = found.withColumn("seam", syncmers(seam)).withColumn("edited", F.concat("head", "prefix"))
    head_anchors = F.filter("own", lambda x: lower(x) + K <= F.col("head_chars"))
    before = F.greatest(F.lit(0), F.col("head_chars") - (K - 1))  # where the seam begins; it adds to the places below
    joined = seamed.withColumn("glued", F.concat(head_anchors, F.transform("seam", lambda x: x + before)))
    sketched = joined.select(
        "doc_id", "part", "turn", "twin", "named", "h", "n_chars", F.sha2("edited", 256).alias("edited_sha256"), "own_sketch",
        sketch(F.col("glued"), F.col("edited")).alias("edited_sketch"),
    )
    both = sketched.withColumn("next_sketch", after("own_sketch", F.lit(None)))
    return both.where(~F.col("twin")).select(
        "doc_id", F.col("n_chars").cast("long").alias("n_chars"), "edited_sha256", printed(F.col("own_sketch")).alias("fingerprint"), printed(F.col("edited_sketch")).alias("edited_fingerprint"),
        likeness(F.col("own_sketch"), F.col("edited_sketch")).alias("near_edited"), F.coalesce(likeness(F.col("own_sketch"), F.col("next_sketch")), F.lit(0.0)).alias("near_next"),
    )
