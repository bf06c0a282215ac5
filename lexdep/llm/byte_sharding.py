"""Sharding by byte size: global prefix sums from per-partition totals, cut at equal targets.

Rows lie in the order of their text's MD5, then of their id's, then of the id; equal texts are neighbours. The upper bits
of the text's deal rows into partitions; partition totals are summed once over at most 2**BUCKET_BITS rows; inside a partition
cells (a text's hash and a salt of 256) are summed, and rows inside their cell. The order is thus global, no task sorts
more than one partition's cells or one cell's rows, and a text with a third of all rows is spread over 256 cells.

A row belongs to the shard in which the middle of its bytes lies. Copies of a text go there together, by the middle of all
their bytes, unless these exceed TOGETHER of a shard; then each goes by its own.

Cases: a null text has 0 bytes, CRC-32 0 and the order of an empty one; rows that repeat are separate rows with slots of
their own; a null doc_id lies first in its cell; an empty table gives an empty result; other columns are not read.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from lexdep.functions.durable import cut

SHARDS = 24
ROW_OVERHEAD = 8
#: Hex digits of a text's MD5 that order rows, of an id's that salt it, and of the former that number the partition.
TEXT_DIGITS, SALT_DIGITS, BUCKET_BITS = 15, 2, 16
#: Copies of one text stay together up to this share of a shard.
TOGETHER = 0.02


def sized_rows(docs: DataFrame) -> DataFrame:
    """doc_id, size, text_crc32 and the order's columns, without the text."""
    raw = F.coalesce(F.col("text").cast("binary"), F.lit("").cast("binary"))
    digits = lambda md5, n: F.conv(F.substring(md5, 1, n), 16, 10).cast("long")
    return docs.select(
        "doc_id", (F.octet_length(raw) + ROW_OVERHEAD).cast("long").alias("size"), F.crc32(raw).alias("text_crc32"), digits(F.md5(raw), TEXT_DIGITS).alias("h"),
        digits(F.md5(F.coalesce(F.col("doc_id").cast("string"), F.lit(""))), SALT_DIGITS).cast("int").alias("salt"),
    ).withColumn("bucket", F.shiftright("h", 4 * TEXT_DIGITS - BUCKET_BITS))


def shard(docs: DataFrame, shards: int = SHARDS) -> DataFrame:
    """doc_id, size, text_crc32, law, shard, slot and grown_shard of every row of docs."""
    rows = cut(sized_rows(docs))
    cells = rows.groupBy("bucket", "h", "salt").agg(F.sum("size").alias("bytes"), F.count(F.lit(1)).alias("n"))
    before = lambda c, w: F.coalesce(F.sum(c).over(w.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    # At most 2**BUCKET_BITS rows: the totals of the partitions.
    totals = rows.groupBy("bucket").agg(F.sum("size").alias("bytes"), F.count(F.lit(1)).alias("n"))
    by_bucket = Window.orderBy("bucket")
    heads = totals.select(F.col("bucket").alias("_bucket"), before("bytes", by_bucket).alias("head_bytes"), before("n", by_bucket).alias("head_n"), F.sum("bytes").over(Window.orderBy(F.lit(1)).rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)).alias("all_bytes"))
    in_bucket, in_text = Window.partitionBy("bucket").orderBy("h", "salt"), Window.partitionBy("bucket", "h")
    summed = cells.withColumn("cell_bytes", before("bytes", in_bucket)).withColumn("cell_n", before("n", in_bucket))
    summed = summed.withColumn("text_bytes", F.sum("bytes").over(in_text)).withColumn("text_before", F.min("cell_bytes").over(in_text))
    placed = summed.join(F.broadcast(heads), summed["bucket"] == F.col("_bucket")).select(
        F.col("h").alias("_h"), F.col("salt").alias("_salt"), "all_bytes", "text_bytes", (F.col("head_bytes") + F.col("text_before")).alias("text_before"),
        (F.col("head_bytes") + F.col("cell_bytes")).alias("cell_bytes"), (F.col("head_n") + F.col("cell_n")).alias("cell_n"),
    )
    in_cell = Window.partitionBy("h", "salt").orderBy("doc_id", "size")
    ranked = rows.withColumn("own_bytes", before("size", in_cell)).withColumn("own_n", F.row_number().over(in_cell) - 1)
    whole = ranked.join(placed, (F.col("h") == F.col("_h")) & (F.col("salt") == F.col("_salt")))
    apart = F.col("text_bytes") > F.col("all_bytes") / shards * TOGETHER
    middle = F.when(apart, 2 * (F.col("cell_bytes") + F.col("own_bytes")) + F.col("size")).otherwise(2 * F.col("text_before") + F.col("text_bytes"))
    where = F.least(F.floor(middle * F.lit(shards) / (2 * F.col("all_bytes"))), F.lit(shards - 1)).cast("int")
    done = cut(whole.select("doc_id", "size", "text_crc32", where.alias("shard"), (F.col("cell_n") + F.col("own_n")).alias("place")))
    first = done.groupBy("shard").agg(F.min("place").alias("_first")).withColumnRenamed("shard", "_shard")
    return done.join(F.broadcast(first), F.col("shard") == F.col("_shard")).select(
        "doc_id", "size", "text_crc32", F.lit("bytes").alias("law"), "shard", (F.col("place") - F.col("_first")).cast("long").alias("slot"), F.lit(None).cast("int").alias("grown_shard"),
    )
