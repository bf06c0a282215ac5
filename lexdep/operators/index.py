"""Range-clustered indexes: buckets of rows in key order as Parquet partitions, with a small directory.

A lookup maps insert keys to buckets on the directory (a row a bucket), adds the neighbouring buckets for the preceding
and following key groups, and reads those partitions only, the needed columns only. An index on a list serves every left
side that begins with it, after an aggregate on the full left side, and every left side that begins the list, since its
buckets lie in that order too. Rows of one key may fill several buckets, so no frequent key makes a task of its own.

Inserts are written as a numbered batch in the order of their buckets; writing a batch again replaces it. An append
gives a new index and leaves the old one as it was. After MOST_APPENDS batches, or once a bucket has grown to GROWN times
its size, the index is built anew in even buckets.
"""

from __future__ import annotations

import json
import uuid
from collections.abc import Sequence
from dataclasses import dataclass, field, replace

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql.types import StructType

from lexdep.functions.ordering import key, normalised
from lexdep.model import Attrs, is_prefix
from lexdep.operators.verdicts import comparable, key_literal, search

#: Rows of a bucket; at 100 TB choose so that a bucket has 128 to 256 MB.
ROWS_PER_BUCKET = 20_000
#: Rows up to which one task writes buckets.
TASK_ROWS = 20_000
#: Appends before a compaction, and the growth of a bucket that asks for one.
MOST_APPENDS, GROWN = 16, 8
#: Bounds that a search by nested conditions compares; larger directories take a second level by a join.
MOST_FENCES = 256


@dataclass(frozen=True)
class Bucket:
    number: int
    low: tuple
    high: tuple
    rows: int


@dataclass
class ListIndex:
    """An index on the list `attrs` over the columns `columns`, in the folder `path`. nulls: the rule its rows obey."""

    attrs: Attrs
    columns: tuple[str, ...]
    path: str
    buckets: list[Bucket]
    schema: str  # of the columns and _bucket, as JSON
    nulls: str = "drop"
    rows_per_bucket: int = ROWS_PER_BUCKET
    appends: int = 0
    read: dict = field(default_factory=lambda: {"buckets": 0, "rows": 0})
    listed: dict = field(default_factory=dict, compare=False, repr=False)  # the first writing with its files listed, which stay; by application
    read_cache: dict = field(default_factory=dict)  # touched buckets of a batch of inserts, by the batch's identity

    def rows(self, spark: SparkSession) -> DataFrame:
        """All rows, with _bucket: the first writing and the batches that this index counts."""
        reader = spark.read.schema(StructType.fromJson(json.loads(self.schema)))
        session = spark.sparkContext.applicationId
        if session not in self.listed:
            self.listed[session] = reader.parquet(f"{self.path}/_batch=0")
        first = self.listed[session]
        return first.unionByName(reader.parquet(*(f"{self.path}/_batch={i + 1}" for i in range(self.appends)))) if self.appends else first


def build(df: DataFrame, attrs: Attrs, columns: Sequence[str], folder: str, rows_per_bucket: int = ROWS_PER_BUCKET, nulls: str = "drop") -> ListIndex:
    """Sorts df's columns into buckets. Rows with nulls are dropped or kept as the session's rule says."""
    path = f"{folder}/index-{'-'.join(attrs)}-{uuid.uuid4().hex[:8]}"
    rows = normalised(df, columns, nulls)
    parts = max(1, -(-rows.count() // rows_per_bucket))
    ranged = rows.repartitionByRange(parts, *attrs, F.xxhash64(*columns)).withColumn("_bucket", F.spark_partition_id())
    # a task writes several buckets if they are small
    tasks = -(-parts * rows_per_bucket // max(rows_per_bucket, TASK_ROWS))
    ranged.coalesce(tasks).sortWithinPartitions("_bucket", *attrs).write.partitionBy("_bucket").parquet(f"{path}/_batch=0")
    return reopen(df.sparkSession, ListIndex(tuple(attrs), tuple(columns), path, [], ranged.schema.json(), nulls, rows_per_bucket))


def reopen(spark: SparkSession, index: ListIndex) -> ListIndex:
    """The index with its directory read anew from the files of the batches that it counts."""
    rows = _extremes(index.rows(spark), index.attrs)
    return replace(index, buckets=sorted((Bucket(r["_bucket"], tuple(r["low"]), tuple(r["high"]), r["n"]) for r in rows), key=lambda b: (comparable(b.low), comparable(b.high))))


def _extremes(rows: DataFrame, attrs: Attrs) -> list:
    return rows.groupBy("_bucket").agg(F.min(key(attrs)).alias("low"), F.max(key(attrs)).alias("high"), F.count(F.lit(1)).alias("n")).collect()


def numbered(index: ListIndex, df: DataFrame, length: int | None = None) -> DataFrame:
    """df with the bucket of each row, the last one whose first key is not above the row's, and whether the keys are equal
    (_first); keys are the index list or its first `length` attributes.

    A binary search over at most MOST_FENCES bounds and, in larger directories, an equi-join on the fence with the buckets
    behind it (a row a bucket, broadcast by Spark if small).
    """
    attrs, buckets = index.attrs[: length or len(index.attrs)], index.buckets
    if not buckets:
        return df.withColumn("_bucket", F.lit(0)).withColumn("_first", F.lit(False))
    kinds = [df.schema[a].dataType for a in attrs]
    low = lambda b: key_literal(b.low[: len(attrs)], kinds)
    own = key(attrs)
    step = -(-len(buckets) // MOST_FENCES)
    fences = buckets[::step]
    at = search(own, [low(b) for b in fences], 0, len(fences))
    if step == 1:
        numbers = F.array(*(F.lit(b.number) for b in buckets))
        return df.withColumn("_at", at).withColumn("_bucket", F.element_at(numbers, F.col("_at") + 1)).withColumn("_first", F.element_at(F.array(*map(low, buckets)), F.col("_at") + 1).eqNullSafe(own)).drop("_at")
    # the directory again, as rows: numbers, and first keys by their places
    spark = df.sparkSession
    schema = ", ".join(["_place long", "_bucket int", *(f"l{i} {k.simpleString()}" for i, k in enumerate(kinds))])
    rows = spark.createDataFrame([(i, b.number, *b.low[: len(attrs)]) for i, b in enumerate(buckets)], schema)
    ends = Window.partitionBy("_fence").orderBy("_place")
    placed = rows.select(F.floor(F.col("_place") / step).cast("int").alias("_fence"), "_place", "_bucket", F.struct(*(F.col(f"l{i}").alias(f"k{i}") for i in range(len(attrs)))).alias("_low"))
    placed = placed.withColumn("_next", F.lead("_low").over(ends)).withColumn("_least", F.row_number().over(ends) == 1)
    mine = df.withColumn("_own", own).withColumn("_at", at)
    inside = ((F.col("_own") >= F.col("_low")) | F.col("_least")) & (F.col("_next").isNull() | (F.col("_own") < F.col("_next")))
    return mine.join(placed, (F.col("_at") == F.col("_fence")) & inside).select(*df.columns, "_bucket", F.col("_low").eqNullSafe(F.col("_own")).alias("_first"))


def append(index: ListIndex, delta: DataFrame, folder: str | None = None) -> ListIndex:
    """The index with the inserts in their buckets; the directory follows from the inserts alone.

    folder: where a new index goes if one is due; without it none is built.
    """
    spark, batch = delta.sparkSession, index.appends + 1
    rows = normalised(delta, index.columns, index.nulls)
    if not index.buckets:
        placed = rows.withColumn("_bucket", F.lit(0))
    else:
        placed = numbered(index, rows).drop("_first")
    added = _extremes(placed, index.attrs)
    if not added:
        return index
    # inserts in key order all go to the last buckets: Spark splits what is too much for a task and joins what is little
    # (a batch is few rows a bucket: its buckets are a column, by which row groups are skipped, not a folder each)
    placed.hint("rebalance", "_bucket").sortWithinPartitions("_bucket").write.mode("overwrite").parquet(f"{index.path}/_batch={batch}")
    held = {b.number: b for b in index.buckets}
    for r in added:
        b = held.get(r["_bucket"])
        low, high = tuple(r["low"]), tuple(r["high"])
        held[r["_bucket"]] = Bucket(r["_bucket"], min(b.low, low, key=comparable), max(b.high, high, key=comparable), b.rows + r["n"]) if b else Bucket(r["_bucket"], low, high, r["n"])
    buckets = sorted(held.values(), key=lambda b: (comparable(b.low), comparable(b.high)))
    grown = replace(index, buckets=buckets, appends=batch, read_cache={})
    if folder and (batch >= MOST_APPENDS or max(b.rows for b in buckets) > GROWN * index.rows_per_bucket):
        return compact(grown, spark, folder)
    return grown


def compact(index: ListIndex, spark: SparkSession, folder: str, rows_per_bucket: int | None = None) -> ListIndex:
    """A new index with even buckets from one with many appends; the old folder stays for readers that hold it."""
    return build(index.rows(spark).select(*index.columns), index.attrs, index.columns, folder, rows_per_bucket or index.rows_per_bucket, index.nulls)


def pick(indexes: Sequence[ListIndex], lhs: Attrs) -> ListIndex | None:
    """The longest indexed list that begins the left side; else the shortest that the left side begins."""
    shorter = [ix for ix in indexes if is_prefix(ix.attrs, lhs)]
    longer = [ix for ix in indexes if is_prefix(lhs, ix.attrs)]
    return max(shorter, key=lambda ix: len(ix.attrs)) if shorter else min(longer, key=lambda ix: len(ix.attrs), default=None)


def touched_buckets(index: ListIndex, delta: DataFrame, length: int | None = None) -> list[int]:
    """Bucket numbers near the inserts' keys, by the first `length` attributes of the list; only bucket numbers reach the
    driver, at most two for one bucket."""
    length = min(length or len(index.attrs), len(index.attrs))
    asked = (id(delta), length)
    if asked not in index.read_cache:
        attrs, at = index.attrs[:length], {b.number: i for i, b in enumerate(index.buckets)}
        near: set[int] = set()
        for r in numbered(index, delta.select(*attrs), length).select("_bucket", "_first").distinct().collect():
            first = last = at.get(r["_bucket"], 0)
            # buckets of one key: all that end with the key with which this one begins
            while r["_first"] and first and index.buckets[first - 1].high[:length] == index.buckets[first].low[:length]:
                first -= 1
            near.update(range(first - 1, last + 2))
        index.read_cache[asked] = (delta, [index.buckets[i].number for i in sorted(near) if 0 <= i < len(index.buckets)])
    return index.read_cache[asked][1]


def touched_rows(index: ListIndex, numbers: Sequence[int]) -> int:
    wanted = set(numbers)
    return sum(b.rows for b in index.buckets if b.number in wanted)


def fetch_local(spark: SparkSession, index: ListIndex, delta: DataFrame, columns: Sequence[str], length: int | None = None) -> DataFrame:
    """Rows of the touched buckets: the local data of all inserts and little else. Partition filters prune the scan."""
    wanted = touched_buckets(index, delta, length)
    index.read["buckets"] += len(wanted)
    index.read["rows"] += touched_rows(index, wanted)
    rows = index.rows(spark)
    if len(wanted) < len(index.buckets):
        rows = rows.where(F.col("_bucket").isin(wanted) if wanted else F.lit(False))
    return rows.select(*columns)


def size_bytes(spark: SparkSession, index: ListIndex) -> int:
    """Bytes of the index's files."""
    path = spark._jvm.org.apache.hadoop.fs.Path(index.path)
    return path.getFileSystem(spark._jsc.hadoopConfiguration()).getContentSummary(path).getLength()


def describe(index: ListIndex) -> str:
    """What `described` opens again, without the directory."""
    return json.dumps({"attrs": index.attrs, "columns": index.columns, "path": index.path, "schema": index.schema, "nulls": index.nulls, "rows_per_bucket": index.rows_per_bucket, "appends": index.appends})


def described(spark: SparkSession, text: str) -> ListIndex:
    told = json.loads(text)
    return reopen(spark, ListIndex(tuple(told["attrs"]), tuple(told["columns"]), told["path"], [], told["schema"], told["nulls"], told["rows_per_bucket"], told["appends"]))
