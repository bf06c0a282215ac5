"""Local data of inserts: the groups equal to, just before and just after an insert key."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from lexdep.functions.durable import cut
from lexdep.functions.ordering import key
from lexdep.model import Attrs


def local_data(base: DataFrame, delta: DataFrame, lhs: Attrs, carry: Sequence[str], primed: bool = False) -> DataFrame:
    """For each distinct insert key: lhs columns and, for part in equ, low, high, the group's key, least and greatest carried
    values and row count (null columns for an empty part). primed: the parts count inserts too.

    Keys of base and inserts are laid out once by ranges of the key; the nearest base group is carried along each range,
    and the last and first base groups of the ranges (a row a range) are handed across.
    """
    used = list(dict.fromkeys([*lhs, *carry]))
    rows = base.select(*used).withColumn("_new", F.lit(0)).unionByName(delta.select(*used).withColumn("_new", F.lit(1)))
    counted = (lambda: F.count(F.lit(1))) if primed else (lambda: F.count_if(F.col("_new") == 0))
    values = F.when(F.lit(primed) | (F.col("_new") == 0), key(carry))
    groups = rows.groupBy(*lhs).agg(F.min(values).alias("lo"), F.max(values).alias("hi"), counted().alias("n"), F.max("_new").alias("_insert")).withColumn("_k", key(lhs))
    packed = F.when(F.col("n") > 0, F.struct(F.col("_k").alias("k"), "lo", "hi", "n"))
    ranged = cut(groups.withColumn("_own", packed).repartitionByRange("_k").withColumn("_range", F.spark_partition_id()))
    ends = ranged.groupBy("_range").agg(F.max_by("_own", F.when(F.col("n") > 0, F.col("_k"))).alias("_last"), F.min_by("_own", F.when(F.col("n") > 0, F.col("_k"))).alias("_first"))
    # frames that end at a range's end are read anew for every row, so what follows is what precedes in falling order
    rising, falling = (w.rowsBetween(Window.unboundedPreceding, -1) for w in (Window.orderBy("_range"), Window.orderBy(F.desc("_range"))))  # one row a range
    handed = ends.select("_range", F.last("_last", True).over(rising).alias("_low"), F.last("_first", True).over(falling).alias("_high"))
    inside, back = (Window.partitionBy("_range").orderBy(k).rowsBetween(Window.unboundedPreceding, -1) for k in ("_k", F.desc("_k")))
    met = ranged.join(F.broadcast(handed), "_range")
    low = F.coalesce(F.last("_own", True).over(inside), F.col("_low"))
    high = F.coalesce(F.last("_own", True).over(back), F.col("_high"))
    return met.select(*lhs, "_insert", F.col("_own").alias("equ"), low.alias("low"), high.alias("high")).where("_insert = 1").drop("_insert")
