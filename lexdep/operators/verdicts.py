"""Validation of order dependencies, their violations, and relatives.

All right sides of one left side share a pass: an aggregate gives each key group its least and greatest right-side
values, groups are dealt by ranges of their keys, a window inside each range compares neighbours, and one row a range goes
to the driver, which compares the ranges' ends. The ranges' bounds come from one bounded sample for all left sides, so a
left side takes one scan and two exchanges. Prefix lengths replace repeated checks of shorter right sides: the order of a
list's prefix follows from the order of the list.
"""

from __future__ import annotations

import math
from collections.abc import Iterable, Sequence
from concurrent.futures import ThreadPoolExecutor
from datetime import timedelta

from pyspark.sql import Column, DataFrame, Row, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from lexdep.functions.ordering import common_prefix, key, normalised
from lexdep.model import Attrs, OrderDep, Verdict, by_lhs

#: Jobs for different left sides that run side by side.
PARALLEL_JOBS = 8
#: Rows of the sample by which key ranges are cut, and most ranges.
SAMPLE_ROWS, MOST_RANGES = 5_000, 512


def comparable(value):
    """A driver-side value that compares as Spark's does: nulls first, NaN last."""
    if value is None:
        return (0,)
    if isinstance(value, float):
        return (2,) if math.isnan(value) else (1, value)
    if isinstance(value, (tuple, list)):
        return (1, tuple(map(comparable, value)))
    return (1, value)


def _agreeing(a: tuple, b: tuple) -> int:
    return next((i for i, (x, y) in enumerate(zip(a, b, strict=True)) if x != y), len(a))


def key_groups(rows: DataFrame, lhs: Attrs, sides: Sequence[Attrs], marked: str | None = None) -> DataFrame:
    """A row for each key of lhs: _k, and for side i the least _lo{i} and the greatest _hi{i}; _new if a marked row is in it."""
    whole = [f for i, side in enumerate(sides) for f in (F.min(key(side)).alias(f"_lo{i}"), F.max(key(side)).alias(f"_hi{i}"))]
    mark = [F.max(F.col(marked)).alias("_new")] if marked else [F.lit(True).alias("_new")]
    grouped = rows.groupBy(*(F.col(f"`{a}`") for a in lhs)).agg(*whole, *mark)
    return grouped.select(key(lhs).alias("_k"), *[c for c in grouped.columns if c.startswith("_")])


def key_bounds(sample: Sequence[Row], lhs: Attrs, ranges: int) -> list[tuple]:
    """At most ranges - 1 distinct keys that part the sample's rows evenly; from a bounded sample."""
    held = sorted((tuple(r[a] for a in lhs) for r in sample), key=comparable)
    found: list[tuple] = []
    for i in range(1, ranges if held else 0):
        bound = held[i * len(held) // ranges]
        if bound != held[0] and (not found or comparable(bound) > comparable(found[-1])):
            found.append(bound)
    return found


def literal(value, kind) -> Column:
    """A bound as a literal of its column's type; dates, and times without a zone, go by their text."""
    if isinstance(kind, T.StructType):
        return F.struct(*(literal(value[f.name], f.dataType).alias(f.name) for f in kind)) if value is not None else F.lit(None).cast(kind)
    if isinstance(kind, T.ArrayType):
        return F.array(*(literal(v, kind.elementType) for v in value)).cast(kind) if value is not None else F.lit(None).cast(kind)
    own = value is None or isinstance(value, (bool, int, float, str, bytes, bytearray, timedelta)) or isinstance(kind, T.TimestampType)
    return F.lit(value if own else str(value)).cast(kind)


def key_literal(value: tuple, kinds: Sequence) -> Column:
    return F.struct(*(literal(v, k).alias(f"k{i}") for i, (v, k) in enumerate(zip(value, kinds, strict=True))))


def search(own: Column, lows: list[Column], first: int, last: int) -> Column:
    """Position of the last bound that is not above own, as nested conditions."""
    if last - first <= 1:
        return F.lit(first)
    middle = (first + last) // 2
    return F.when(own < lows[middle], search(own, lows, first, middle)).otherwise(search(own, lows, middle, last))


def range_summaries(groups: DataFrame, lhs: Attrs, sides: Sequence[Attrs], bounds: Sequence[tuple] = ()) -> DataFrame:
    """A row for each range of keys: its ends and, for each side, counts and prefix lengths over its groups."""
    kinds = [f.dataType for f in groups.schema["_k"].dataType]
    ranged = groups.withColumn("_range", search(F.col("_k"), [F.lit(None), *(key_literal(b, kinds) for b in bounds)], 0, len(bounds) + 1))
    order = Window.partitionBy("_range").orderBy("_k")
    carried = ranged.withColumn("_new0", F.lag("_new").over(order))
    for i in range(len(sides)):
        carried = carried.withColumn(f"_before{i}", F.lag(f"_hi{i}").over(order))
    out = [F.min("_k").alias("first_key"), F.min_by("_new", "_k").alias("first_new"), F.max_by("_new", "_k").alias("last_new")]
    for i, side in enumerate(sides):
        lo, hi, before, n = F.col(f"_lo{i}"), F.col(f"_hi{i}"), F.col(f"_before{i}"), len(side)
        split = ~lo.eqNullSafe(hi) & F.col("_new")
        swap = F.coalesce(before > lo, F.lit(False)) & (F.col("_new") | F.col("_new0"))
        out += [
            F.min_by(lo, "_k").alias(f"first{i}"), F.max_by(hi, "_k").alias(f"last{i}"), F.count_if(split).alias(f"n_split{i}"), F.count_if(swap).alias(f"n_swap{i}"),
            F.coalesce(F.min(F.when(split, common_prefix(lo, hi, n))), F.lit(n)).alias(f"split_free{i}"),
            F.coalesce(F.min(F.when(swap, common_prefix(before, lo, n))), F.lit(n)).alias(f"swap_free{i}"),
        ]
    return carried.groupBy("_range").agg(*out)


def bounds_sample(rows: DataFrame) -> list[Row]:
    """At most SAMPLE_ROWS rows drawn evenly: one pass, and no task gives the driver more than that many."""
    return rows.orderBy(F.rand(7)).limit(SAMPLE_ROWS).collect()


def judge_side(rows: DataFrame, lhs: Attrs, ods: Sequence[OrderDep], marked: str | None, sample: Sequence[Row]) -> list[Verdict]:
    """Verdicts on dependencies of one left side. sample: rows by which the ranges are cut; any will do for the verdicts."""
    sides = [od.rhs for od in ods]
    used = list(dict.fromkeys([*lhs, *(a for s in sides for a in s), *([marked] if marked else [])]))
    groups = key_groups(rows.select(*(f"`{a}`" for a in used)), lhs, sides, marked)
    ranges = min(MOST_RANGES, int(rows.sparkSession.conf.get("spark.sql.shuffle.partitions")))
    ends = sorted(range_summaries(groups, lhs, sides, key_bounds(sample, lhs, ranges)).collect(), key=lambda r: comparable(tuple(r["first_key"])))
    out = []
    for i, od in enumerate(ods):
        splits, swaps = sum(r[f"n_split{i}"] for r in ends), sum(r[f"n_swap{i}"] for r in ends)
        split_free = min([len(od.rhs), *(r[f"split_free{i}"] for r in ends)])
        swap_free = min([len(od.rhs), *(r[f"swap_free{i}"] for r in ends)])
        for a, b in zip(ends, ends[1:], strict=False):
            left, right = [comparable(x) for x in a[f"last{i}"]], [comparable(x) for x in b[f"first{i}"]]
            if left > right and (a["last_new"] or b["first_new"]):
                swaps += 1
                swap_free = min(swap_free, _agreeing(tuple(left), tuple(right)))
        out.append(Verdict(od, split_free, swap_free, splits, swaps))
    return out


def judge(rows: DataFrame, ods: Iterable[OrderDep], marked: str | None = None, sample: Sequence[Row] | None = None) -> dict[OrderDep, Verdict]:
    """Verdicts on rows that are already normalised. With a boolean column `marked`, only what involves a marked row counts."""
    grouped = by_lhs(ods)
    if not grouped:
        return {}
    if sample is None:
        used = sorted({a for x in grouped for a in x})
        sample = bounds_sample(rows.select(*(f"`{a}`" for a in used)))
    with ThreadPoolExecutor(PARALLEL_JOBS) as pool:
        found = pool.map(lambda item: judge_side(rows, item[0], item[1], marked, sample), grouped.items())
        return {v.od: v for verdicts in found for v in verdicts}


def validate_full(df: DataFrame, ods: Iterable[OrderDep], nulls: str = "drop") -> dict[OrderDep, Verdict]:
    """Verdict of each dependency on all rows of df."""
    ods = list(ods)
    attrs = sorted({a for od in ods for a in (*od.lhs, *od.rhs)})
    return judge(normalised(df, attrs, nulls), ods) if ods else {}


VERDICT_SCHEMA = "od_id string, is_valid boolean, split_free_len int, swap_free_len int, n_split_groups long, n_swap_pairs long"


def verdict_rows(df: DataFrame, found: Iterable[Verdict]) -> DataFrame:
    """Verdicts as a DataFrame; an invalid right side's prefix lengths end at the first break."""
    rows = [(v.od.od_id, v.is_valid, v.split_free, v.swap_free, v.n_split_groups, v.n_swap_pairs) for v in sorted(found, key=lambda v: v.od)]
    return df.sparkSession.createDataFrame(rows, VERDICT_SCHEMA)


def split_groups(df: DataFrame, od: OrderDep) -> DataFrame:
    """Keys of the left side whose rows differ on the right side, with the number of rows."""
    rows = normalised(df, [*od.lhs, *od.rhs])
    grouped = rows.groupBy(*od.lhs).agg(F.min(key(od.rhs)).alias("_lo"), F.max(key(od.rhs)).alias("_hi"), F.count(F.lit(1)).alias("n_rows"))
    return grouped.where(~F.col("_lo").eqNullSafe(F.col("_hi"))).select(*od.lhs, "n_rows")


def violations(df: DataFrame, od: OrderDep, row_id: str, kind: str, limit: int | None = 100) -> DataFrame:
    """Witness pairs (od_id, kind, left_rid, right_rid): of a split the least and greatest row of a group, of a swap the
    greatest row of a group and the least of the next. The first `limit` in key order (None: all); ids break ties."""
    rows = normalised(df, [*od.lhs, *od.rhs, row_id])
    side = F.struct(key(od.rhs).alias("y"), F.col(row_id).alias("r"))
    grouped = rows.groupBy(*od.lhs).agg(F.min(side).alias("_lo"), F.max(side).alias("_hi")).withColumn("_k", key(od.lhs))
    if kind == "split":
        found = grouped.where(~F.col("_lo.y").eqNullSafe(F.col("_hi.y"))).select("_k", F.col("_lo.r").alias("left_rid"), F.col("_hi.r").alias("right_rid"))
    elif kind == "swap":
        found = with_previous(grouped.select("_k", "_lo", "_hi"), ["_hi"]).where(F.col("_before._hi.y") > F.col("_lo.y")).select("_k", F.col("_before._hi.r").alias("left_rid"), F.col("_lo.r").alias("right_rid"))
    else:
        raise ValueError("kind is 'split' or 'swap'")
    ordered = found.orderBy("_k")
    return (ordered if limit is None else ordered.limit(limit)).select(F.lit(od.od_id).alias("od_id"), F.lit(kind).alias("kind"), "left_rid", "right_rid")


def with_previous(groups: DataFrame, carry: Sequence[str], order: str = "_k") -> DataFrame:
    """groups with the carried columns of the previous group in key order as struct _before; no task sorts all groups.

    Range numbers are fixed by a checkpoint; the last group of each range (one row a range) is handed to the next.
    """
    from lexdep.functions.durable import cut

    ranged = cut(groups.repartitionByRange(F.col(order)).withColumn("_range", F.spark_partition_id()))
    packed = F.struct(*(F.col(c) for c in carry))
    ends = ranged.groupBy("_range").agg(F.max_by(packed, order).alias("_end")).orderBy("_range")
    numbered = Window.orderBy("_range")  # one row a range
    handed = ends.select("_range", F.lag("_end").over(numbered).alias("_handed"))
    inside = Window.partitionBy("_range").orderBy(order)
    return ranged.join(F.broadcast(handed), "_range").withColumn("_before", F.coalesce(F.lag(packed).over(inside), F.when(F.row_number().over(inside) == 1, F.col("_handed")))).drop("_handed", "_range")


def fd_holds(df: DataFrame, lhs: Attrs, rhs: Attrs) -> bool:
    """Whether equal left sides imply equal right sides: the set semantics inside every order dependency."""
    return split_groups(df, OrderDep(lhs, rhs)).limit(1).count() == 0


def order_equivalent(df: DataFrame, a: str, b: str) -> bool:
    """Whether a and b order each other."""
    return all(v.is_valid for v in validate_full(df, [OrderDep((a,), (b,)), OrderDep((b,), (a,))]).values())


def constant_attrs(df: DataFrame, attrs: Sequence[str]) -> list[str]:
    """Attributes with at most one value."""
    row = normalised(df, attrs).agg(*(F.min(a).eqNullSafe(F.max(a)).alias(a) for a in attrs)).first()
    return [a for a in attrs if row[a]]


def pairs_in_violation(df: DataFrame, od: OrderDep) -> DataFrame:
    """The definition's pairs, counted on tables of any size: number of ordered pairs that split, and that swap."""
    from lexdep.operators.inversions import inverted_pairs

    rows = normalised(df, [*od.lhs, *od.rhs])
    points = rows.groupBy(key(od.lhs).alias("x"), key(od.rhs).alias("y")).agg(F.count(F.lit(1)).alias("n"))
    square = lambda n: F.col(n).cast("decimal(18,0)") * F.col(n).cast("decimal(18,0)")
    equal = points.groupBy("x").agg(F.sum("n").alias("s"), F.sum(square("n")).alias("same"))
    splits = equal.agg(F.sum(square("s") - F.col("same")).alias("twice")).first()["twice"] or 0
    return df.sparkSession.createDataFrame([(od.od_id, int(splits) // 2, inverted_pairs(points))], "od_id string, n_split long, n_swap long")
