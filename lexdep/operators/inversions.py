"""Counting pairs that stand in opposite orders, without forming them.

Distinct points are laid out in ranges of (x, y) and in ranges of (y, x). Two points lie in different ranges of both, then
the table of points by range and range counts them; or in one range of x, or in one of y, then a task counts them there.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from lexdep.functions.durable import cut
from lexdep.functions.shipping import ship

#: Points of a range, and most ranges; the driver holds a cell for each pair of ranges.
RANGE_POINTS, MOST_RANGES = 20_000, 512
#: monotonically_increasing_id() has the number of the partition above these bits.
_PLACE_BITS = 33


def _safe(n: np.ndarray) -> np.ndarray:
    """Weights of a kind in which no sum of products overflows."""
    return n if int(n.sum()) < 1 << 31 else n.astype(object)


def weighted_inversions(rank: np.ndarray, n: np.ndarray) -> int:
    """Sum of n[p] * n[q] over p < q with rank[p] > rank[q], by the highest bit in which the ranks differ."""
    total, n = 0, _safe(n)
    for b in reversed(range(int(rank.max(initial=0)).bit_length())):
        order = np.argsort(rank >> (b + 1), kind="stable")
        rank, n = rank[order], n[order]
        one = ((rank >> b) & 1).astype(bool)
        ones = np.cumsum(np.where(one, n, 0))
        group = rank >> (b + 1)
        starts = np.flatnonzero(np.concatenate(([True], group[1:] != group[:-1])))
        before = np.concatenate((np.zeros(1, ones.dtype), ones))[starts]
        inside = ones - np.repeat(before, np.diff(np.concatenate((starts, [len(group)]))))
        total += int((n * inside)[~one].sum())
    return total


def _ranked(order: np.ndarray, by: np.ndarray, n: np.ndarray) -> int:
    """Inversions of `by`, whose values differ, in the given order."""
    rank = np.empty(len(by), np.int64)
    rank[np.argsort(by)] = np.arange(len(by))
    return weighted_inversions(rank[order], n[order])


def _columns(table: pa.Table) -> list[np.ndarray]:
    return [table.column(c).to_numpy() for c in ("_i", "_j", "n")]


def _in_x_range(table: pa.Table) -> pa.Table:
    i, j, n = _columns(table)
    return pa.table({"found": [str(_ranked(np.argsort(i), j, n))]})


def _in_y_range(table: pa.Table) -> pa.Table:
    """Pairs of different ranges of x only: inside one, the order is that of y."""
    i, j, n = _columns(table)
    return pa.table({"found": [str(_ranked(np.lexsort((j, i >> _PLACE_BITS)), j, n))]})


def inverted_pairs(points: DataFrame) -> int:
    """Sum of n * n' over pairs of points with x < x' and y > y'. points: distinct (x, y) with their number n."""
    spark = points.sparkSession
    ship(spark)
    points = cut(points)
    parts = max(1, min(MOST_RANGES, -(-points.count() // RANGE_POINTS)))
    placed = lambda df, by, name: cut(df.repartitionByRange(parts, *by).sortWithinPartitions(*by).withColumn(name, F.monotonically_increasing_id()))
    ranked = placed(placed(points, ("x", "y"), "_i"), ("y", "x"), "_j").select("_i", "_j", "n", F.shiftright("_i", _PLACE_BITS).alias("_a"), F.shiftright("_j", _PLACE_BITS).alias("_b"))
    cells = np.zeros((parts, parts), object)
    for r in ranked.groupBy("_a", "_b").agg(F.sum("n").alias("n")).collect():
        cells[r["_a"], r["_b"]] = r["n"]
    total, above = 0, np.zeros(parts, object)
    for row in cells:
        total += int((row[:-1] * np.cumsum(above[::-1])[::-1][1:]).sum())
        above = above + row
    for own, count in (("_a", _in_x_range), ("_b", _in_y_range)):
        total += sum(int(r["found"]) for r in ranked.select("_i", "_j", "n", own).groupBy(own).applyInArrow(count, "found string").collect())
    return total
