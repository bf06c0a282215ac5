"""Verdicts on a bounded number of rows in numpy: conflict sets, samples for refutation, gathered local data.

A table of at most GATHER_ROWS rows is worth more as ranks in every Python worker than as a DataFrame: it is gathered
once, broadcast, and the dependencies (their number is factorial in the attributes) are dealt to the tasks. Larger tables
stay DataFrames, where the rows are dealt to the tasks, a dependency after the other; results are the same.
"""

from __future__ import annotations

from collections.abc import Callable, Iterable, Sequence
from itertools import permutations

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import types as T

from lexdep.functions.shipping import ship
from lexdep.model import Attrs, OrderDep, Verdict, by_lhs
from lexdep.operators.verdicts import comparable

#: Bounds of a gathered table: rows, and cells.
GATHER_ROWS, GATHER_CELLS = 2_000_000, 20_000_000
#: Rows times left sides up to which the driver judges by itself.
DRIVER_WORK = 400_000
_WIDEST = 1 << 62
_CODABLE = (T.NumericType, T.StringType, T.BinaryType, T.DateType, T.TimestampType, T.TimestampNTZType, T.BooleanType)


class CodedTable:
    """Rows as ranks, a column an attribute; new marks rows, if only what involves a marked row counts; old tells which rows
    stand for an unmarked one too."""

    def __init__(self, codes: dict[str, np.ndarray], new: np.ndarray | None = None, old: np.ndarray | None = None):
        self.codes, self.new, self.old = codes, new, old
        self.attrs = tuple(codes)
        self.n = len(next(iter(codes.values()), ()))
        self.sizes = {a: int(c.max()) + 1 if len(c) else 1 for a, c in codes.items()}
        self._sorted: tuple[Attrs, tuple] | None = None

    def __getstate__(self):
        return {**self.__dict__, "_sorted": None}

    def keys(self, items: Attrs) -> list[np.ndarray]:
        """For every prefix of the list one number a row that compares as the prefix does."""
        key, size, out = np.zeros(self.n, np.int64), 1, []
        for a in items:
            if size * self.sizes[a] > _WIDEST:
                key = np.unique(key, return_inverse=True)[1]
                size = int(key.max(initial=0)) + 1
            key, size = key * self.sizes[a] + self.codes[a], size * self.sizes[a]
            out.append(key)
        return out

    def _groups(self, lhs: Attrs) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Order of the rows by lhs, where its groups start, and whether each has a marked row."""
        if self._sorted is None or self._sorted[0] != lhs:
            key = self.keys(lhs)[-1]
            order = np.argsort(key)
            key = key[order]
            starts = np.flatnonzero(np.concatenate(([True], key[1:] != key[:-1])))
            new = np.ones(len(starts), bool) if self.new is None else np.logical_or.reduceat(self.new[order], starts)
            self._sorted = lhs, (order, starts, new)
        return self._sorted[1]

    def verdict(self, od: OrderDep) -> Verdict:
        n = len(od.rhs)
        if not self.n:
            return Verdict(od, n, n)
        order, starts, new = self._groups(od.lhs)
        split_free, swap_free, splits, swaps = n, n, 0, 0
        for k, key in reversed(list(enumerate(self.keys(od.rhs)))):
            key = key[order]
            lo, hi = np.minimum.reduceat(key, starts), np.maximum.reduceat(key, starts)
            split, swap = int(((lo != hi) & new).sum()), int(((hi[:-1] > lo[1:]) & (new[:-1] | new[1:])).sum())
            if k == n - 1:
                splits, swaps = split, swap
            split_free, swap_free = k if split else split_free, k if swap else swap_free
            if not split and not swap:
                break  # nor has any shorter side
        return Verdict(od, split_free, swap_free, splits, swaps)

    def judge(self, ods: Iterable[OrderDep]) -> dict[OrderDep, Verdict]:
        return {od: self.verdict(od) for own in by_lhs(ods).values() for od in own}

    def unmarked(self) -> CodedTable:
        """The table without its marked rows."""
        return self if self.old is None else CodedTable({a: c[self.old] for a, c in self.codes.items()})

    def conflicts(self, lhs: Attrs, rhs: Attrs) -> CodedTable:
        """The rows of the groups of lhs that differ on rhs; marks are left out."""
        if not self.n:
            return self
        order, starts, _ = self._groups(lhs)
        key = self.keys(rhs)[-1][order]
        differ = np.minimum.reduceat(key, starts) != np.maximum.reduceat(key, starts)
        rows = order[np.repeat(differ, np.diff(np.concatenate((starts, [self.n]))))]
        return CodedTable({a: c[rows] for a, c in self.codes.items()})


class SmallTable(CodedTable):
    """A coded table of driver-side rows with values of any orderable type."""

    def __init__(self, rows: Sequence[Sequence], attrs: Sequence[str]):
        codes = {}
        for j, a in enumerate(attrs):
            values = [comparable(r[j]) for r in rows]
            rank = {v: i for i, v in enumerate(sorted(set(values)))}
            codes[a] = np.fromiter((rank[v] for v in values), np.int64, len(rows))
        super().__init__(codes)


def _ranks(column: pa.ChunkedArray) -> np.ndarray:
    """Dense ranks: nulls first, NaN last, else by value (strings by their bytes)."""
    column = column.combine_chunks()
    known = pc.is_valid(column).to_numpy(zero_copy_only=False)
    out = np.zeros(len(column), np.int64)
    values = column.filter(pa.array(known))
    if pa.types.is_boolean(column.type):
        values = values.cast(pa.int8())
    if pa.types.is_floating(values.type):
        values = np.unique(values.to_numpy(zero_copy_only=False), return_inverse=True)[1]
    else:
        values = pc.rank(values, sort_keys="ascending", tiebreaker="dense").to_numpy().astype(np.int64)
    out[known] = values - (values.min() if len(values) else 0) + int(not known.all())
    return out


def codable(rows: DataFrame, attrs: Sequence[str]) -> bool:
    return all(isinstance(rows.schema[a].dataType, _CODABLE) for a in attrs)


def gather(rows: DataFrame, attrs: Sequence[str], marked: str | None = None, count: int | None = None) -> CodedTable | None:
    """The rows as ranks on the driver if they are within the bounds, else None. count: at least the number of rows."""
    if not codable(rows, attrs):
        return None
    count = rows.count() if count is None else count
    if count > GATHER_ROWS or count * len(attrs) > GATHER_CELLS:
        return None
    table = rows.select(*(f"`{a}`" for a in attrs), *([marked] if marked else [])).toArrow()
    new = table.column(marked).combine_chunks().to_numpy(zero_copy_only=False).astype(bool) if marked else None
    return distinct_rows(CodedTable({a: _ranks(table.column(a)) for a in attrs}, new))


def distinct_rows(table: CodedTable) -> CodedTable:
    """One representative of equal rows, marked if one of them is: no verdict hangs on their number."""
    if not table.n:
        return table
    key = table.keys(table.attrs)[-1]
    order = np.argsort(key)
    starts = np.flatnonzero(np.concatenate(([True], key[order][1:] != key[order][:-1])))
    codes = {a: c[order[starts]] for a, c in table.codes.items()}
    if table.new is None:
        return CodedTable(codes)
    return CodedTable(codes, np.logical_or.reduceat(table.new[order], starts), np.logical_or.reduceat(~table.new[order], starts))


def dealt(spark: SparkSession, shared, items: Sequence, work: Callable, weight: int) -> list:
    """work(shared, item) of every item, in order: on the driver if weight is small, else in tasks with shared broadcast."""
    if weight <= DRIVER_WORK or len(items) < 2:
        return [work(shared, item) for item in items]
    ship(spark)
    held = spark.sparkContext.broadcast((shared, list(items)))

    def run(batches):
        import pickle

        table, own = held.value
        for batch in batches:
            for i in batch.column(0).to_pylist():
                yield pa.RecordBatch.from_arrays([pa.array([i]), pa.array([pickle.dumps(work(table, own[i]))], pa.binary())], ["i", "found"])

    import pickle

    parts = min(len(items), 4 * spark.sparkContext.defaultParallelism)
    rows = spark.range(0, len(items), 1, parts).mapInArrow(run, "i long, found binary").collect()
    held.unpersist()
    return [pickle.loads(r["found"]) for r in sorted(rows, key=lambda r: r["i"])]


def judge_coded(spark: SparkSession, table: CodedTable, ods: Iterable[OrderDep]) -> dict[OrderDep, Verdict]:
    """Verdicts on a coded table, left sides dealt to tasks."""
    sides = list(by_lhs(ods).values())
    found = dealt(spark, table, sides, lambda t, own: [t.verdict(od) for od in own], table.n * sum(map(len, sides)))
    return {v.od: v for verdicts in found for v in verdicts}


def all_lists(attrs: Sequence[str], longest: int | None = None) -> list[Attrs]:
    """Non-empty repeat-free lists."""
    return [p for n in range(1, (longest or len(attrs)) + 1) for p in permutations(attrs, n)]


def enumerate_minimal(table: CodedTable, reading: str = "list_minimal") -> set[OrderDep]:
    """All valid and minimal dependencies by enumeration: the truth for small tables."""
    lists = all_lists(table.attrs)
    valid = {(x, y) for x in lists for y in lists if not set(x) & set(y) and table.verdict(OrderDep(x, y)).is_valid}
    return {OrderDep(x, y) for x, y in valid if _minimal(x, y, valid, lists, reading)}


def _minimal(x: Attrs, y: Attrs, valid: set, lists: list[Attrs], reading: str) -> bool:
    from lexdep.model import ordered_pairs

    plain = lambda items: not any(pair in valid for pair in ordered_pairs(items))
    if not plain(x) or not plain(y):
        return False
    for n in range(1, len(x) + 1):
        for z in lists:
            longer = z[: len(y)] == y and (n < len(x) or len(z) > len(y))
            if longer and (x[:n], z) in valid and (reading == "strict" or plain(z)):
                return False
    return True
