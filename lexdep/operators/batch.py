"""Batch discovery of all valid and minimal dependencies, level by level: the comparator of incremental maintenance.

Level n holds pairs of lists with n attributes in all, each reached from one pair of the level before. A bounded sample
refutes what it can; what survives is judged in one batch on all rows.
"""

from __future__ import annotations

import time
from collections.abc import Callable, Sequence
from dataclasses import dataclass, field
from functools import lru_cache

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from lexdep.functions.ordering import normalised
from lexdep.model import Attrs, OrderDep, Verdict, prefixes
from lexdep.operators.small import CodedTable, SmallTable, gather, judge_coded
from lexdep.operators.verdicts import judge

#: Rows of the sample that may refute a candidate; it never accepts one.
SAMPLE_ROWS = 5_000


@dataclass
class Discovery:
    minimal: set[OrderDep] = field(default_factory=set)
    valid: set[OrderDep] = field(default_factory=set)
    judged: int = 0
    refuted_on_sample: int = 0
    finished: bool = True


def even_sample(rows: DataFrame, n: int) -> list:
    """n rows drawn evenly, whatever the table's order."""
    return rows.orderBy(F.rand(7)).limit(n).collect()


def discover_batch(df: DataFrame, attrs: Sequence[str], max_lhs: int | None = None, max_rhs: int | None = None, minimality: str = "list_minimal", sample_rows: int = SAMPLE_ROWS, nulls: str = "drop", gathered: bool = True, seconds: float | None = None) -> Discovery:
    """All valid and minimal dependencies over attrs, with sides of at most the given lengths.

    gathered: judge tables within the bounds of `gather` as ranks, dependencies dealt to tasks; else rows are dealt.
    seconds: give up after that time, `finished` false and nothing found.
    """
    attrs = list(attrs)
    rows = normalised(df, attrs, nulls).persist()
    try:
        few = even_sample(rows, sample_rows) if sample_rows else []
        whole = gather(rows, attrs) if gathered else None
        ask = (lambda ods: judge(rows, ods)) if whole is None else (lambda ods: judge_coded(df.sparkSession, whole, ods))
        stop = time.monotonic() + seconds if seconds else None
        return _search(attrs, max_lhs or len(attrs) - 1, max_rhs or len(attrs) - 1, minimality, SmallTable(few, attrs), ask, stop)
    finally:
        rows.unpersist()


def discover_small(table: CodedTable, minimality: str = "list_minimal") -> Discovery:
    n = len(table.attrs)
    return _search(list(table.attrs), n - 1, n - 1, minimality, table, table.judge, None)


def _search(attrs: list[str], max_lhs: int, max_rhs: int, minimality: str, sample: CodedTable, ask: Callable[[list[OrderDep]], dict[OrderDep, Verdict]], stop: float | None) -> Discovery:
    """Every pair of lists is reached from one shorter pair: a valid one by a longer right side, one with splits only by a
    longer left side; one that swaps has no valid longer pair. Lists that a shorter dependency makes redundant are left out."""
    out = Discovery()
    valid: set[tuple[Attrs, Attrs]] = set()
    holds = lambda u, w: any((part, w) in valid for part in prefixes(u))

    @lru_cache(None)
    def plain(items: Attrs) -> bool:
        """Asked only once all pairs inside the list are judged; pairs that leave an end out are inside a shorter list."""
        n = len(items)
        if n < 2:
            return True
        return plain(items[1:]) and plain(items[:-1]) and not any(holds(items[:j], items[k:]) for j in range(1, n) for k in range(j, n))

    front = [((a,), (b,)) for a in attrs for b in attrs if a != b]
    while front:
        survivors, longer = [], []

        def place(v: Verdict) -> None:
            x, y = v.od.lhs, v.od.rhs
            if v.is_valid:
                valid.add((x, y))
                longer.extend((x, (*y, a)) for a in attrs if a not in x and a not in y and len(y) < max_rhs)
            elif v.swap_free >= len(y):
                longer.extend(((*x, a), y) for a in attrs if a not in x and a not in y and len(x) < max_lhs)

        for x, y in front:
            if stop and time.monotonic() > stop:
                return Discovery(judged=out.judged, refuted_on_sample=out.refuted_on_sample, finished=False)
            v = sample.verdict(OrderDep(x, y))
            if v.swap_free < len(y):
                out.refuted_on_sample += 1
            elif v.is_valid:
                survivors.append(v.od)
            else:
                # a split of the sample is one of the table, but whether the table swaps decides how to go on
                survivors.append(v.od) if sample.n == 0 else longer.extend(((*x, a), y) for a in attrs if a not in x and a not in y and len(x) < max_lhs)
                out.refuted_on_sample += sample.n > 0
        out.judged += len(survivors)
        for at in range(0, len(survivors), 2_000):
            if stop and time.monotonic() > stop:
                return Discovery(judged=out.judged, refuted_on_sample=out.refuted_on_sample, finished=False)
            for v in ask(survivors[at : at + 2_000]).values():
                place(v)
        front = [(x, y) for x, y in longer if plain(x) and plain(y)]
    longer_side = {(x, part) for x, y in valid for part in prefixes(y)[:-1]}
    for x, y in valid:
        if (x, y) in longer_side or any((z, y) in valid for z in prefixes(x)[:-1]):
            continue
        if minimality == "strict" and any(not plain((*y, a)) for a in attrs if a not in x and a not in y):
            continue
        out.minimal.add(OrderDep(x, y))
    out.valid = {OrderDep(x, y) for x, y in valid}
    return out


def rediscover(base: DataFrame, delta: DataFrame, attrs: Sequence[str], **options) -> Discovery:
    """Discovery from scratch on base and inserts: the timed baseline."""
    return discover_batch(base.select(*attrs).unionByName(delta.select(*attrs)), attrs, **options)
