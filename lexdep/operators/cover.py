"""Which attribute lists to index: a weighted cover of left sides by prefixes, and its rivals."""

from __future__ import annotations

import math
from collections.abc import Iterable, Mapping, Sequence
from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from lexdep.model import Attrs, OrderDep, prefixes

#: Weight of a prefix whose values are all distinct.
ALPHA = 1e-6


@dataclass(frozen=True)
class CoverEntry:
    prefix: Attrs
    weight: float
    price: float
    is_tight: bool


def distinct_counts(df: DataFrame, attrs: Sequence[str], mode: str = "hll", fraction: float = 0.1, seed: int = 7, rsd: float = 0.02) -> tuple[int, dict[str, int]]:
    """Rows and distinct values of each attribute: 'exact', 'hll' (one mergeable pass) or 'sample'."""
    rows = df.sample(fraction, seed) if mode == "sample" else df
    count = (lambda a: F.approx_count_distinct(a, rsd)) if mode == "hll" else F.count_distinct
    row = rows.agg(F.count(F.lit(1)).alias("_n"), *(count(F.col(a)).alias(a) for a in attrs)).first()
    return row["_n"], {a: row[a] for a in attrs}


def prefix_weights(ods: Iterable[OrderDep], rows: int, distinct: Mapping[str, int], alpha: float = ALPHA) -> dict[Attrs, float]:
    """Product over a prefix's attributes of the share of rows that repeat a value; alpha where that is 0."""
    found = {p for od in ods for p in prefixes(od.lhs)}
    weigh = lambda p: math.prod(max(0.0, 1 - distinct[a] / max(rows, 1)) for a in p)
    return {p: weigh(p) or alpha for p in sorted(found, key=lambda p: (len(p), p))}


def choose_cover(ods: Iterable[OrderDep], weights: Mapping[Attrs, float]) -> list[CoverEntry]:
    """Prefixes such that every left side has one, within longest-left-side times the least total weight.

    Pricing, a left side after the other (short ones first): if none of its prefixes is used up, its price rises by the
    least slack, which uses up the prefix with that slack (the shorter on a tie).
    """
    price = dict.fromkeys(weights, 0.0)
    tight: set[Attrs] = set()
    for lhs in sorted({od.lhs for od in ods}, key=lambda x: (len(x), x)):
        own = prefixes(lhs)
        if any(p in tight for p in own):
            continue
        slack = min(weights[p] - price[p] for p in own)
        for p in own:
            price[p] += slack
            if math.isclose(price[p], weights[p], rel_tol=1e-12, abs_tol=1e-12):
                tight.add(p)
    return [CoverEntry(p, w, price[p], p in tight) for p, w in weights.items()]


def choose_every_lhs(ods: Iterable[OrderDep]) -> list[Attrs]:
    return sorted({od.lhs for od in ods}, key=lambda x: (len(x), x))


def choose_with_budget(ods: Iterable[OrderDep], weights: Mapping[Attrs, float], budget: int) -> list[Attrs]:
    """The cover and, up to `budget` lists, the left sides whose own list saves the most against their best prefix."""
    ods = list(ods)
    chosen = [e.prefix for e in choose_cover(ods, weights) if e.is_tight]
    served = lambda x: min((weights[p] for p in prefixes(x) if p in chosen), default=math.inf)
    for lhs in sorted(choose_every_lhs(ods), key=lambda x: (-(served(x) - weights[x]), len(x), x)):
        if len(chosen) >= budget:
            break
        if lhs not in chosen:
            chosen.append(lhs)
    return chosen


def best_cover_weight(ods: Iterable[OrderDep], weights: Mapping[Attrs, float]) -> float:
    """The least total weight, by trying all sets: for small inputs."""
    from itertools import combinations

    lhs = {od.lhs for od in ods}
    fits = lambda chosen: all(any(p in chosen for p in prefixes(x)) for x in lhs)
    return min(sum(weights[p] for p in c) for n in range(1, len(weights) + 1) for c in combinations(weights, n) if fits(c))
