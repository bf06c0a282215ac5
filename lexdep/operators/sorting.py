"""Sorting by fewer keys where dependencies make keys redundant."""

from __future__ import annotations

from collections.abc import Iterable, Sequence

from pyspark.sql import DataFrame

from lexdep.model import Attrs, OrderDep
from lexdep.operators.prune import Known


def reduced_keys(keys: Sequence[str], sigma: Iterable[OrderDep]) -> Attrs:
    """keys without those whose order earlier keys already fix."""
    known, out = Known(sigma), ()
    for k in keys:
        if k not in out and known.plain((*out, k)):
            out = (*out, k)
    return out


def order_by_reduce(df: DataFrame, keys: Sequence[str], sigma: Iterable[OrderDep]) -> DataFrame:
    """df in the order of keys, sorted by the reduced list."""
    return df.orderBy(*reduced_keys(keys, sigma))
