"""List functions for SQL users; the engine itself uses expressions or the driver."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Column
from pyspark.sql import functions as F
from pyspark.sql import types as T

from lexdep.model import OrderDep
from lexdep.operators.enrich import enrich_list


@F.udtf(returnType=T.StructType().add("variant", T.ArrayType(T.StringType())))
class EnrichedLists:
    """Rows of the enrichment of a list by one dependency."""

    def eval(self, items: list, lhs: list, rhs: list):
        for found in sorted(enrich_list(tuple(items), OrderDep(tuple(lhs), tuple(rhs)))):
            yield (list(found),)


@F.pandas_udf(T.IntegerType())
def lcp_min(a: pd.Series, b: pd.Series) -> int:
    """Least common-prefix length over pairs of arrays, as a grouped aggregate; lcp() is the expression form."""
    agree = lambda x, y: next((i for i, (u, v) in enumerate(zip(x, y)) if u != v), min(len(x), len(y)))  # noqa: B905, E731
    return int(np.min([agree(x, y) for x, y in zip(a, b)])) if len(a) else 0  # noqa: B905


def lcp(a: Column, b: Column) -> Column:
    """Common-prefix length of two arrays."""
    same = F.zip_with(a, b, lambda x, y: F.coalesce(x == y, F.lit(False)))
    first = F.array_position(same, F.lit(False))
    return F.when(first == 0, F.least(F.size(a), F.size(b))).otherwise(first - 1).cast("int")


def is_prefix(part: Column, whole: Column) -> Column:
    return F.slice(whole, F.lit(1), F.size(part)) == part


def contains_list(whole: Column, part: Column) -> Column:
    """Whether part stands contiguously in whole."""
    starts = F.sequence(F.lit(1), F.greatest(F.lit(1), F.size(whole)))
    return F.exists(starts, lambda i: F.slice(whole, i, F.size(part)) == part)
