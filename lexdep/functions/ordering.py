"""Lexicographic order of attribute lists as column expressions."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

_UNORDERED = (T.MapType, T.VariantType, T.CalendarIntervalType)


def key(attrs: Sequence[str]) -> Column:
    """A struct that compares as the list does; Spark orders structs field by field, nulls first."""
    return F.struct(*(F.col(f"`{a}`").alias(f"k{i}") for i, a in enumerate(attrs)))


def lt(a: str, b: str, attrs: Sequence[str]) -> Column:
    """Row a before row b on the list; a and b are struct columns with the attributes as fields."""
    return _fields(a, attrs) < _fields(b, attrs)


def eq(a: str, b: str, attrs: Sequence[str]) -> Column:
    return _fields(a, attrs).eqNullSafe(_fields(b, attrs))


def le(a: str, b: str, attrs: Sequence[str]) -> Column:
    return lt(a, b, attrs) | eq(a, b, attrs)


def _fields(row: str, attrs: Sequence[str]) -> Column:
    return F.struct(*(F.col(f"{row}.`{x}`").alias(f"k{i}") for i, x in enumerate(attrs)))


def common_prefix(a: Column, b: Column, n: int) -> Column:
    """Number of leading fields k0.. in which two key structs agree."""
    out = F.lit(n)
    for i in reversed(range(n)):
        out = F.when(~a[f"k{i}"].eqNullSafe(b[f"k{i}"]), F.lit(i)).otherwise(out)
    return out


def check_orderable(df: DataFrame, attrs: Sequence[str]) -> None:
    """Raises for attributes that are missing or have no order."""
    for a in attrs:
        if a not in df.columns:
            raise ValueError(f"no attribute {a}")
        kind = df.schema[a].dataType
        if isinstance(kind, _UNORDERED):
            raise TypeError(f"{a} has no order: {kind.simpleString()}")
        if isinstance(kind, T.StringType) and getattr(kind, "collationId", 0):
            raise TypeError(f"{a} has a collation; only binary order is supported")


def normalised(df: DataFrame, attrs: Sequence[str], nulls: str = "drop") -> DataFrame:
    """The attributes only, -0.0 as 0.0, rows with a null dropped (nulls='drop') or kept, smallest (nulls='first')."""
    check_orderable(df, attrs)
    zero = lambda a: F.when(F.col(f"`{a}`") == 0, F.lit(0).cast(df.schema[a].dataType)).otherwise(F.col(f"`{a}`"))
    out = df.select(*(zero(a).alias(a) if isinstance(df.schema[a].dataType, (T.DoubleType, T.FloatType)) else F.col(f"`{a}`") for a in dict.fromkeys(attrs)))
    if nulls == "drop":
        return out.dropna()
    if nulls != "first":
        raise ValueError("nulls is 'drop' or 'first'")
    return out
