"""The engine's tables for SQL users: temporary views of a session, its last change and the violations of what broke."""

from __future__ import annotations

from collections.abc import Iterable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from lexdep.model import OrderDep
from lexdep.operators import maintain, verdicts


def violation_rows(df: DataFrame, ods: Iterable[OrderDep], row_id: str, limit: int | None = 100) -> DataFrame:
    """Witness pairs, splits and swaps, of each dependency; at most `limit` of a kind (None: all)."""
    parts = [verdicts.violations(df, od, row_id, kind, limit).withColumns({c: F.col(c).cast("string") for c in ("left_rid", "right_rid")}) for od in ods for kind in ("split", "swap")]
    if not parts:
        return df.sparkSession.createDataFrame([], "od_id string, kind string, left_rid string, right_rid string")
    whole = parts[0]
    for part in parts[1:]:
        whole = whole.unionByName(part)
    return whole


def register(sess: maintain.Session, changes: Iterable[maintain.Change] = (), delta: DataFrame | None = None, row_id: str | None = None, prefix: str = "lexdep_") -> list[str]:
    """Creates the views {prefix}sigma, _delta_sigma and _metrics and, where the inserts and a row id are named, _violations
    of the dependencies that they broke; returns their names."""
    changes = list(changes)
    views = {"sigma": maintain.sigma_frame(sess), "delta_sigma": maintain.delta_sigma(sess, changes), "metrics": sess.metrics.frame(sess.base.sparkSession)}
    if delta is not None and row_id:
        broken = [c.od for c in changes if c.sign == "-" and c.reason in ("split", "swap", "both")]
        columns = list(dict.fromkeys([*sess.attrs, row_id]))
        views["violations"] = violation_rows(sess.base.select(*columns).unionByName(delta.select(*columns)), broken, row_id)
    for name, df in views.items():
        df.createOrReplaceTempView(prefix + name)
    return [prefix + name for name in views]
