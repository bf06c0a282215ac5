"""Streams: maintenance by micro-batches, and monitors of order violations over event time."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from lexdep.functions.durable import cut
from lexdep.functions.shipping import ship
from lexdep.operators.maintain import Session, apply_delta, maintain_ods
from lexdep.streaming.store import SessionStore


def maintain_stream(source: DataFrame, sess: Session, checkpoint: str, store: SessionStore | None = None, **options):
    """Starts a query that maintains the session's dependencies by each micro-batch of inserts.

    With a store the state survives a restart: each batch continues from the store's latest version and ends in one change
    of its manifest, and a batch that comes again changes nothing. Without one the session itself is changed; it lives as
    long as the driver.
    """
    def on_batch(batch: DataFrame, batch_id: int) -> None:
        if batch.isEmpty():
            return
        own = store.load() if store else sess
        if batch_id in own.seen_batches or (store and batch_id <= max(own.seen_batches)):
            return
        kept = cut(batch)  # the base goes on reading it
        changes = maintain_ods(own, kept, **options)
        if store:
            store.apply(own, changes, kept, batch_id)
        else:
            apply_delta(own, changes, kept, batch_id)

    return source.writeStream.foreachBatch(on_batch).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def window_violations(rows: DataFrame, ts: str, flag: str, width: str, slide: str | None = None, delay: str | None = None) -> DataFrame:
    """Rows and flagged rows of each tumbling or sliding window; on a stream `delay` is the watermark."""
    rows = rows.withWatermark(ts, delay) if delay else rows
    window = F.window(ts, width, slide) if slide else F.window(ts, width)
    return rows.groupBy(window.alias("w")).agg(F.count(F.lit(1)).alias("n_rows"), F.count_if(F.col(flag)).alias("n_flagged")).select(F.col("w.start").alias("start"), F.col("w.end").alias("stop"), "n_rows", "n_flagged")


def session_activity(rows: DataFrame, ts: str, key: str, gap: str, delay: str | None = None) -> DataFrame:
    """Sessions of a key's rows: runs without a gap."""
    rows = rows.withWatermark(ts, delay) if delay else rows
    return rows.groupBy(key, F.session_window(ts, gap).alias("w")).agg(F.count(F.lit(1)).alias("n_rows")).select(key, F.col("w.start").alias("start"), F.col("w.end").alias("stop"), "n_rows")


def late_split(rows: DataFrame, ts: str, watermark) -> tuple[DataFrame, DataFrame]:
    """Rows at or after an event time, and those before it."""
    late = F.col(ts) < F.lit(watermark)
    return rows.where(~late), rows.where(late)


MONITOR_SCHEMA = "key string, x double, y double, swapped boolean"


def _monitor(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
    x0, y0 = state.get if state.exists else (float("-inf"), float("-inf"))
    for frame in frames:
        out = []
        for x, y in zip(frame["x"], frame["y"], strict=True):
            out.append((str(key[0]), x, y, bool((x > x0 and y < y0) or (x < x0 and y > y0))))
            x0, y0 = x, y
        yield pd.DataFrame(out, columns=["key", "x", "y", "swapped"])
    state.update((x0, y0))


def order_monitor(rows: DataFrame, key: str, x: str, y: str) -> DataFrame:
    """On a stream: each row of a key, and whether x and y moved in opposite directions since the key's last row."""
    ship(rows.sparkSession)
    typed = rows.select(F.col(key).cast("string").alias("key"), F.col(x).cast("double").alias("x"), F.col(y).cast("double").alias("y"))
    return typed.groupBy("key").applyInPandasWithState(_monitor, MONITOR_SCHEMA, "x double, y double", "append", GroupStateTimeout.NoTimeout)
