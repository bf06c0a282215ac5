"""The experiments: incremental maintenance against discovery from scratch, over base size, insert size, attributes and indexes."""

from __future__ import annotations

import random
import time
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from lexdep.functions.durable import cut, ensure_checkpoint_dir
from lexdep.functions.metrics import Metrics
from lexdep.operators import batch, cover, index, maintain, verdicts
from lexdep.operators.expand import ExpandOptions
from lexdep.plans import projections as P

#: Attributes of each stand-in, in the order in which they are taken for a given number of them.
POOLS = {
    "ship_cal": ("ship_day", "ship_month", "ship_year", "l_quantity", "qty_band", "ship_quarter", "l_returnflag", "ship_month_of_year", "l_linestatus", "l_tax"),
    "star": ("order_day", "order_month", "c_custkey", "c_name", "n_nationkey", "r_regionkey", "r_name", "order_year", "order_month_of_year", "c_mktsegment"),
    "orders_cal": ("order_day", "order_month", "order_quarter", "order_year", "order_month_of_year", "o_totalprice", "price_band", "o_orderstatus"),
    "events": ("event_id", "ts", "event_day", "hour_of_day", "event_hour", "value", "value_band", "event_type"),
}


@dataclass(frozen=True)
class Setting:
    """One run. scale multiplies the row numbers, as for smaller tables."""

    projection: str
    n_base: int
    n_delta: int
    n_attrs: int
    indexes: str = "cover"  # cover, every, budget, none
    share: bool = True
    instance_prune: bool = True
    closure: str = "closed"
    longest: int | None = None  # cap on sides in both arms, if any
    rows_per_bucket: int = 20_000
    tail: bool = False  # inserts are the last rows by the first attribute, not a random choice
    seed: int | None = None  # attributes are a random projection of the pool, not its first ones
    local: bool = True  # false: known dependencies are validated on all of base and inserts


#: The sweeps, with the row numbers of tables of 600 thousand rows.
SWEEPS = {
    "base_ship": [Setting("ship_cal", d, 90_000, 8) for d in (200_000, 300_000, 400_000)],
    "delta_ship": [Setting("ship_cal", 300_000, d, 8) for d in (30_000, 60_000, 90_000, 120_000, 150_000)],
    "attrs_ship": [Setting("ship_cal", 300_000, 90_000, r) for r in (5, 6, 7, 8, 9)],
    "base_star": [Setting("star", d, 90_000, 9) for d in (200_000, 300_000, 400_000)],
    "delta_star": [Setting("star", 300_000, d, 9) for d in (30_000, 60_000, 90_000, 120_000, 150_000)],
    "attrs_star": [Setting("star", 300_000, 90_000, r) for r in (6, 7, 8, 9, 10)],
    "random_ship": [Setting("ship_cal", 300_000, 90_000, 8, seed=i) for i in (1, 2, 3)],
    "random_star": [Setting("star", 300_000, 90_000, 8, seed=i) for i in (1, 2, 3)],
    "locality": [Setting(p, d, 5_000, 5, rows_per_bucket=5_000, tail=True) for p in ("ship_cal", "star") for d in (100_000, 300_000, 500_000)],
    # six attributes: an index for every left side is 13 of them here, hundreds at eight
    "indexes": [Setting("star", 300_000, 90_000, 6, i) for i in ("cover", "every", "budget", "none")],
    "ablations": [Setting("ship_cal", 300_000, 90_000, 8, **o) for o in ({}, {"share": False}, {"instance_prune": False}, {"closure": "paper"}, {"local": False})],
}


def split(spark: SparkSession, sf_dir: str, s: Setting, scale: float = 1.0) -> tuple[DataFrame, DataFrame]:
    """Base and perturbed inserts over the setting's attributes, as tables."""
    pool, key = POOLS[s.projection], P.PROJECTIONS[s.projection].key
    attrs = pool[: s.n_attrs] if s.seed is None else tuple(sorted(random.Random(s.seed).sample(pool, s.n_attrs), key=pool.index))
    rows = P.project(spark, sf_dir, s.projection)
    n_base, n_delta = int(s.n_base * scale), int(s.n_delta * scale)
    numbered = rows.withColumn("_row", F.xxhash64(*rows.columns))
    if s.tail:
        last = F.percentile_approx(attrs[0], 1 - n_delta / max(n_delta, rows.count()), 100_000)
        bound = F.lit(rows.agg(last).first()[0])
        base, delta = P.split_sizes(numbered.where(F.col(attrs[0]) <= bound), "_row", n_base, 0)[0], numbered.where(F.col(attrs[0]) > bound)
    else:
        base, delta = P.split_sizes(numbered, "_row", n_base, n_delta)
    for column, expression in P.PERTURBED[s.projection].items():
        if column in attrs:
            delta = delta.withColumn(column, F.expr(expression).cast(rows.schema[column].dataType))
    assert key in rows.columns
    return cut(base.select(*attrs)), cut(delta.select(*attrs))


def incremental(spark: SparkSession, base: DataFrame, delta: DataFrame, s: Setting, sigma: set) -> tuple[dict, set]:
    """Times and counters of the incremental arm (index building and the first dependencies not timed), and the result."""
    attrs = tuple(base.columns)
    sess = maintain.Session(base, attrs, set(sigma), metrics=Metrics(s.projection))
    if s.indexes != "none" and sigma:
        rows, distinct = cover.distinct_counts(base, attrs)
        weights = cover.prefix_weights(sigma, rows, distinct)
        chosen = cover.choose_every_lhs(sigma) if s.indexes == "every" else [e.prefix for e in cover.choose_cover(sigma, weights) if e.is_tight]
        chosen = cover.choose_with_budget(sigma, weights, len(chosen) + 2) if s.indexes == "budget" else chosen
        sess.indexes = [index.build(base, a, attrs, ensure_checkpoint_dir(spark), s.rows_per_bucket) for a in chosen]
    built = sum(index.size_bytes(spark, i) for i in sess.indexes)
    began = time.perf_counter()
    if not s.local:
        verdicts.validate_full(base.unionByName(delta), sigma)
    changes = maintain.maintain_ods(sess, delta, closure=s.closure, share=s.share, options=ExpandOptions(instance_prune=s.instance_prune, longest_lhs=s.longest))
    maintain.apply_delta(sess, changes, delta)
    seconds = time.perf_counter() - began
    out = {"seconds": round(seconds, 2), "indexes": len(sess.indexes), "index_mb": round(built / 1e6, 1), "buckets_read": sum(i.read["buckets"] for i in sess.indexes), "read_by_index": {",".join(i.attrs): [i.read["buckets"], len(i.buckets)] for i in sess.indexes}, "added": sum(c.sign == "+" for c in changes), "removed": sum(c.sign == "-" for c in changes)}
    return out | {k: round(v, 2) for k, v in sess.metrics.seconds.items()} | dict(sess.metrics.counters), sess.sigma


def compare(spark: SparkSession, sf_dir: str, s: Setting, scale: float = 1.0, plain_batch: bool = False, runs: int = 1, seconds: float = 600.0) -> dict:
    """Both arms on one setting, means of `runs`: seconds, speed-up, and whether the results agree (up to a length cap, if any).

    The batch arm refutes candidates on a sample first and judges the rest on ranks gathered once. plain_batch times
    discovery without either, every candidate on the table, as a comparator that knows neither; it is stopped after
    `seconds`, and then "plain_batch_finished" is false and its time a lower bound.
    """
    base, delta = split(spark, sf_dir, s, scale)
    caps = {"max_lhs": s.longest, "max_rhs": s.longest}
    sigma = batch.discover_batch(base, base.columns, s.longest, s.longest).minimal
    done = [incremental(spark, base, delta, s, sigma) for _ in range(runs)]
    inc, after = done[-1]
    inc = {k: round(sum(d[0][k] for d in done) / runs, 2) if isinstance(v, float) else v for k, v in inc.items()}
    began = time.perf_counter()
    for _ in range(runs):
        truth = batch.rediscover(base, delta, base.columns, **caps)
    full = (time.perf_counter() - began) / runs
    began = time.perf_counter()
    plain = batch.rediscover(base, delta, base.columns, sample_rows=0, gathered=False, seconds=seconds, **caps) if plain_batch else None
    long = time.perf_counter() - began
    capped = lambda ods: {o for o in ods if not s.longest or max(len(o.lhs), len(o.rhs)) <= s.longest}
    told = {"setting": f"{s.projection} D={s.n_base} delta={s.n_delta} R={s.n_attrs} {s.indexes}{' tail' * s.tail}{'' if s.seed is None else f' seed {s.seed}'}", "sigma": len(sigma), "batch_seconds": round(full, 2), "batch_judged": truth.judged, "speed_up": round(full / max(inc["seconds"], 1e-9), 2)}
    if plain:
        told |= {"plain_batch_seconds": round(long, 2), "plain_batch_finished": plain.finished, "plain_batch_judged": plain.judged, "speed_up_on_plain": round(long / max(inc["seconds"], 1e-9), 2)}
    return told | {"missing": len(truth.minimal - capped(after)), "extra": len(capped(after) - truth.minimal), **inc}
