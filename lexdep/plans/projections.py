"""The tables' projections with calendar and band columns, and the base and insert splits, for Spark and as SQL.

A column is an expression that both engines read alike; only the projection's source differs.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from lexdep.sources.tables import read_table


def calendar(ts: str, prefix: str) -> dict[str, str]:
    """Calendar columns of a timestamp."""
    y, m, d = f"year({ts})", f"month({ts})", f"day({ts})"
    return {
        f"{prefix}_day": f"cast({y} * 10000 + {m} * 100 + {d} as int)", f"{prefix}_month": f"cast({y} * 100 + {m} as int)",
        f"{prefix}_quarter": f"cast({y} * 10 + quarter({ts}) as int)", f"{prefix}_year": f"cast({y} as int)",
        f"{prefix}_month_of_year": f"cast({m} as int)", f"{prefix}_day_of_month": f"cast({d} as int)",
    }


def band(column: str, width: int) -> str:
    return f"cast(floor({column} / {width}) as int)"


@dataclass(frozen=True)
class Projection:
    """columns: name to expression over `source` (a SQL relation over the given tables); key orders and splits the rows."""

    source: str
    key: str
    columns: dict[str, str]

    def select(self, where: str = "true") -> str:
        return "select " + ", ".join(f"{e} as {n}" for n, e in self.columns.items()) + f" from {self.source} where {where}"


_HOST = "substring(url, 1, 20)"
STAR = "lineitem join orders on l_orderkey = o_orderkey join customer on o_custkey = c_custkey join nation on c_nationkey = n_nationkey join region on n_regionkey = r_regionkey"
PROJECTIONS = {
    "orders_cal": Projection("orders", "o_orderkey", {"o_orderkey": "o_orderkey", "o_orderdate": "o_orderdate", **calendar("o_orderdate", "order"), "o_totalprice": "o_totalprice", "price_band": band("o_totalprice", 1000), "o_orderstatus": "o_orderstatus", "o_orderpriority": "o_orderpriority"}),
    "ship_cal": Projection("lineitem", "l_orderkey", {"l_orderkey": "l_orderkey", "l_shipdate": "l_shipdate", **calendar("l_shipdate", "ship"), "l_quantity": "l_quantity", "qty_band": band("l_quantity", 10), "l_extendedprice": "l_extendedprice", "price_band": band("l_extendedprice", 1000), "l_discount": "l_discount", "l_tax": "l_tax", "l_returnflag": "l_returnflag", "l_linestatus": "l_linestatus", "l_linenumber": "l_linenumber"}),
    "star": Projection(STAR, "l_orderkey", {"l_orderkey": "l_orderkey", **calendar("l_shipdate", "ship"), **calendar("o_orderdate", "order"), "c_custkey": "c_custkey", "c_name": "c_name", "n_nationkey": "n_nationkey", "n_name": "n_name", "r_regionkey": "r_regionkey", "r_name": "r_name", "c_mktsegment": "c_mktsegment", "qty_band": band("l_quantity", 10)}),
    "events": Projection("events", "event_id", {"event_id": "event_id", "ts": "ts", "event_day": "cast(year(ts) * 10000 + month(ts) * 100 + day(ts) as int)", "event_hour": "cast((year(ts) * 10000 + month(ts) * 100 + day(ts)) as bigint) * 100 + hour(ts)", "hour_of_day": "cast(hour(ts) as int)", "user_id": "user_id", "event_type": "event_type", "value": "value", "value_band": band("value", 10)}),
    "people": Projection("customer", "c_custkey", {c: c for c in ("c_custkey", "c_name", "c_nationkey", "c_acctbal", "c_mktsegment")}),
    "supp": Projection("supplier", "s_suppkey", {c: c for c in ("s_suppkey", "s_name", "s_nationkey", "s_acctbal")}),
    "geo": Projection("nation join region on n_regionkey = r_regionkey", "n_nationkey", {c: c for c in ("n_nationkey", "n_name", "r_regionkey", "r_name")}),
    "part": Projection("part", "p_partkey", {"p_partkey": "p_partkey", "p_name": "p_name", "p_brand": "p_brand", "p_type": "p_type", "p_size": "p_size", "size_band": band("p_size", 10), "p_retailprice": "p_retailprice"}),
    "docs": Projection("documents left join labels on documents.doc_id = labels.doc_id", "documents.doc_id", {"doc_id": "documents.doc_id", "lang": "lang", "source": "source", "n_chars": "n_chars", "len_band": band("n_chars", 100), "quality": "quality", "toxic": "toxic"}),
    "conv": Projection("conversations", "conv_id", {"conv_id": "conv_id", "turn": "turn", "role": "role", "text_len": "cast(length(text) as int)"}),
    "vec": Projection("embeddings", "vec_id", {"vec_id": "vec_id", "label": "label"}),
    "pages": Projection("pages", "page_id", {"page_id": "page_id", "host": _HOST, "html_len": "cast(length(html) as int)", "len_band": band("length(html)", 100)}),
    "bench": Projection("benchmark", "item_id", {"item_id": "item_id", "text_len": "cast(length(text) as int)", "len_band": band("length(text)", 100)}),
}

#: Base and inserts by key; a tenth of the keys, mixed among the others.
BASE_RULE, DELTA_RULE = "{key} % 10 <> 9", "{key} % 10 = 9"
#: Inserts whose order breaks: months shifted back on some rows, bands raised on others.
PERTURBED = {
    "orders_cal": {"order_month": "order_month - case when o_orderkey % 97 = 0 then 2 else 0 end", "price_band": "price_band + case when o_orderkey % 89 = 0 then 1 else 0 end"},
    "ship_cal": {"ship_month": "ship_month - case when l_orderkey % 97 = 0 then 2 else 0 end", "qty_band": "qty_band + case when l_orderkey % 89 = 0 then 1 else 0 end"},
    "star": {"ship_month": "ship_month - case when l_orderkey % 97 = 0 then 2 else 0 end", "order_month": "order_month - case when l_orderkey % 97 = 0 then 2 else 0 end"},
    "events": {"event_day": "event_day - case when event_id % 97 = 0 then 2 else 0 end", "value_band": "value_band + case when event_id % 89 = 0 then 1 else 0 end"},
}


def _tables(source: str) -> list[str]:
    return [t for t in ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations") if t in source.split()]


def project(spark: SparkSession, sf_dir: str, name: str, where: str = "true") -> DataFrame:
    """A projection of the tables of sf_dir; the join order and strategy are Spark's choice."""
    p = PROJECTIONS[name]
    frames = {t: read_table(spark, sf_dir, t) for t in _tables(p.source)}
    # the relation's table names become parameters, so that no temporary view is left behind
    return spark.sql(_bound(p.select(where), frames), **frames)


def _bound(sql: str, frames: dict[str, DataFrame]) -> str:
    import re

    for t in frames:
        sql = re.sub(rf"\b(from|join) {t}\b", rf"\1 {{{t}}} as {t}", sql)
    return sql


def project_sql(name: str, where: str = "true") -> str:
    return PROJECTIONS[name].select(where)


def split_base(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return project(spark, sf_dir, name, BASE_RULE.format(key=PROJECTIONS[name].key))


def split_delta(spark: SparkSession, sf_dir: str, name: str, perturbed: bool = False) -> DataFrame:
    delta = project(spark, sf_dir, name, DELTA_RULE.format(key=PROJECTIONS[name].key))
    if perturbed:
        for column, expression in PERTURBED[name].items():
            delta = delta.withColumn(column, F.expr(expression).cast(delta.schema[column].dataType))
    return delta


def base_sql(name: str) -> str:
    return project_sql(name, BASE_RULE.format(key=PROJECTIONS[name].key))


def delta_sql(name: str, perturbed: bool = False) -> str:
    plain = project_sql(name, DELTA_RULE.format(key=PROJECTIONS[name].key))
    if not perturbed:
        return plain
    changed = PERTURBED[name]
    return "select " + ", ".join(f"{changed[c]} as {c}" if c in changed else c for c in PROJECTIONS[name].columns) + f" from ({plain})"


def split_sizes(df: DataFrame, key: str, n_base: int, n_delta: int) -> tuple[DataFrame, DataFrame]:
    """About n_base base rows and n_delta inserts by the key's remainder, of a table that has that many."""
    rows = max(1, df.count())
    place = F.pmod(F.xxhash64(F.col(key)), F.lit(1_000_000)) / 1_000_000
    first = min(1.0, n_base / rows)
    return df.where(place < first), df.where((place >= first) & (place < first + n_delta / rows))


def project_random(df: DataFrame, n_attrs: int, seed: int, keep: tuple[str, ...] = ()) -> DataFrame:
    """A random choice of attributes, `keep` among them."""
    import random

    rest = [c for c in df.columns if c not in keep]
    chosen = set(keep) | set(random.Random(seed).sample(rest, max(0, n_attrs - len(keep))))
    return df.select(*(c for c in df.columns if c in chosen))


def drop_null_rows(df: DataFrame, columns: list[str] | None = None) -> DataFrame:
    return df.dropna(subset=columns)


def encode_ranks(df: DataFrame, attr: str) -> DataFrame:
    """value and rank (from 1) of each distinct value of attr, in order; no task ranks all values.

    Values are laid out in ranges; a range's ranks start behind the number of values in the ranges before it.
    """
    from pyspark.sql import Window

    from lexdep.functions.durable import cut

    ranged = cut(df.select(F.col(attr).alias("value")).dropna().distinct().repartitionByRange("value").withColumn("_range", F.spark_partition_id()))
    sizes = ranged.groupBy("_range").agg(F.count(F.lit(1)).alias("_n"))
    before = F.coalesce(F.sum("_n").over(Window.orderBy("_range").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))  # one row a range
    heads = sizes.select("_range", before.alias("_before"))
    return ranged.join(F.broadcast(heads), "_range").select("value", (F.row_number().over(Window.partitionBy("_range").orderBy("value")) + F.col("_before")).cast("long").alias("rank"))
