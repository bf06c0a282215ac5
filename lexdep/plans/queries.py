"""Queries of the engine over the given tables, each with SQL that says the same where SQL can."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from lexdep.functions.durable import ensure_checkpoint_dir
from lexdep.functions.list_udfs import contains_list, is_prefix, lcp
from lexdep.functions.ordering import key, normalised
from lexdep.model import OrderDep
from lexdep.operators import batch, cover, enrich, expand, index, local_data, maintain, prune, verdicts
from lexdep.operators.sorting import order_by_reduce
from lexdep.plans import projections as P
from lexdep.plans import sqlgen as S
from lexdep.plans import views
from lexdep.sources.tables import read_table
from lexdep.streaming import monitors

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLE_SQL: dict[str, str] = {}


def query(name: str, sql: str | None = None):
    def add(f: Query) -> Query:
        QUERIES[name] = f
        if sql:
            ORACLE_SQL[name] = sql
        return f

    return add


def ods(*texts: str) -> list[OrderDep]:
    return [OrderDep.of(t) for t in texts]


#: Dependencies that hold by construction, and converses that split, swap or both.
CHECKED = {
    "orders_cal": ods("o_orderdate->order_month", "o_orderdate->order_quarter,order_year", "o_orderdate->order_year", "order_year,order_month_of_year->order_month", "order_year,order_month_of_year,order_day_of_month->o_orderdate", "o_totalprice->price_band", "price_band->o_totalprice", "o_orderkey->o_orderdate", "order_month->order_day", "o_orderstatus->o_orderpriority,order_year", "o_orderkey->o_totalprice,o_orderdate"),
    "ship_cal": ods("l_shipdate->ship_month", "l_shipdate->ship_quarter,ship_year", "ship_year,ship_month_of_year->ship_month", "ship_year,ship_month_of_year,ship_day_of_month->l_shipdate", "l_quantity->qty_band", "qty_band->l_quantity", "l_extendedprice->price_band", "l_returnflag,l_linestatus->l_shipdate", "l_shipdate->ship_month,l_tax"),
    "star": ods("c_custkey->c_name", "c_name->c_custkey", "r_regionkey->r_name", "r_name,n_name->r_regionkey,n_nationkey", "order_year,order_month_of_year->order_month", "order_day->ship_day", "n_nationkey->r_regionkey"),
    "events": ods("event_id->ts", "ts->event_id", "ts->event_hour,event_day", "event_day,hour_of_day->event_hour", "value->value_band", "user_id->event_type,value"),
    "people": ods("c_custkey->c_name", "c_name->c_custkey", "c_nationkey->c_acctbal"),
    "supp": ods("s_suppkey->s_name", "s_name->s_suppkey", "s_nationkey,s_name->s_acctbal"),
    "geo": ods("r_regionkey->r_name", "r_name->r_regionkey", "n_nationkey->n_name", "n_nationkey->r_regionkey,r_name"),
    "part": ods("p_size->size_band", "size_band->p_size", "p_partkey->p_retailprice", "p_brand,p_type->p_size"),
    "docs": ods("n_chars->len_band", "len_band->n_chars", "lang,source->doc_id", "quality->toxic"),
    "conv": ods("conv_id,turn->role", "conv_id->turn", "text_len->conv_id"),
    "vec": ods("vec_id->label", "label->vec_id"),
    "pages": ods("html_len->len_band", "page_id->html_len"),
    "bench": ods("text_len->len_band", "item_id->text_len"),
}

for _name, _ods in CHECKED.items():
    query(f"validate_{_name}", S.verdicts_sql(P.project_sql(_name), _ods))(
        lambda spark, sf, n=_name, o=_ods: verdicts.verdict_rows(df := P.project(spark, sf, n), verdicts.validate_full(df, o).values())
    )


def _validate_vec_elements(spark: SparkSession, sf: str) -> DataFrame:
    rows = read_table(spark, sf, "embeddings").select("vec_id", "label", *(F.col("embedding").getItem(i).alias(f"e{i}") for i in range(3)))
    return verdicts.verdict_rows(rows, verdicts.validate_full(rows, ods("e0->e1", "e0->e1,e2", "label,e0->vec_id")).values())


query("validate_vec_elements", S.verdicts_sql("select vec_id, label, embedding[1] as e0, embedding[2] as e1, embedding[3] as e2 from embeddings", ods("e0->e1", "e0->e1,e2", "label,e0->vec_id")))(_validate_vec_elements)

# Violations, relatives of order dependencies, and the definition itself.
_BAND = OrderDep.of("price_band->o_totalprice")
query("splits_price_band", f"select price_band, count(*)::bigint as n_rows from ({P.project_sql('orders_cal')}) group by 1 having min(o_totalprice) <> max(o_totalprice)")(lambda spark, sf: verdicts.split_groups(P.project(spark, sf, "orders_cal"), _BAND))
_SWAP = OrderDep.of("o_orderkey->o_orderdate")
query("swaps_orders", "select 'o_orderkey->o_orderdate' as od_id, 'swap' as kind, left_rid, right_rid from (select lag(o_orderkey) over w as left_rid, o_orderkey as right_rid, lag(o_orderdate) over w as before, o_orderdate from orders window w as (order by o_orderkey)) where before > o_orderdate")(lambda spark, sf: verdicts.violations(read_table(spark, sf, "orders"), _SWAP, "o_orderkey", "swap", None))
query("top_splits", f"select 'price_band->o_totalprice' as od_id, 'split' as kind, left_rid, right_rid from (select price_band, arg_min(o_orderkey, struct_pack(a := o_totalprice, b := o_orderkey)) as left_rid, arg_max(o_orderkey, struct_pack(a := o_totalprice, b := o_orderkey)) as right_rid from ({P.project_sql('orders_cal')}) group by 1 having min(o_totalprice) <> max(o_totalprice)) order by price_band limit 20")(lambda spark, sf: verdicts.violations(P.project(spark, sf, "orders_cal"), _BAND, "o_orderkey", "split", 20))
query("pairs_supplier", "select 's_nationkey->s_acctbal' as od_id, count(*) filter (a.s_nationkey = b.s_nationkey and a.s_acctbal < b.s_acctbal)::bigint as n_split, count(*) filter (a.s_nationkey < b.s_nationkey and a.s_acctbal > b.s_acctbal)::bigint as n_swap from supplier a, supplier b")(lambda spark, sf: verdicts.pairs_in_violation(read_table(spark, sf, "supplier"), OrderDep.of("s_nationkey->s_acctbal")))
query("fd_checks", "select 'n_nationkey->n_regionkey' as fd, max(c) = 1 as holds from (select count(distinct n_regionkey) as c from nation group by n_nationkey) union all select 'n_regionkey->n_nationkey', max(c) = 1 from (select count(distinct n_nationkey) as c from nation group by n_regionkey)")(lambda spark, sf: spark.createDataFrame([(f"{a}->{b}", verdicts.fd_holds(read_table(spark, sf, "nation"), (a,), (b,))) for a, b in (("n_nationkey", "n_regionkey"), ("n_regionkey", "n_nationkey"))], "fd string, holds boolean"))
query("order_equivalents", "select 'customer' as name, bool_and(a = b) as equivalent from (select row_number() over (order by c_custkey) as a, row_number() over (order by c_name) as b from customer) union all select 'part', bool_and(a = b) from (select dense_rank() over (order by p_size) as a, dense_rank() over (order by p_retailprice) as b from part)")(lambda spark, sf: spark.createDataFrame([("customer", verdicts.order_equivalent(read_table(spark, sf, "customer"), "c_custkey", "c_name")), ("part", verdicts.order_equivalent(read_table(spark, sf, "part"), "p_size", "p_retailprice"))], "name string, equivalent boolean"))

# Local data of inserts, in the base alone and with the inserts.
_KEYED = "with b as (select order_month, o_totalprice from ({b})), d as (select order_month, o_totalprice from ({d})), k as (select distinct order_month as m from d), all_rows as ({a}), g as (select order_month as m, min(o_totalprice) as lo, max(o_totalprice) as hi, count(*) as n from all_rows group by 1)"


def _local_sql(part: str, primed: bool) -> str:
    head = _KEYED.format(b=P.base_sql("orders_cal"), d=P.delta_sql("orders_cal"), a="select * from b union all select * from d" if primed else "select * from b")
    near = {"equ": "g.m = k.m", "low": "g.m = (select max(m) from g where g.m < k.m)", "high": "g.m = (select min(m) from g where g.m > k.m)"}[part]
    return f"{head} select k.m as order_month, g.m as part_key, g.lo as y_min, g.hi as y_max, g.n::bigint as n_rows from k left join g on {near}"


def _local(part: str, primed: bool) -> Query:
    def run(spark: SparkSession, sf: str) -> DataFrame:
        found = local_data.local_data(P.split_base(spark, sf, "orders_cal"), P.split_delta(spark, sf, "orders_cal"), ("order_month",), ("o_totalprice",), primed)
        return found.select("order_month", F.col(f"{part}.k.k0").alias("part_key"), F.col(f"{part}.lo.k0").alias("y_min"), F.col(f"{part}.hi.k0").alias("y_max"), F.col(f"{part}.n").alias("n_rows"))

    return run


for _part in ("equ", "low", "high"):
    for _primed in (False, True):
        query(f"local_{_part}_{'primed' if _primed else 'base'}", _local_sql(_part, _primed))(_local(_part, _primed))

# Incremental verdicts equal full ones on base and inserts; dependencies that hold on the base.
HOLD = {
    "orders_cal": ods("o_orderdate->order_month", "o_orderdate->order_quarter,order_year", "order_year,order_month_of_year->order_month", "o_totalprice->price_band", "order_day->order_month,order_year", "order_month->order_quarter"),
    "ship_cal": ods("l_shipdate->ship_month", "ship_year,ship_month_of_year->ship_month", "l_quantity->qty_band", "ship_month->ship_quarter,ship_year"),
    "star": ods("c_custkey->c_name", "r_regionkey->r_name", "order_year,order_month_of_year->order_month", "ship_day->ship_month"),
    "events": ods("event_id->ts", "ts->event_hour,event_day", "value->value_band", "event_day,hour_of_day->event_hour"),
}


def _union_sql(name: str, perturbed: bool) -> str:
    return f"select * from ({P.base_sql(name)}) union all select * from ({P.delta_sql(name, perturbed)})"


def _session(spark: SparkSession, sf: str, name: str, attrs: tuple[str, ...], sigma=(), indexed=()) -> maintain.Session:
    base = P.split_base(spark, sf, name).select(*attrs)
    sess = maintain.Session(base, attrs, set(sigma))
    folder = ensure_checkpoint_dir(spark)
    sess.indexes = [index.build(base, tuple(a), attrs, folder, 2_000) for a in indexed]
    return sess


def _delta_validate(name: str, perturbed: bool, indexed: bool) -> Query:
    def run(spark: SparkSession, sf: str) -> DataFrame:
        attrs = tuple(sorted({a for od in HOLD[name] for a in (*od.lhs, *od.rhs)}))
        sess = _session(spark, sf, name, attrs, HOLD[name], sorted({od.lhs[:1] for od in HOLD[name]}) if indexed else ())
        delta = normalised(P.split_delta(spark, sf, name, perturbed), attrs)
        return verdicts.verdict_rows(delta, maintain.delta_validate(sess, delta, HOLD[name]).values()).drop("n_split_groups", "n_swap_pairs")

    return run


for _name in HOLD:
    for _perturbed in (False, True):
        _sql = f"select od_id, is_valid, split_free_len, swap_free_len from ({S.verdicts_sql(_union_sql(_name, _perturbed), HOLD[_name])})"
        query(f"delta_validate_{_name}_{'perturbed' if _perturbed else 'natural'}", _sql)(_delta_validate(_name, _perturbed, False))
query("delta_validate_indexed", f"select od_id, is_valid, split_free_len, swap_free_len from ({S.verdicts_sql(_union_sql('orders_cal', True), HOLD['orders_cal'])})")(_delta_validate("orders_cal", True, True))

_DOCS = ods("n_chars->len_band", "doc_id->quality", "len_band->lang")


def _validate_nulls_indexed(spark: SparkSession, sf: str) -> DataFrame:
    """Rows without a label are dropped alike by the base, the index and the inserts."""
    attrs = ("doc_id", "n_chars", "len_band", "lang", "quality")
    sess = _session(spark, sf, "docs", attrs, _DOCS, [("doc_id",), ("n_chars",), ("len_band", "lang")])
    delta = normalised(P.split_delta(spark, sf, "docs").select(*attrs), attrs)
    valid = [od for od, v in verdicts.validate_full(sess.rows(), _DOCS).items() if v.is_valid]
    return verdicts.verdict_rows(delta, maintain.delta_validate(sess, delta, valid).values()).drop("n_split_groups", "n_swap_pairs")


_DOC_ROWS = "select doc_id, n_chars, len_band, lang, quality from ({}) where quality is not null"
query("delta_validate_nulls_indexed", f"select od_id, is_valid, split_free_len, swap_free_len from ({S.verdicts_sql(_DOC_ROWS.format(_union_sql('docs', False)), _DOCS)}) where od_id in (select od_id from ({S.verdicts_sql(_DOC_ROWS.format(P.base_sql('docs')), _DOCS)}) where is_valid)")(_validate_nulls_indexed)

# Discovery and maintenance, against a definition-level SQL over every pair of lists.
FOUR = {
    "orders_cal": ("order_month", "order_quarter", "order_year", "order_month_of_year"),
    "ship_cal": ("ship_month", "ship_year", "l_quantity", "qty_band"),
    "events": ("event_id", "ts", "event_day", "value_band"),
    "star": ("c_custkey", "c_name", "r_regionkey", "r_name"),
}


def _od_frame(spark: SparkSession, found) -> DataFrame:
    return spark.createDataFrame([(od.od_id,) for od in sorted(found)], "od_id string")


for _name, _attrs in FOUR.items():
    query(f"discover_{_name}", S.discover_sql(f"select {', '.join(_attrs)} from ({P.project_sql(_name)})", _attrs))(
        lambda spark, sf, n=_name, a=_attrs: _od_frame(spark, batch.discover_batch(P.project(spark, sf, n), a).minimal)
    )


def _maintained(spark: SparkSession, sf: str, name: str, attrs: tuple[str, ...], perturbed: bool = True, indexes: str = "none", strict: bool = False, **options) -> tuple[maintain.Session, list[maintain.Change]]:
    base = P.split_base(spark, sf, name).select(*attrs)
    sigma = batch.discover_batch(base, attrs, minimality="strict" if strict else "list_minimal").minimal
    sess = _session(spark, sf, name, attrs, sigma)
    if indexes != "none" and sigma:
        rows, distinct = cover.distinct_counts(base, attrs, "exact")
        weights = cover.prefix_weights(sigma, rows, distinct)
        chosen = cover.choose_every_lhs(sigma) if indexes == "every" else [e.prefix for e in cover.choose_cover(sigma, weights) if e.is_tight] if indexes == "cover" else cover.choose_with_budget(sigma, weights, 6)
        sess.indexes = [index.build(base, a, attrs, ensure_checkpoint_dir(spark), 2_000) for a in chosen]
    delta = P.split_delta(spark, sf, name, perturbed).select(*attrs)
    return sess, maintain.maintain_ods(sess, delta, **options)


def _change(name: str, attrs: tuple[str, ...], **options) -> Query:
    def run(spark: SparkSession, sf: str) -> DataFrame:
        sess, changes = _maintained(spark, sf, name, attrs, **options)
        return maintain.delta_sigma(sess, changes).select("sign", "od_id")

    return run


for _name, _attrs in FOUR.items():
    for _kind, _perturbed in (("natural", False), ("perturbed", True)):
        if _perturbed and _name not in P.PERTURBED:
            continue
        _pick = ", ".join(_attrs)
        _sql = S.change_sql(f"select {_pick} from ({P.base_sql(_name)})", f"select {_pick} from ({P.delta_sql(_name, _perturbed)})", _attrs)
        query(f"delta_sigma_{_name}_{_kind}", _sql)(_change(_name, _attrs, perturbed=_perturbed))
_CAL = FOUR["orders_cal"]
_CAL_SQL = ORACLE_SQL["delta_sigma_orders_cal_perturbed"]
for _index in ("cover", "every", "budget"):
    query(f"delta_sigma_index_{_index}", _CAL_SQL)(_change("orders_cal", _CAL, indexes=_index))
query("delta_sigma_no_sharing", _CAL_SQL)(_change("orders_cal", _CAL, share=False))
query("delta_sigma_no_instance_prune", _CAL_SQL)(_change("orders_cal", _CAL, options=expand.ExpandOptions(instance_prune=False)))
query("delta_sigma_distributed_growth", _CAL_SQL)(_change("orders_cal", _CAL, options=expand.ExpandOptions(local_conflict_rows=0)))
query("delta_sigma_paper_closure")(_change("orders_cal", _CAL, closure="paper"))
query("delta_sigma_strict", S.change_sql(f"select {', '.join(_CAL)} from ({P.base_sql('orders_cal')})", f"select {', '.join(_CAL)} from ({P.delta_sql('orders_cal', True)})", _CAL, True))(_change("orders_cal", _CAL, minimality="strict", strict=True))
query("delta_sigma_rows_dealt", _CAL_SQL)(_change("orders_cal", _CAL, gathered=False))
FLAGSHIP = ("order_day", "order_month", "order_quarter", "order_year", "order_month_of_year")


def flagship(spark: SparkSession, sf: str) -> DataFrame:
    """The change of five calendar attributes of orders by perturbed inserts."""
    sess, changes = _maintained(spark, sf, "orders_cal", FLAGSHIP)
    return maintain.delta_sigma(sess, changes)


query("delta_sigma_flagship", S.change_sql(f"select {', '.join(FLAGSHIP)} from ({P.base_sql('orders_cal')})", f"select {', '.join(FLAGSHIP)} from ({P.delta_sql('orders_cal', True)})", FLAGSHIP, listed=True))(lambda spark, sf: flagship(spark, sf).select("sign", "od_id"))
query("delta_sigma_reasons")(flagship)


@query("sql_views", f"select sign, count(*)::bigint as n from ({_CAL_SQL}) group by sign")
def sql_views(spark: SparkSession, sf: str) -> DataFrame:
    """The change through the views that SQL users see."""
    sess, changes = _maintained(spark, sf, "orders_cal", _CAL)
    views.register(sess, changes)
    return spark.sql("select sign, count(*) as n from lexdep_delta_sigma group by sign")


@query("delta_sigma_batch_special_case", S.discover_sql(f"select {', '.join(_CAL)} from ({P.project_sql('orders_cal')})", _CAL))
def batch_special_case(spark: SparkSession, sf: str) -> DataFrame:
    rows = P.project(spark, sf, "orders_cal").select(*_CAL)
    sess = maintain.Session(rows.where("false"), _CAL, set())
    return _od_frame(spark, (c.od for c in maintain.maintain_ods(sess, rows)))


@query("broken_ods", f"select od_id, case when is_valid then '' when n_split_groups > 0 and n_swap_pairs > 0 then 'both' when n_split_groups > 0 then 'split' else 'swap' end as reason from ({S.verdicts_sql(_union_sql('orders_cal', True), HOLD['orders_cal'])}) where not is_valid")
def broken_ods(spark: SparkSession, sf: str) -> DataFrame:
    attrs = tuple(sorted({a for od in HOLD["orders_cal"] for a in (*od.lhs, *od.rhs)}))
    found = maintain.delta_validate(_session(spark, sf, "orders_cal", attrs, HOLD["orders_cal"]), normalised(P.split_delta(spark, sf, "orders_cal", True), attrs), HOLD["orders_cal"])
    return spark.createDataFrame([(v.od.od_id, v.reason) for v in found.values() if not v.is_valid], "od_id string, reason string")


@query("metrics_phases")
def metrics_phases(spark: SparkSession, sf: str) -> DataFrame:
    sess, _ = _maintained(spark, sf, "orders_cal", _CAL, indexes="cover")
    return sess.metrics.frame(spark)


# Expansion's parts.
_CONFLICT_SQL = f"with t as ({P.project_sql('orders_cal')}) select distinct order_month, order_day, o_orderstatus from t where order_month in (select order_month from t group by 1 having min(order_day) <> max(order_day))"
query("conflicts_orders", _CONFLICT_SQL)(lambda spark, sf: expand.conflict_rows(P.project(spark, sf, "orders_cal"), ("order_month",), ("order_day",), ["order_month", "order_day", "o_orderstatus"]))
query("refine_conflicts_orders", f"with t as ({_CONFLICT_SQL}) select * from t where (order_month, o_orderstatus) in (select (order_month, o_orderstatus) from t group by order_month, o_orderstatus having min(order_day) <> max(order_day))")(
    lambda spark, sf: expand.refine_conflicts(expand.conflict_rows(P.project(spark, sf, "orders_cal"), ("order_month",), ("order_day",), ["order_month", "order_day", "o_orderstatus"]), ("order_month",), "o_orderstatus", ("order_day",))
)
query("order_safe_orders", f"with t as ({_CONFLICT_SQL}), v as (select order_month, o_orderstatus, min(order_day) as lo, max(order_day) as hi from t group by 1, 2), w as (select order_month, lag(hi) over (partition by order_month order by o_orderstatus) > lo as bad from v) select order_month, count(*) filter (bad)::bigint as n_swaps from w group by 1")(
    lambda spark, sf: expand.swaps_in_groups(expand.conflict_rows(P.project(spark, sf, "orders_cal"), ("order_month",), ("order_day",), ["order_month", "order_day", "o_orderstatus"]), ("order_month",), "o_orderstatus", ("order_day",))
)

# Enrichment and pruning work on lists: of dependencies that the inserts break, and of those that hold on the orders.
def _lists_sql(rows: str, where: str) -> str:
    return f"select string_split(split_part(od_id, '->', 1), ',') as x, string_split(split_part(od_id, '->', 2), ',') as y from ({rows}) where {where}"


_ORIGIN = OrderDep.of("o_totalprice,o_orderdate->order_year,order_quarter")
_STEPS = ods("o_orderdate->order_month", "o_totalprice->price_band", "order_year->order_month_of_year", "o_orderdate->order_day", "order_quarter->o_orderstatus")
_ENRICHED = f"""with steps as ({_lists_sql(S.verdicts_sql(_union_sql("orders_cal", True), _STEPS), "not is_valid")}), od as ({_lists_sql(f"select '{_ORIGIN.od_id}' as od_id", "true")}),
sides as (select 'l' as side, x as z from od union all select 'r', y from od),
made as (select side, z from sides union select side, z[1:p] || y || z[p + 1:] from sides, steps, (select unnest(range(0, 5)) as p)
  where list_has_all(z, x) and not list_has_any(z, y) and p between list_position(z, x[1]) + len(x) - 1 and len(z))
select array_to_string(a.z, ',') || '->' || array_to_string(b.z, ',') as od_id from made a, made b where a.side = 'l' and b.side = 'r' and not list_has_any(a.z, b.z)"""


@query("enrich_od", _ENRICHED)
def enrich_od(spark: SparkSession, sf: str) -> DataFrame:
    """Candidates from one dependency by those of the steps that base and inserts break."""
    rows = P.split_base(spark, sf, "orders_cal").unionByName(P.split_delta(spark, sf, "orders_cal", True))
    broken = [od for od, v in verdicts.validate_full(rows, _STEPS).items() if not v.is_valid]
    return _od_frame(spark, {c.od for c in enrich.enrich_od(_ORIGIN, broken, "paper")[0]})


_PRUNED = ods("o_orderdate->order_month,order_year", "o_orderdate->order_month", "o_orderdate,o_orderstatus->order_month,order_year", "order_month->order_quarter", "o_orderdate->order_month,order_quarter", "o_totalprice->price_band", "o_totalprice,o_orderstatus->price_band", "price_band->o_totalprice", "order_month->order_day")
_KEPT = f"""with ods as ({_lists_sql(S.verdicts_sql(P.project_sql("orders_cal"), _PRUNED), "is_valid")}),
known as (select distinct x, y[1:k] as w from ods, (select unnest(range(1, 4)) as k) where k <= len(y)),
lists as (select x as z from ods union select y from ods),
redundant as (select distinct z from lists, known, (select unnest(range(1, 5)) as i), (select unnest(range(1, 5)) as j)
  where i + len(x) <= j and j + len(w) - 1 <= len(z) and z[i:i + len(x) - 1] = x and z[j:j + len(w) - 1] = w),
plain as (select * from ods where x not in (select z from redundant) and y not in (select z from redundant))
select array_to_string(x, ',') || '->' || array_to_string(y, ',') as od_id from plain p
where not exists (select 1 from plain q where p.x[1:len(q.x)] = q.x and q.y[1:len(p.y)] = p.y and (p.x <> q.x or p.y <> q.y))"""
query("keep_minimal", _KEPT)(lambda spark, sf: _od_frame(spark, prune.keep_minimal(od for od, v in verdicts.validate_full(P.project(spark, sf, "orders_cal"), _PRUNED).items() if v.is_valid)))
_DISTINCT = "select count(*) as n, count(distinct order_month) as order_month, count(distinct order_year) as order_year, count(distinct o_orderdate) as o_orderdate, count(distinct o_orderstatus) as o_orderstatus from ({})"
query("distinct_exact", "select attr, n_distinct::bigint as n_distinct from (unpivot (" + _DISTINCT.format(P.project_sql("orders_cal")) + ") on order_month, order_year, o_orderdate, o_orderstatus into name attr value n_distinct)")(
    lambda spark, sf: spark.createDataFrame(list(cover.distinct_counts(P.project(spark, sf, "orders_cal"), ["order_month", "order_year", "o_orderdate", "o_orderstatus"], "exact")[1].items()), "attr string, n_distinct long")
)
for _mode in ("hll", "sample"):
    query(f"distinct_{_mode}")(lambda spark, sf, m=_mode: spark.createDataFrame(list(cover.distinct_counts(P.project(spark, sf, "orders_cal"), ["order_month", "order_year"], m)[1].items()), "attr string, n_distinct long"))
query("weights_exact", "with c as (" + _DISTINCT.format(P.project_sql("orders_cal")) + ") select 'o_orderdate' as prefix, 1 - o_orderdate::double / n as weight from c union all select 'order_year', 1 - order_year::double / n from c union all select 'order_year,order_month', (1 - order_year::double / n) * (1 - order_month::double / n) from c")(
    lambda spark, sf: spark.createDataFrame([(",".join(p), w) for p, w in cover.prefix_weights(ods("o_orderdate->order_month", "order_year,order_month->order_quarter"), *cover.distinct_counts(P.project(spark, sf, "orders_cal"), ["order_month", "order_year", "o_orderdate"], "exact")).items()], "prefix string, weight double")
)


_COVER_SQL = "with c as (select count(*)::double as n, count(distinct o_orderdate) as d, count(distinct order_year) as y, count(distinct order_month_of_year) as m, count(distinct order_day_of_month) as k, count(distinct o_totalprice) as t from (" + P.project_sql("orders_cal") + """)),
w as (select greatest(0, 1 - d / n) as d, greatest(0, 1 - y / n) as y, greatest(0, 1 - y / n) * greatest(0, 1 - m / n) as ym, greatest(0, 1 - y / n) * greatest(0, 1 - m / n) * greatest(0, 1 - k / n) as ymk, greatest(0, 1 - t / n) as t from c),
z as (select case when d = 0 then 1e-6 else d end as d, case when y = 0 then 1e-6 else y end as y, case when ym = 0 then 1e-6 else ym end as ym, case when ymk = 0 then 1e-6 else ymk end as ymk, case when t = 0 then 1e-6 else t end as t from w)
select 'o_orderdate' as prefix, d as weight, d as price, true as is_tight from z union all select 'o_totalprice', t, t, true from z
union all select 'order_year', y, least(y, ym), y <= ym from z union all select 'order_year,order_month_of_year', ym, least(y, ym), ym <= y from z
union all select 'order_year,order_month_of_year,order_day_of_month', ymk, 0, false from z"""


@query("cover_orders", _COVER_SQL)
def cover_orders(spark: SparkSession, sf: str) -> DataFrame:
    sigma = ods("o_orderdate->order_month", "order_year,order_month_of_year->order_month", "order_year,order_month_of_year,order_day_of_month->o_orderdate", "o_totalprice->price_band")
    weights = cover.prefix_weights(sigma, *cover.distinct_counts(P.project(spark, sf, "orders_cal"), sorted({a for od in sigma for a in od.lhs}), "exact"))
    return spark.createDataFrame([(",".join(e.prefix), e.weight, e.price, e.is_tight) for e in cover.choose_cover(sigma, weights)], "prefix string, weight double, price double, is_tight boolean")


@query("index_rows_orders", f"select o_orderdate, o_orderkey from ({P.project_sql('orders_cal')})")
def index_rows_orders(spark: SparkSession, sf: str) -> DataFrame:
    """The rows of an index that has taken the inserts by an append."""
    attrs = ("o_orderdate", "o_orderkey")
    built = index.build(P.split_base(spark, sf, "orders_cal").select(*attrs), attrs[:1], attrs, ensure_checkpoint_dir(spark), 1_000)
    return index.append(built, P.split_delta(spark, sf, "orders_cal").select(*attrs)).rows(spark).select(*attrs)


# Preparation.
query("dense_rank_price", "select distinct o_totalprice as value, dense_rank() over (order by o_totalprice)::bigint as rank from orders")(lambda spark, sf: P.encode_ranks(read_table(spark, sf, "orders"), "o_totalprice"))
query("complete_rows_docs", f"select doc_id, quality, toxic from ({P.project_sql('docs')}) where quality is not null and toxic is not null")(lambda spark, sf: P.drop_null_rows(P.project(spark, sf, "docs").select("doc_id", "quality", "toxic")))
query("project_orders_cal", P.project_sql("orders_cal"))(lambda spark, sf: P.project(spark, sf, "orders_cal"))
query("star_join", P.project_sql("star"))(lambda spark, sf: P.project(spark, sf, "star"))
query("split_base", P.base_sql("events"))(lambda spark, sf: P.split_base(spark, sf, "events"))
query("split_delta", P.delta_sql("events", True))(lambda spark, sf: P.split_delta(spark, sf, "events", True))

# Relational operators that the methods stand on.
_O, _L = "orders", "lineitem"
#: Rows up to which a table is broadcast under that hint: the driver gathers all of them, and every executor holds them.
MOST_BROADCAST_ROWS = 1_000_000


def hinted(df: DataFrame, hint: str) -> DataFrame:
    """df under a join hint; a table beyond MOST_BROADCAST_ROWS is joined as Spark chooses instead of broadcast."""
    return df if hint == "broadcast" and df.count() > MOST_BROADCAST_ROWS else df.hint(hint)


query("equ_rows_orders", f"select * from ({P.base_sql('orders_cal')}) where o_orderdate in (select o_orderdate from ({P.delta_sql('orders_cal')}))")(lambda spark, sf: P.split_base(spark, sf, "orders_cal").join(P.split_delta(spark, sf, "orders_cal"), "o_orderdate", "left_semi"))
query("new_keys_orders", f"select distinct o_orderdate from ({P.delta_sql('orders_cal')}) where o_orderdate not in (select o_orderdate from ({P.base_sql('orders_cal')}))")(lambda spark, sf: P.split_delta(spark, sf, "orders_cal").join(P.split_base(spark, sf, "orders_cal"), "o_orderdate", "left_anti").select("o_orderdate").distinct())
query("outer_key_merge", "select a.n_nationkey as a, b.s_nationkey as b, coalesce(b.n, 0)::bigint as n from nation a full join (select s_nationkey, count(*) as n from supplier group by 1) b on a.n_nationkey = b.s_nationkey")(
    lambda spark, sf: read_table(spark, sf, "nation").join(read_table(spark, sf, "supplier").groupBy("s_nationkey").agg(F.count(F.lit(1)).alias("n")), F.col("n_nationkey") == F.col("s_nationkey"), "full").select(F.col("n_nationkey").alias("a"), F.col("s_nationkey").alias("b"), F.coalesce("n", F.lit(0)).alias("n"))
)
for _hint in ("merge", "shuffle_hash", "broadcast"):
    query(f"join_{_hint}", "select o_orderpriority, count(*)::bigint as n, sum(l_quantity) as quantity from lineitem join orders on l_orderkey = o_orderkey group by 1")(
        lambda spark, sf, h=_hint: read_table(spark, sf, _L).join(hinted(read_table(spark, sf, _O), h), F.col("l_orderkey") == F.col("o_orderkey")).groupBy("o_orderpriority").agg(F.count(F.lit(1)).alias("n"), F.sum("l_quantity").alias("quantity"))
    )
query("extremes_ship", "select l_returnflag, min(struct_pack(a := l_shipdate, b := l_quantity)).b as first_quantity, max(struct_pack(a := l_shipdate, b := l_quantity)).b as last_quantity from lineitem group by 1")(
    lambda spark, sf: read_table(spark, sf, _L).groupBy("l_returnflag").agg(F.min(key(["l_shipdate", "l_quantity"])).alias("lo"), F.max(key(["l_shipdate", "l_quantity"])).alias("hi")).select("l_returnflag", F.col("lo.k1").alias("first_quantity"), F.col("hi.k1").alias("last_quantity"))
)
query("extremes_single_ship", "select l_returnflag, min(l_quantity) as lo, max(l_quantity) as hi, arg_min(l_orderkey, l_orderkey) as first_key from lineitem group by 1")(lambda spark, sf: read_table(spark, sf, _L).groupBy("l_returnflag").agg(F.min("l_quantity").alias("lo"), F.max("l_quantity").alias("hi"), F.min_by("l_orderkey", "l_orderkey").alias("first_key")))
query("rollup_ship", f"select ship_year, ship_month, min(l_quantity) as lo, max(l_quantity) as hi from ({P.project_sql('ship_cal')}) group by rollup (ship_year, ship_month)")(lambda spark, sf: P.project(spark, sf, "ship_cal").rollup("ship_year", "ship_month").agg(F.min("l_quantity").alias("lo"), F.max("l_quantity").alias("hi")))
query("cube_flags", "select l_returnflag, l_linestatus, count(*)::bigint as n, grouping_id(l_returnflag, l_linestatus)::bigint as level from lineitem group by cube (l_returnflag, l_linestatus)")(lambda spark, sf: read_table(spark, sf, _L).cube("l_returnflag", "l_linestatus").agg(F.count(F.lit(1)).alias("n"), F.grouping_id().alias("level")))
query("gsets_flags", "select l_returnflag, l_linestatus, count(distinct l_quantity)::bigint as n from lineitem group by grouping sets ((l_returnflag), (l_linestatus), ())")(lambda spark, sf: read_table(spark, sf, _L).groupingSets([["l_returnflag"], ["l_linestatus"], []], "l_returnflag", "l_linestatus").agg(F.count_distinct("l_quantity").alias("n")))
_W = "window w as (partition by user_id order by event_id)"


def _by_user():
    return Window.partitionBy("user_id").orderBy("event_id")


query("ranks_events", f"select event_id, row_number() over w as rn, rank() over w as rk, dense_rank() over w as dr, ntile(4) over w as quarter, percent_rank() over w as pr, cume_dist() over w as cd from events {_W}")(
    lambda spark, sf: read_table(spark, sf, "events").select("event_id", F.row_number().over(_by_user()).alias("rn"), F.rank().over(_by_user()).alias("rk"), F.dense_rank().over(_by_user()).alias("dr"), F.ntile(4).over(_by_user()).alias("quarter"), F.percent_rank().over(_by_user()).alias("pr"), F.cume_dist().over(_by_user()).alias("cd"))
)
query("neighbours_events", f"select event_id, lag(value) over w as before, lead(value) over w as after, first_value(value) over w as first, nth_value(value, 2) over w as second from events {_W}")(
    lambda spark, sf: read_table(spark, sf, "events").select("event_id", F.lag("value").over(_by_user()).alias("before"), F.lead("value").over(_by_user()).alias("after"), F.first("value").over(_by_user()).alias("first"), F.nth_value("value", 2).over(_by_user()).alias("second"))
)
query("running_max_events", "select event_id, value < max(value) over (partition by user_id order by event_id rows between unbounded preceding and 1 preceding) as swapped from events")(lambda spark, sf: read_table(spark, sf, "events").select("event_id", (F.col("value") < F.max("value").over(_by_user().rowsBetween(Window.unboundedPreceding, -1))).alias("swapped")))
query("range_frame_events", "select event_id, count(*) over (partition by user_id order by event_id range between 1000 preceding and current row)::bigint as n from events")(lambda spark, sf: read_table(spark, sf, "events").select("event_id", F.count(F.lit(1)).over(_by_user().rangeBetween(-1000, 0)).alias("n")))
query("monitor_events", f"select event_id, (ts > lag(ts) over w and value < lag(value) over w) or (ts < lag(ts) over w and value > lag(value) over w) as swapped from events {_W}")(
    lambda spark, sf: read_table(spark, sf, "events").select("event_id", (((F.col("ts") > F.lag("ts").over(_by_user())) & (F.col("value") < F.lag("value").over(_by_user()))) | ((F.col("ts") < F.lag("ts").over(_by_user())) & (F.col("value") > F.lag("value").over(_by_user())))).alias("swapped"))
)
query("union_orders", f"select * from ({P.base_sql('orders_cal')}) union all select * from ({P.delta_sql('orders_cal')})")(lambda spark, sf: P.split_base(spark, sf, "orders_cal").unionByName(P.split_delta(spark, sf, "orders_cal")))
query("setops_keys", "select 'common' as kind, c_nationkey as k from (select c_nationkey from customer intersect select s_nationkey from supplier) union all select 'only_customers', c_nationkey from (select c_nationkey from customer except select s_nationkey from supplier) union all select 'more_customers', c_nationkey from (select c_nationkey from customer except all select s_nationkey from supplier)")(
    lambda spark, sf: (c := read_table(spark, sf, "customer").select(F.col("c_nationkey").alias("k"))).intersect(s := read_table(spark, sf, "supplier").select("s_nationkey")).select(F.lit("common").alias("kind"), "k").unionAll(c.subtract(s).select(F.lit("only_customers"), "k")).unionAll(c.exceptAll(s).select(F.lit("more_customers"), "k"))
)
query("fn_string", "select c_custkey, upper(c_mktsegment) as u, substring(c_name, 1, 8) as s, length(c_name)::int as n, lpad(c_nationkey::varchar, 3, '0') as p, concat_ws('-', c_name, c_mktsegment) as j from customer")(lambda spark, sf: read_table(spark, sf, "customer").select("c_custkey", F.upper("c_mktsegment").alias("u"), F.substring("c_name", 1, 8).alias("s"), F.length("c_name").alias("n"), F.lpad(F.col("c_nationkey").cast("string"), 3, "0").alias("p"), F.concat_ws("-", "c_name", "c_mktsegment").alias("j")))
query("fn_json", "select event_id, (props->>'$.k')::int as k from events")(lambda spark, sf: read_table(spark, sf, "events").select("event_id", F.get_json_object("props", "$.k").cast("int").alias("k")))
query("fn_array", "select vec_id, len(embedding)::int as n, embedding[1] <= embedding[2] as le, list_position(list_transform(embedding, lambda x: x > 0), true)::bigint as first_positive from embeddings")(lambda spark, sf: read_table(spark, sf, "embeddings").select("vec_id", F.size("embedding").alias("n"), (F.get("embedding", F.lit(0)) <= F.get("embedding", F.lit(1))).alias("le"), F.nullif(F.array_position(F.transform("embedding", lambda x: x > 0), True), F.lit(0)).alias("first_positive")))
_DATE_LIST, _KEY_LIST = "string_split(strftime(o_orderdate, '%Y-%m-%d'), '-')", "list_transform([1995 + o_orderkey % 7, 1 + o_orderkey % 12], lambda v: lpad(v::varchar, case when v < 13 then 2 else 4 end, '0'))"
query("fn_lists", f"select o_orderkey, len(list_filter(range(1, least(len(x), len(y)) + 1), lambda i: x[1:i] = y[1:i]))::int as agreeing, x[1:len(y)] = y as prefix, len(list_filter(range(1, len(x) + 1), lambda i: x[i:i + len(y) - 1] = y)) > 0 as inside from (select o_orderkey, {_DATE_LIST} as x, case when o_orderkey % 3 = 0 then y[2:] else y end as y from (select *, {_KEY_LIST} as y from orders)) v")(
    lambda spark, sf: read_table(spark, sf, "orders").select(
        "o_orderkey", F.split(F.date_format("o_orderdate", "yyyy-MM-dd"), "-").alias("x"),
        F.expr("slice(array(cast(1995 + o_orderkey % 7 as string), lpad(cast(1 + o_orderkey % 12 as string), 2, '0')), if(o_orderkey % 3 = 0, 2, 1), 2)").alias("y"),
    ).select("o_orderkey", lcp(F.col("x"), F.col("y")).alias("agreeing"), is_prefix(F.col("y"), F.col("x")).alias("prefix"), contains_list(F.col("x"), F.col("y")).alias("inside"))
)
query("ordered_by_reduced_keys", f"select o_orderdate, order_month, order_year from ({P.project_sql('orders_cal')})")(lambda spark, sf: order_by_reduce(P.project(spark, sf, "orders_cal").select("o_orderdate", "order_month", "order_year"), ["o_orderdate", "order_month", "order_year"], ods("o_orderdate->order_month,order_year")))
query("tumbling_events", "select time_bucket(interval 1 hour, ts) as start, time_bucket(interval 1 hour, ts) + interval 1 hour as stop, count(*)::bigint as n_rows, count(*) filter (value > 50)::bigint as n_flagged from events group by 1, 2")(lambda spark, sf: monitors.window_violations(read_table(spark, sf, "events").withColumn("flag", F.col("value") > 50), "ts", "flag", "1 hour"))
query("sliding_events", "select start, start + interval 2 hour as stop, count(*)::bigint as n_rows, count(*) filter (value > 50)::bigint as n_flagged from (select value, unnest([time_bucket(interval 1 hour, ts), time_bucket(interval 1 hour, ts) - interval 1 hour]) as start from events) group by 1, 2")(lambda spark, sf: monitors.window_violations(read_table(spark, sf, "events").withColumn("flag", F.col("value") > 50), "ts", "flag", "2 hours", "1 hour"))
query("sessions_events", "with s as (select user_id, ts, coalesce(ts > lag(ts) over (partition by user_id order by ts) + interval 30 minute, true)::int as fresh from events), g as (select user_id, ts, sum(fresh) over (partition by user_id order by ts rows unbounded preceding) as g from s) select user_id, min(ts) as start, max(ts) + interval 30 minute as stop, count(*)::bigint as n_rows from g group by user_id, g")(lambda spark, sf: monitors.session_activity(read_table(spark, sf, "events"), "ts", "user_id", "30 minutes"))
query("late_events", "select event_id from events where ts < (select min(ts) + interval 1 day from events)")(lambda spark, sf: monitors.late_split(events := read_table(spark, sf, "events"), "ts", events.agg(F.min("ts") + F.expr("interval 1 day")).first()[0])[1].select("event_id"))


# More of what users of the methods need: as-of and range lookups, pairs, formats, functions.
def _asof_sql(near: str) -> str:
    return f"with b as ({P.base_sql('orders_cal')}), d as ({P.delta_sql('orders_cal')}) select k.o_orderdate, (select {near.format('b.o_orderdate')} from b where b.o_orderdate {'<' if 'max' in near else '>'} k.o_orderdate) as found from (select distinct o_orderdate from d) k"


def _asof(part: str) -> Query:
    def run(spark: SparkSession, sf: str) -> DataFrame:
        found = local_data.local_data(P.split_base(spark, sf, "orders_cal"), P.split_delta(spark, sf, "orders_cal"), ("o_orderdate",), ("o_orderkey",))
        return found.select("o_orderdate", F.col(f"{part}.k.k0").alias("found"))

    return run


query("asof_prev_orders", _asof_sql("max({})"))(_asof("low"))
query("asof_next_orders", _asof_sql("min({})"))(_asof("high"))


@query("index_neighbours", f"with b as ({P.base_sql('orders_cal')}), d as ({P.delta_sql('orders_cal')}) select o_orderkey, (select max(b.o_orderkey) from b where b.o_orderkey < d.o_orderkey) as before, (select min(b.o_orderkey) from b where b.o_orderkey > d.o_orderkey) as after from d")
def index_neighbours(spark: SparkSession, sf: str) -> DataFrame:
    """The nearest base keys on both sides of every insert, found in the touched buckets of an index alone."""
    attrs = ("o_orderkey", "o_orderdate")
    inserts = P.split_delta(spark, sf, "orders_cal").select(*attrs)
    built = index.build(P.split_base(spark, sf, "orders_cal"), attrs[:1], attrs, ensure_checkpoint_dir(spark), 1_000)
    found = local_data.local_data(index.fetch_local(spark, built, inserts, attrs), inserts, attrs[:1], attrs[1:])
    return found.select("o_orderkey", F.col("low.k.k0").alias("before"), F.col("high.k.k0").alias("after"))


@query("events_in_windows", "select e.event_id, w.event_id as opened_by from events e join events w on e.user_id = w.user_id and e.ts >= w.ts and e.ts < w.ts + interval 2 hour")
def events_in_windows(spark: SparkSession, sf: str) -> DataFrame:
    """Every event opens a window of two hours over its user's events: an interval join by slots of the windows' length."""
    return windows_of(read_table(spark, sf, "events"))


def windows_of(events: DataFrame) -> DataFrame:
    slotted = events.withColumn("slot", F.floor(F.unix_seconds(F.col("ts").cast("timestamp")) / 7200))
    opened = slotted.select(F.col("event_id").alias("opened_by"), "user_id", F.col("ts").alias("opened"), F.explode(F.array(F.col("slot"), F.col("slot") + 1)).alias("slot"))
    return slotted.join(opened, ["user_id", "slot"]).where("ts >= opened and ts < opened + interval 2 hours").select("event_id", "opened_by")


query("attr_pairs", "select a.r_name as a, b.r_name as b from region a join region b on a.r_name < b.r_name")(lambda spark, sf: (r := read_table(spark, sf, "region").select(F.col("r_name").alias("a"))).join(F.broadcast(r.withColumnRenamed("a", "b")), F.col("a") < F.col("b")))
query("fn_date", "select o_orderkey, date_trunc('month', o_orderdate)::timestamp as month_start, date_diff('day', timestamp '1995-01-01', o_orderdate)::int as days, strftime(o_orderdate, '%Y-%m') as label from orders")(lambda spark, sf: read_table(spark, sf, "orders").select("o_orderkey", F.date_trunc("month", "o_orderdate").cast("timestamp_ntz").alias("month_start"), F.datediff("o_orderdate", F.lit("1995-01-01").cast("date")).alias("days"), F.date_format("o_orderdate", "yyyy-MM").alias("label")))
query("fn_math", "select p_partkey, floor(p_retailprice / 7)::bigint as f, ((p_partkey % 5) + 5) % 5 as m, abs(p_size - 25)::int as d, round(ln(p_size + 1.0::double), 6) as l from part")(lambda spark, sf: read_table(spark, sf, "part").select("p_partkey", F.floor(F.col("p_retailprice") / 7).alias("f"), F.pmod("p_partkey", F.lit(5)).alias("m"), F.abs(F.col("p_size") - 25).alias("d"), F.round(F.log(F.col("p_size") + 1.0), 6).alias("l")))
query("fn_map", "select event_id, len(json_keys(props))::int as n_keys, json_keys(props)[1] as first_key from events")(lambda spark, sf: read_table(spark, sf, "events").withColumn("m", F.from_json("props", "map<string,int>")).select("event_id", F.size(F.map_keys("m")).alias("n_keys"), F.map_keys("m")[0].alias("first_key")))
for _fmt in ("csv", "json", "orc"):

    @query(f"roundtrip_{_fmt}", "select o_orderkey, o_orderdate, o_totalprice, o_orderstatus from orders")
    def roundtrip(spark: SparkSession, sf: str, fmt: str = _fmt) -> DataFrame:
        import uuid

        from lexdep.sources.tables import read_delta_files

        rows = read_table(spark, sf, "orders").select("o_orderkey", "o_orderdate", "o_totalprice", "o_orderstatus")
        path = f"{ensure_checkpoint_dir(spark)}/roundtrip-{uuid.uuid4().hex}"
        rows.write.option("header", True).format(fmt).save(path)
        return read_delta_files(spark, path, rows.schema, fmt)
