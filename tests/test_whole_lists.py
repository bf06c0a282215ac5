"""The queries on lists follow the given orders."""

from lexdep.operators import prune
from lexdep.plans import queries


def one_order(spark, sf_dir, tmp_path):
    spark.read.parquet(f"{sf_dir}/orders.parquet").limit(1).write.parquet(f"{tmp_path}/orders.parquet")
    return str(tmp_path)


def od_ids(name, spark, sf_dir):
    return {r["od_id"] for r in queries.QUERIES[name](spark, sf_dir).collect()}


def test_enrichment_follows_the_orders(spark, sf_dir, tmp_path):
    found = od_ids("enrich_od", spark, sf_dir)
    assert len(found) > 4 and "o_totalprice,o_orderdate,order_month->order_year,order_quarter" in found
    assert od_ids("enrich_od", spark, one_order(spark, sf_dir, tmp_path)) == {queries._ORIGIN.od_id}  # nothing breaks


def test_pruning_follows_the_orders(spark, sf_dir, tmp_path):
    found = od_ids("keep_minimal", spark, sf_dir)
    one = od_ids("keep_minimal", spark, one_order(spark, sf_dir, tmp_path))
    assert one == {od.od_id for od in prune.keep_minimal(queries._PRUNED)} != found


def test_lists_of_every_order(spark, sf_dir):
    found = queries.QUERIES["fn_lists"](spark, sf_dir)
    assert found.count() == spark.read.parquet(f"{sf_dir}/orders.parquet").count()
    assert {(r["agreeing"], r["prefix"], r["inside"]) for r in found.collect()} >= {(0, False, False), (0, False, True), (1, False, False), (2, True, True)}
