from lexdep.plans import queries


def test_a_large_table_is_not_broadcast(spark, sf_dir, monkeypatch):
    orders = spark.read.parquet(f"{sf_dir}/orders.parquet")
    want = queries.QUERIES["join_broadcast"](spark, sf_dir).collect()
    hints = lambda: "broadcast" in queries.hinted(orders, "broadcast")._jdf.queryExecution().logical().toString().lower()
    assert hints()
    monkeypatch.setattr(queries, "MOST_BROADCAST_ROWS", orders.count() - 1)
    assert not hints()
    assert sorted(queries.QUERIES["join_broadcast"](spark, sf_dir).collect()) == sorted(want)
