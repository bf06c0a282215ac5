import pytest
from pyspark.sql import functions as F

from lexdep.operators import index, local_data


@pytest.mark.parametrize("primed", [False, True])
def test_neighbours_are_carried_without_frames_to_the_end_of_a_range(spark, primed):
    base = spark.range(0, 3_000).select((F.col("id") * 3).cast("int").alias("x"), F.col("id").cast("int").alias("y"))
    delta = spark.createDataFrame([(-5, 0), (3, 0), (4, 0), (5, 0), (8_990, 0), (9_100, 0)], "x int, y int")
    found = local_data.local_data(base, delta, ("x",), ("y",), primed)
    assert "unboundedfollowing" not in found._jdf.queryExecution().optimizedPlan().toString().lower()
    got = {r["x"]: (r["low"] and r["low"]["k"]["k0"], r["high"] and r["high"]["k"]["k0"]) for r in found.collect()}
    bases = sorted({3 * i for i in range(3_000)} | (set(got) if primed else set()))
    assert got == {x: (max((b for b in bases if b < x), default=None), min((b for b in bases if b > x), default=None)) for x in got}


def test_a_task_writes_several_small_buckets(spark, tmp_path):
    rows = spark.range(2_000).select(F.col("id").cast("int").alias("x"))
    built = index.build(rows, ("x",), ("x",), str(tmp_path), 20)
    parts = [p.name.split("-")[1] for p in tmp_path.glob("*/_batch=0/_bucket=*/part-*.parquet")]
    assert len(built.buckets) == 100 == len(parts) and len(set(parts)) == 1
    assert built.rows(spark).count() == 2_000 and all(b.high < c.low for b, c in zip(built.buckets, built.buckets[1:]))
