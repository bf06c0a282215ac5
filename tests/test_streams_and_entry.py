"""Streams, list functions, sources and the driver's entry points."""

import subprocess
import sys
from pathlib import Path

from pyspark.sql import functions as F

from lexdep.functions.list_udfs import EnrichedLists, lcp, lcp_min
from lexdep.functions.shipping import ship
from lexdep.operators import batch, maintain
from lexdep.plans import projections as P
from lexdep.sources.tables import read_delta_files, read_sigma, write_sigma
from lexdep.streaming import monitors

REPO = Path(__file__).resolve().parent.parent


def test_stream_of_inserts_equals_one_batch(spark, sf_dir, tmp_path):
    attrs = ("event_id", "ts", "event_day", "value_band")
    base, delta = P.split_base(spark, sf_dir, "events").select(*attrs), P.split_delta(spark, sf_dir, "events", True).select(*attrs)
    delta.repartition(2).write.parquet(f"{tmp_path}/inserts")
    sigma = batch.discover_batch(base, attrs).minimal
    sess = maintain.Session(base, attrs, set(sigma))
    source = spark.readStream.schema(delta.schema).option("maxFilesPerTrigger", 1).parquet(f"{tmp_path}/inserts")
    monitors.maintain_stream(source, sess, f"{tmp_path}/checkpoint").awaitTermination(300)
    assert sess.sigma == batch.rediscover(base, delta, attrs).minimal and len(sess.seen_batches) == 2


def test_monitors_on_streams(spark, sf_dir, tmp_path):
    events = spark.read.parquet(f"{sf_dir}/events.parquet").withColumn("ts", F.col("ts").cast("timestamp"))
    events.coalesce(1).write.parquet(f"{tmp_path}/events")
    stream = lambda: spark.readStream.schema(events.schema).parquet(f"{tmp_path}/events")

    def run(df, name):
        df.writeStream.format("memory").queryName(name).outputMode("append").trigger(availableNow=True).start().awaitTermination(120)
        return spark.table(name)

    monitored = run(monitors.order_monitor(stream(), "user_id", "event_id", "value"), "monitored")
    assert monitored.count() == events.count() and monitored.where("swapped").count() > 0
    windows = run(monitors.window_violations(stream().withColumn("flag", F.col("value") > 50), "ts", "flag", "1 hour", delay="10 minutes"), "windows")
    whole = monitors.window_violations(events.withColumn("flag", F.col("value") > 50), "ts", "flag", "1 hour")
    assert windows.exceptAll(whole).count() == 0 and windows.count() >= whole.count() - 2
    sessions = run(monitors.session_activity(stream(), "ts", "user_id", "30 minutes", "10 minutes"), "sessions")
    assert sessions.exceptAll(monitors.session_activity(events, "ts", "user_id", "30 minutes")).count() == 0 and sessions.count() > 0
    on_time, late = monitors.late_split(events, "ts", events.agg(F.percentile_approx("ts", 0.5)).first()[0])
    assert on_time.count() + late.count() == events.count()


def test_list_functions(spark):
    ship(spark)
    rows = spark.createDataFrame([(["a", "b"], ["a", "c"]), (["x"], ["x"])], "x array<string>, y array<string>")
    assert [r[0] for r in rows.select(lcp(F.col("x"), F.col("y"))).collect()] == [1, 1]
    assert rows.agg(lcp_min("x", "y")).first()[0] == 1
    spark.udtf.register("enriched", EnrichedLists)
    assert {tuple(r[0]) for r in spark.sql("select * from enriched(array('A','B'), array('B'), array('E'))").collect()} == {("A", "B"), ("A", "B", "E")}


def test_formats_and_versions(spark, sf_dir, tmp_path):
    orders = spark.read.parquet(f"{sf_dir}/orders.parquet").select("o_orderkey", "o_totalprice", "o_orderstatus")
    for fmt in ("csv", "json", "orc", "parquet"):
        writer = orders.write.option("header", True)
        writer.format(fmt).save(f"{tmp_path}/{fmt}")
        assert read_delta_files(spark, f"{tmp_path}/{fmt}", orders.schema, fmt).exceptAll(orders).count() == 0
    for version in (1, 2):
        write_sigma(orders.limit(version), f"{tmp_path}/sigma", version)
    assert read_sigma(spark, f"{tmp_path}/sigma").count() == 2


def test_entry_without_the_subpackage(tmp_path):
    """The entry point imports and offers the engine's queries where the other folders are absent."""
    import shutil

    shutil.copytree(REPO / "lexdep", tmp_path / "lexdep", ignore=shutil.ignore_patterns("llm", "__pycache__"))
    shutil.copy(REPO / "__spark_entry__.py", tmp_path)
    code = "import __spark_entry__ as e; q, o = e.queries(), e.oracle_sql(); assert not any(k.startswith('op1') or k == 'pipeline' for k in q) and set(o) <= set(q) and len(q) > 80"
    subprocess.run([sys.executable, "-c", code], cwd=tmp_path, check=True, env={"PATH": "/usr/bin:/bin", "PYTHONPATH": str(tmp_path)})


def test_entry(spark):
    sys.path.insert(0, str(REPO))
    import __spark_entry__ as entry

    assert entry.entry(spark).count() == 20 and set(entry.oracle_sql()) <= set(entry.queries())
