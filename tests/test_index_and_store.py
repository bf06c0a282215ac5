"""Indexes over nulls, prefixes, frequent keys and many appends; sessions that survive a restart; locality and sharing as properties."""

import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from lexdep.model import OrderDep, prefixes
from lexdep.operators import batch, enrich, expand, index, local_data, maintain, small, verdicts
from lexdep.operators.small import CodedTable, SmallTable, all_lists, enumerate_minimal
from lexdep.plans import projections as P
from lexdep.streaming import monitors
from lexdep.streaming.store import SessionStore
from tests.test_dependencies import frame, od, random_rows


def test_an_index_obeys_the_null_rule(spark, tmp_path):
    dep = OrderDep(("x",), ("y",))
    base, delta = spark.createDataFrame([(1, None), (2, 5), (3, 7)], "x int, y int"), spark.createDataFrame([(1, 2), (None, 9)], "x int, y int")
    for nulls in ("drop", "first"):
        plain = maintain.Session(base, ("x", "y"), {dep}, nulls=nulls)
        indexed = maintain.Session(base, ("x", "y"), {dep}, [index.build(base, ("x",), ("x", "y"), str(tmp_path), 1, nulls)], nulls=nulls)
        assert maintain.maintain_ods(plain, delta) == maintain.maintain_ods(indexed, delta)
        after = index.append(indexed.indexes[0], delta)
        assert after.rows(spark).count() == (3 if nulls == "drop" else 5) and indexed.indexes[0].rows(spark).count() == (2 if nulls == "drop" else 3)
    with pytest.raises(ValueError):
        maintain.Session(base, ("x", "y"), {dep}, [index.build(base, ("x",), ("x", "y"), str(tmp_path), 1, "first")])


def test_an_index_serves_its_prefixes(spark, tmp_path):
    rows = [(a, b, a // 2, b) for a in range(12) for b in range(7)]
    base = frame(spark, rows, "abcd")
    delta = frame(spark, [(3, 9, 1, 9), (20, 0, 10, 0), (7, -1, 2, -1)], "abcd")
    built = index.build(base, ("a", "b"), tuple("abcd"), str(tmp_path), 5)
    deps = [od("a->c"), od("ab->d"), od("ab->c"), od("abd->c"), od("a->cb")]
    assert index.pick([built], ("a",)) is built and index.pick([built], ("b",)) is None
    whole = verdicts.validate_full(base.union(delta), deps)
    for gathered in (True, False):
        sess = maintain.Session(base, tuple("abcd"), set(deps), [built])
        local = maintain.LocalData(sess, delta, gathered)
        held = [x for x in deps if verdicts.validate_full(base, [x])[x].is_valid]
        found = maintain.delta_validate(sess, delta, held, local)
        assert len(held) >= 3 and all((found[x].is_valid, found[x].reason) == (whole[x].is_valid, whole[x].reason) for x in held)
        assert sess.metrics.counters.get("base_scans", 0) == 0
    assert len(index.touched_buckets(built, delta, 1)) < len(built.buckets)


@pytest.mark.parametrize("size", [40, 3])
def test_a_frequent_key_fills_several_buckets(spark, tmp_path, size):
    rows = spark.range(900).select(F.when(F.col("id") < 600, 5).otherwise(F.col("id") % 11).cast("int").alias("x"), F.col("id").cast("int").alias("y"))
    built = index.build(rows, ("x",), ("x", "y"), str(tmp_path), size)
    assert max(b.rows for b in built.buckets) <= 8 * size and sum(b.low == b.high == (5,) for b in built.buckets) > 5
    for value, near in ((5, {4, 5, 6}), (6, {5, 6, 7}), (100, {10})):
        delta = spark.createDataFrame([(value, -1)], "x int, y int")
        got = index.fetch_local(spark, built, delta, ("x", "y"))
        equal = rows.where(F.col("x") == value)
        assert got.where(F.col("x") == value).exceptAll(equal).count() == 0 and got.where(F.col("x") == value).count() == equal.count()
        assert near <= {r["x"] for r in got.select("x").distinct().collect()}


def test_appends_are_batches_and_end_in_a_compaction(spark, tmp_path, monkeypatch):
    monkeypatch.setattr(index, "MOST_APPENDS", 3)
    rows = spark.range(200).select(F.col("id").cast("int").alias("x"))
    built = index.build(rows, ("x",), ("x",), str(tmp_path), 20)
    more = [spark.range(200 + 10 * i, 210 + 10 * i).select(F.col("id").cast("int").alias("x")) for i in range(3)]
    one = index.append(built, more[0], str(tmp_path))
    again = index.append(built, more[0], str(tmp_path))  # the batch comes again
    assert one.appends == again.appends == 1 and again.rows(spark).count() == 210 == sum(b.rows for b in again.buckets)
    assert index.described(spark, index.describe(again)).buckets == again.buckets
    last = index.append(index.append(again, more[1], str(tmp_path)), more[2], str(tmp_path))
    assert last.path != built.path and last.appends == 0 and last.rows(spark).count() == 230 and max(b.rows for b in last.buckets) <= 60
    assert index.append(built, rows.where("false")) is built and index.size_bytes(spark, built) > 0
    grown = index.append(built, spark.range(150, 400).select(F.col("id").cast("int").alias("x")), str(tmp_path))
    assert grown.path != built.path


def test_a_stream_goes_on_after_a_restart(spark, sf_dir, tmp_path, monkeypatch):
    attrs = ("event_id", "ts", "event_day", "value_band")
    base, delta = P.split_base(spark, sf_dir, "events").select(*attrs), P.split_delta(spark, sf_dir, "events", True).select(*attrs)
    sigma = batch.discover_batch(base, attrs).minimal
    store = SessionStore(spark, f"{tmp_path}/store")
    first = store.create(maintain.Session(base, attrs, set(sigma), [index.build(base, ("event_id",), attrs, str(tmp_path), 200)]))
    assert first.base.count() == base.count()
    source = lambda: spark.readStream.schema(delta.schema).parquet(f"{tmp_path}/inserts")
    delta.where("event_id % 20 = 9").coalesce(1).write.parquet(f"{tmp_path}/inserts")
    # the first batch fails between the index files and the manifest
    commit = SessionStore._commit
    monkeypatch.setattr(SessionStore, "_commit", lambda *a: (_ for _ in ()).throw(OSError("lost")))
    with pytest.raises(Exception, match="lost"):
        monitors.maintain_stream(source(), None, f"{tmp_path}/checkpoint", store).awaitTermination(300)
    monkeypatch.setattr(SessionStore, "_commit", commit)
    assert SessionStore(spark, f"{tmp_path}/store").load().version == 0
    monitors.maintain_stream(source(), None, f"{tmp_path}/checkpoint", SessionStore(spark, f"{tmp_path}/store")).awaitTermination(300)
    delta.where("event_id % 20 = 19").coalesce(1).write.mode("append").parquet(f"{tmp_path}/inserts")
    monitors.maintain_stream(source(), None, f"{tmp_path}/checkpoint", SessionStore(spark, f"{tmp_path}/store")).awaitTermination(300)
    last = SessionStore(spark, f"{tmp_path}/store").load()
    assert last.version == 2 and last.sigma == batch.rediscover(base, delta, attrs).minimal
    assert last.base.count() == base.count() + delta.count() == last.indexes[0].rows(spark).count()
    assert store.apply(last, [], delta, max(last.seen_batches)) is last


def test_coded_tables_judge_as_spark_does(spark):
    rnd = random.Random(3)
    rows = [(rnd.choice([None, 1.5, float("nan"), -0.0, 0.0]), rnd.choice(["b", "a", "é", ""]), rnd.randrange(3), rnd.random() < 0.5, rnd.randrange(40)) for _ in range(60)]
    table = spark.createDataFrame(rows, "a double, b string, c int, d boolean, e bigint").withColumn("f", F.date_add(F.lit("2020-01-01").cast("date"), F.col("e").cast("int")))
    from lexdep.functions.ordering import normalised

    for nulls in ("drop", "first"):
        rows = normalised(table, list("abcdef"), nulls).withColumn("new", F.col("e") % 5 == 0)
        deps = [OrderDep(x, y) for x in all_lists("abc", 2) for y in all_lists("def", 2)] + [od("e->f"), od("f->e"), od("ea->fb")]
        coded = small.gather(rows, list("abcdef"), "new")
        assert small.judge_coded(spark, coded, deps) == verdicts.judge(rows, deps, "new")
    monkey = small.DRIVER_WORK
    small.DRIVER_WORK = 0
    try:
        assert small.judge_coded(spark, coded, deps) == verdicts.judge(rows, deps, "new")
    finally:
        small.DRIVER_WORK = monkey
    assert small.gather(rows, list("abc"), count=small.GATHER_ROWS + 1) is None and not small.codable(spark.sql("select array(1) a"), ["a"])
    wide = CodedTable({a: np.arange(50) * 10**8 * (1 + i % 2) % 999999937 for i, a in enumerate("abcdefgh")})
    assert wide.verdict(OrderDep(tuple("abcd"), tuple("efgh"))) == SmallTable(list(zip(*(wide.codes[a].tolist() for a in "abcdefgh"))), "abcdefgh").verdict(OrderDep(tuple("abcd"), tuple("efgh")))


def test_the_guard_on_the_base(spark):
    base, delta = frame(spark, [(1, 5), (2, 4)], "xy"), frame(spark, [(3, 9)], "xy")
    sess, dep = maintain.Session(base, ("x", "y"), {od("x->y")}), [od("x->y")]
    assert maintain.delta_validate(sess, delta, dep)[dep[0]].is_valid  # only what the insert touches
    with pytest.raises(ValueError, match="x->y"):
        maintain.delta_validate(sess, delta, dep, assume_valid_on_base=False)


@pytest.mark.parametrize("seed", range(3))
def test_rows_or_dependencies_dealt_give_one_change(spark, seed):
    rows = random_rows(seed, 4, 9)
    sess = maintain.Session(frame(spark, rows[:6], "abcd"), tuple("abcd"), enumerate_minimal(SmallTable(rows[:6], "abcd")))
    delta = frame(spark, rows[6:], "abcd")
    assert maintain.maintain_ods(sess, delta, gathered=False) == maintain.maintain_ods(sess, delta)


def test_one_insert(spark):
    for seed in range(4):
        rows = random_rows(seed, 4, 6)
        sess = maintain.Session(frame(spark, rows[:5], "abcd"), tuple("abcd"), enumerate_minimal(SmallTable(rows[:5], "abcd")))
        assert maintain.applied(sess.sigma, maintain.maintain_ods(sess, frame(spark, rows[5:], "abcd"))) == enumerate_minimal(SmallTable(rows, "abcd"))


def test_enriched_dependencies_hold_on_the_base_and_are_not_minimal_there():
    """Whatever of the minimal ones breaks, single-step variants hold on the base, and none but the origin is minimal there."""
    met = 0
    for seed in range(150):
        table = SmallTable(random_rows(seed, 4, 5), "abcd")
        sigma = enumerate_minimal(table)
        for origin in sigma:
            for c in enrich.enrich_od(origin, sigma, "paper")[0]:
                if c.od != origin and not set(c.od.lhs) & set(c.od.rhs) and len(set(c.od.lhs)) == len(c.od.lhs) and len(set(c.od.rhs)) == len(c.od.rhs):
                    met += 1
                    assert table.verdict(c.od).is_valid and c.od not in sigma
    assert met > 30


def test_right_sides_share_verdicts_too():
    met = 0
    for seed in range(60):
        table = SmallTable(random_rows(seed, 4, 6), "abcd")
        for w in "abcd":
            for v in "abcd":
                step = table.verdict(OrderDep((w,), (v,)))
                if w != v and step.reason == "swap":
                    for x in all_lists([a for a in "abcd" if a not in (w, v)], 1):
                        origin = OrderDep(x, (w,))
                        made = [c for c in enrich.enrich_od(origin, [step.od], "closed")[0] if c.od.lhs == x]
                        for od_, source in maintain.share_by_tie_safety([step], made, rhs=True).items():
                            met += 1
                            # v follows w wherever w decides; ties on w are ties on v
                            assert table.verdict(od_).is_valid == table.verdict(source).is_valid
    assert met > 20


def test_local_data_of_longer_lists_lie_in_those_of_their_prefixes(spark):
    rows = [tuple(random.Random(s).randrange(4) for _ in range(3)) for s in range(80)]
    base, delta = frame(spark, rows[:60], "abc"), frame(spark, rows[60:], "abc")
    names = list("abc")
    near = {}
    for lhs in (("a",), ("a", "b"), ("a", "b", "c")):
        groups = set()
        for r in local_data.local_data(base, delta, lhs, ("c",)).collect():
            groups |= {tuple(part["k"]) for part in (r["equ"], r["low"], r["high"]) if part}
        near[lhs] = {row for row in rows[:60] if tuple(row[names.index(a)] for a in lhs) in groups}
    assert near["a", "b", "c"] <= near["a", "b"] <= near[("a",)]


def test_gathered_and_spread_expansions_agree(spark):
    rows = random_rows(3, 5, 30)
    table, df = SmallTable(rows, "abcde"), frame(spark, rows, "abcde")
    for dep in (od("a->bc"), od("c->d"), od("b->e")):
        v = table.verdict(dep)
        options = expand.ExpandOptions(local_conflict_rows=0)
        assert expand.repair_by_expansion(table, v, list("abcde")) == expand.repair_by_expansion(df, v, list("abcde"), options)
    assert prefixes(("a", "b"))


def test_views_for_sql(spark):
    from lexdep.plans import views

    base, delta = frame(spark, [(1, 5, 1), (3, 7, 2)], "xyr"), frame(spark, [(2, 4, 3), (3, 8, 4)], "xyr")
    sess = maintain.Session(base, ("x", "y"), {od("x->y")})
    changes = maintain.maintain_ods(sess, delta.select("x", "y"))
    assert views.register(sess, changes, delta, "r") == [f"lexdep_{v}" for v in ("sigma", "delta_sigma", "metrics", "violations")]
    assert [tuple(r) for r in spark.sql("select sign, od_id, reason from lexdep_delta_sigma").collect()] == [("-", "x->y", "both")]
    assert {tuple(r) for r in spark.sql("select kind, left_rid, right_rid from lexdep_violations").collect()} == {("split", "2", "4"), ("swap", "1", "3")}
