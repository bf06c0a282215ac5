"""Worked examples, properties and whole-method equality of the order-dependency engine."""

import random

import pytest
from pyspark.sql import functions as F

from lexdep.functions.metrics import plan_facts
from lexdep.functions.ordering import check_orderable, normalised
from lexdep.model import OrderDep, places, prefixes
from lexdep.operators import batch, cover, enrich, expand, index, local_data, maintain, prune, verdicts
from lexdep.operators.small import SmallTable, all_lists, enumerate_minimal
from lexdep.operators.sorting import order_by_reduce, reduced_keys
from lexdep.plans import projections as P

ATTRS = "ABCDEFG"
BASE = [(1, 2, 3, 4, 1, 1, 1), (1, 2, 3, 4, 2, 1, 2), (2, 1, 4, 2, 4, 1, 3), (2, 4, 5, 1, 4, 1, 4)]
INSERTS = [(1, 2, 3, 5, 4, 2, 5), (1, 2, 4, 3, 5, 6, 7)]


def od(text):
    left, right = text.split("->")
    return OrderDep(tuple(left), tuple(right))


def frame(spark, rows, attrs=ATTRS):
    return spark.createDataFrame(rows, ", ".join(f"{a} int" for a in attrs))


@pytest.mark.parametrize(
    "text, on_base, with_first, with_both",
    [
        ("AB->CD", "", "split", "both"), ("ABE->CD", "", "", "swap"), ("ABF->CD", "", "", None), ("ABG->CD", "", "", None), ("AB->C", "", "", None), ("E->F", "", "split", "split"),
        ("EB->G", "", "swap", "swap"), ("EFB->G", "", "", ""), ("BA->CD", "swap", None, None), ("AB->DC", "swap", None, None), ("AB->D", "swap", None, None), ("F->G", "split", None, None), ("A->B", "both", None, None),
    ],
)
def test_example_verdicts(spark, text, on_base, with_first, with_both):
    for rows, expected in ((BASE, on_base), (BASE + INSERTS[:1], with_first), (BASE + INSERTS, with_both)):
        if expected is not None:
            found = verdicts.validate_full(frame(spark, rows), [od(text)])[od(text)]
            assert found.reason == expected
            assert found == SmallTable(rows, ATTRS).verdict(od(text))


def test_minimality_readings():
    lists = enumerate_minimal(SmallTable([r[:4] for r in BASE], "ABCD"))
    assert od("AB->CD") in lists
    table = SmallTable([(r[0], r[1], r[2], r[3], r[5]) for r in BASE], "ABCDF")
    assert od("AB->CD") in enumerate_minimal(table) and od("AB->CD") not in enumerate_minimal(table, "strict")


def test_low_against_equal_swap(spark):
    """A swap between the preceding group and the insert's own."""
    base, delta = frame(spark, [(1, 5), (3, 7)], "xy"), frame(spark, [(2, 4)], "xy")
    sess = maintain.Session(base, ("x", "y"), {OrderDep(("x",), ("y",))})
    v = maintain.delta_validate(sess, delta, sess.sigma)[OrderDep(("x",), ("y",))]
    assert v.reason == "swap"


def test_local_data_of_the_example(spark):
    found = local_data.local_data(frame(spark, BASE), frame(spark, INSERTS), ("A", "B"), ("C", "D"), primed=True).collect()
    assert len(found) == 1
    r = found[0]
    assert r["equ"]["n"] == 4 and tuple(r["equ"]["lo"]) == (3, 4) and tuple(r["equ"]["hi"]) == (4, 3)
    assert r["low"] is None and tuple(r["high"]["k"]) == (2, 1)


def test_enrichment_example_and_list_rules():
    found, cut_short = enrich.enrich_od(od("AB->CD"), [od("B->E"), od("C->F")], "paper")
    assert {c.od for c in found} == {od(x) for x in ("AB->CD", "AB->CFD", "AB->CDF", "ABE->CD", "ABE->CFD", "ABE->CDF")} and not cut_short
    assert enrich.enrich_list(("A", "B"), od("B->A")) == {("A", "B")} and enrich.enrich_list(("A", "B"), od("C->D")) == {("A", "B")}
    assert places(tuple("ABAB"), tuple("AB")) == [0, 2] and prefixes(tuple("AB")) == [("A",), ("A", "B")]


def test_expansion_example(spark):
    rows = frame(spark, BASE + INSERTS)
    v = verdicts.validate_full(rows, [od("AB->CD")])[od("AB->CD")]
    assert v.swap_free == 1
    found = expand.repair_by_expansion(rows, v, list("ABCDE"))
    assert found == {od("ABE->C")}
    assert expand.repair_by_expansion(rows, v, list("ABCDE"), expand.ExpandOptions(local_conflict_rows=0)) == found


def random_rows(seed, m, n):
    rnd = random.Random(seed)
    rows = [tuple(rnd.randrange(rnd.choice([2, 3, 4])) for _ in range(m)) for _ in range(n)]
    return [(r[0], r[0] // 2, *r[2:]) for r in rows] if seed % 2 else rows


def test_prefix_lengths_are_the_verdicts_of_all_prefixes():
    for seed in range(30):
        table = SmallTable(random_rows(seed, 4, 6), "abcd")
        for x in all_lists("abcd", 2):
            for y in all_lists([a for a in "abcd" if a not in x]):
                v = table.verdict(OrderDep(x, y))
                for k, part in enumerate(prefixes(y), 1):
                    w = table.verdict(OrderDep(x, part))
                    assert (w.split_free >= k, w.swap_free >= k) == (v.split_free >= k, v.swap_free >= k)


def test_levelwise_search_equals_enumeration():
    for seed in range(25):
        table = SmallTable(random_rows(seed, 4, 5), "abcd")
        for reading in ("list_minimal", "strict"):
            assert batch.discover_small(table, reading).minimal == enumerate_minimal(table, reading)


def test_tie_safe_enrichment_keeps_verdicts():
    hits = 0
    for seed in range(60):
        table = SmallTable(random_rows(seed, 4, 6), "abcd")
        for w in "abcd":
            for v in "abcd":
                step = OrderDep((w,), (v,))
                if v != w and table.verdict(step).reason == "swap":
                    for x in all_lists("abcd", 2):
                        for y in all_lists([a for a in "abcd" if a not in x and a != v], 1):
                            for z in enrich.enrich_list(x, step):
                                hits += z != x
                                assert table.verdict(OrderDep(z, y)).is_valid == table.verdict(OrderDep(x, y)).is_valid
    assert hits > 20


@pytest.mark.parametrize("seed", range(8))
def test_maintenance_equals_discovery(spark, seed):
    rows = random_rows(seed, 4, 7)
    base, delta = rows[:5], rows[5:]
    sess = maintain.Session(frame(spark, base, "abcd"), tuple("abcd"), enumerate_minimal(SmallTable(base, "abcd")))
    for share in (True, False):
        changes = maintain.maintain_ods(sess, frame(spark, delta, "abcd"), share=share)
        after = (sess.sigma - {c.od for c in changes if c.sign == "-"}) | {c.od for c in changes if c.sign == "+"}
        assert after == enumerate_minimal(SmallTable(rows, "abcd"))


def test_maintenance_of_the_calendar(spark, tmp_path):
    """The flagship's known outcome, with indexes; duplicates and an empty batch change nothing; two batches equal one."""
    sf, attrs = "/root/testdata/sf0.001", ("order_day", "order_month", "order_quarter", "order_year", "order_month_of_year")
    base, delta = P.split_base(spark, sf, "orders_cal").select(*attrs), P.split_delta(spark, sf, "orders_cal", True).select(*attrs)
    sigma = batch.discover_batch(base, attrs).minimal
    assert len(sigma) == 25
    fresh = lambda: maintain.Session(base, attrs, set(sigma), [index.build(normalised(base, attrs), (a,), attrs, str(tmp_path), 200) for a in attrs[:4]])
    sess = fresh()
    changes = maintain.maintain_ods(sess, delta)
    assert [sum(c.sign == s for c in changes) for s in "-+"] == [18, 2]
    assert maintain.difference(sess, changes, delta) == (set(), set())
    assert maintain.maintain_ods(sess, base.limit(20)) == [] and maintain.maintain_ods(sess, base.limit(0)) == []
    maintain.apply_delta(sess, changes, delta, batch_id=7)
    again = maintain.apply_delta(sess, changes, delta, batch_id=7)
    assert again.version == 1 and sum(b.rows for b in sess.indexes[0].buckets) == base.count() + delta.count()
    two = fresh()
    for part in (delta.where("order_day % 2 = 0"), delta.where("order_day % 2 = 1")):
        maintain.apply_delta(two, maintain.maintain_ods(two, part), part)
    assert two.sigma == sess.sigma
    assert maintain.delta_sigma(sess, changes).count() == 20 and maintain.sigma_frame(sess).count() == 9
    with pytest.raises(TypeError):
        maintain.maintain_ods(sess, delta.withColumn("order_day", F.col("order_day").cast("string")))
    with pytest.raises(ValueError):
        maintain.maintain_ods(sess, delta.drop("order_day"))


def test_index_reads_only_touched_buckets(spark, tmp_path):
    rows = spark.range(0, 20_000).select(F.col("id").cast("int").alias("x"), (F.col("id") / 10).cast("int").alias("y"))
    for size in (500, 50):  # one and two levels of bounds
        built = index.build(rows, ("x",), ("x", "y"), str(tmp_path), size)
        delta = spark.createDataFrame([(10_000, 1000), (10_001, 1000), (-5, -1)], "x int, y int")
        got = index.fetch_local(spark, built, delta, ("x", "y"))
        assert got.count() < 8 * size and got.where("x between 9999 and 10002").count() == 4
        assert "_bucket" in str(got._jdf.queryExecution().executedPlan()) and "PartitionFilters: [_bucket" in str(got._jdf.queryExecution().executedPlan())
        where = {r["x"]: r["_bucket"] for r in index.numbered(built, delta).collect()}
        own = {r["x"]: r["_bucket"] for r in built.rows(spark).where("x in (10000, 10001, 0)").collect()}
        assert where[10_000] == own[10_000] and where[-5] == own[0]
    assert index.pick([built], ("x", "y")) is built and index.pick([built], ("y",)) is None
    assert sum(b.rows for b in index.compact(built, spark, str(tmp_path), 5000).buckets) == 20_000


def test_cover_is_within_the_bound():
    rnd = random.Random(4)
    for _ in range(30):
        deps = [OrderDep(tuple(rnd.sample("abcde", rnd.randint(1, 3))), ("z",)) for _ in range(5)]
        weights = cover.prefix_weights(deps, 100, {a: rnd.randint(1, 100) for a in "abcde"})
        chosen = {e.prefix for e in cover.choose_cover(deps, weights) if e.is_tight}
        assert all(any(p in chosen for p in prefixes(d.lhs)) for d in deps)
        assert sum(weights[p] for p in chosen) <= max(len(d.lhs) for d in deps) * cover.best_cover_weight(deps, weights) + 1e-9
        assert len(cover.choose_with_budget(deps, weights, len(chosen) + 1)) <= max(len(chosen) + 1, len(chosen))
    assert len(cover.choose_every_lhs(deps)) == len({d.lhs for d in deps})


def test_plans_do_not_gather_data_in_one_task(spark):
    rows = P.project(spark, "/root/testdata/sf0.001", "orders_cal")
    groups = verdicts.key_groups(rows, ("o_orderdate",), [("order_month",)])
    bounds = verdicts.key_bounds(verdicts.bounds_sample(rows), ("o_orderdate",), 8)
    facts = plan_facts(verdicts.range_summaries(groups, ("o_orderdate",), [("order_month",)], bounds))
    assert len(bounds) == 7 and facts["Exchange SinglePartition"] == 0 and facts["CartesianProduct"] == 0
    assert facts["Exchange hashpartitioning"] == 2 and facts["Exchange rangepartitioning"] == 0  # by key, then by range


def test_nulls_nan_zero_and_types(spark):
    dep = OrderDep(("x",), ("y",))
    rows = spark.createDataFrame([(1.0, 1), (None, 5), (float("nan"), 9), (-0.0, 0), (0.0, 0)], "x double, y int")
    assert verdicts.validate_full(rows, [dep])[dep].is_valid
    assert verdicts.validate_full(rows, [dep], nulls="first")[dep].reason == "swap"
    typed = spark.sql("select cast(id as decimal(9,2)) a, date_add(date'2020-01-01', cast(id as int)) b, cast(lpad(id, 3, '0') as binary) c, named_struct('p', id, 'q', 'z') d, array(id) e, id % 2 = 5 f from range(20)")
    deps = [OrderDep((a,), (b,)) for a in "abcde" for b in "abcdef" if a != b]
    assert all(v.is_valid for v in verdicts.validate_full(typed, deps).values())
    assert verdicts.constant_attrs(typed, list("abf")) == ["f"]
    with pytest.raises(TypeError):
        check_orderable(spark.sql("select map('a', 1) m"), ["m"])
    assert verdicts.validate_full(rows.where("false"), [dep])[dep].is_valid


def test_sorting_by_fewer_keys(spark):
    sigma = [od("A->CD"), od("AB->E")]
    assert reduced_keys(list("ACBE"), sigma) == ("A", "B")
    rows = frame(spark, BASE)
    assert [r["G"] for r in order_by_reduce(rows, ["A", "B"], []).collect()] == [r["G"] for r in rows.orderBy("A", "B").collect()]


def test_preparation(spark, sf_dir):
    ranks = P.encode_ranks(P.project(spark, sf_dir, "orders_cal"), "o_totalprice").orderBy("value").collect()
    assert [r["rank"] for r in ranks] == list(range(1, len(ranks) + 1))
    assert P.project_random(frame(spark, BASE), 3, 1, ("A",)).columns[0] == "A"
    base, delta = P.split_sizes(spark.range(10_000), "id", 6_000, 3_000)
    assert abs(base.count() - 6_000) < 300 and abs(delta.count() - 3_000) < 300 and base.join(delta, "id").count() == 0


def test_pruning_needs_prefixes():
    assert prune.keep_minimal([od("A->B"), od("A->BC"), od("CA->D"), od("AB->D")]) == {od("A->BC"), od("CA->D")}
