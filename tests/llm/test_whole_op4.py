"""What op4 takes is what the splitting tree deals."""

from lexdep.llm import source_mixing


def test_op4_takes_what_the_tree_deals(spark, sf_dir):
    sized = source_mixing.sized_rows(spark.read.parquet(f"{sf_dir}/documents.parquet"))
    plan = source_mixing.plan(sized, 4)
    rows = source_mixing.mix(sized, plan, 5).collect()
    assert all(r["taken"] == r["size"] * len(r["shards"]) and r["draws"] == len(r["shards"]) for r in rows)
    ends = {(source, c): e for source, c, e in source_mixing.shard_table(plan, 5)}
    sources = {r["doc_id"]: r["source"] for r in sized.collect()}
    assert {s for r in rows for s in r["shards"]} == set(range(5))
    for r in rows:
        for c, shard in enumerate(r["shards"]):
            run = [0, *ends[sources[r["doc_id"]], c]]
            assert run[shard] <= r["block"] < run[shard + 1]


def test_materialised_shards_are_those_of_the_tree(spark, sf_dir):
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    sized = source_mixing.sized_rows(docs)
    plan = source_mixing.plan(sized, 4)
    dealt = sorted((r["doc_id"], s) for r in source_mixing.mix(sized, plan, 5).collect() for s in r["shards"])
    found = source_mixing.materialise(docs, plan, 5, "shard")
    assert found.columns == [*docs.columns, "shard"] and sorted((r["doc_id"], r["shard"]) for r in found.collect()) == dealt
    blocks = {}
    for r in source_mixing.mix(sized, plan, 5).collect():
        for c, s in enumerate(r["shards"]):
            blocks.setdefault((r["source_size"], r["target"], c, r["block"]), set()).add(s)
    assert all(len(own) == 1 for own in blocks.values())  # no block goes to two shards
