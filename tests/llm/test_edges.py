"""Nulls, empty and very long texts, ties and repeated rows, empty tables, clashing names: defined results, no crash."""

from lexdep import _tokenizer_assets
import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from lexdep.llm import byte_bpe, byte_sharding, language_id, license_scans, quality_rules, simhash_dedup, source_mixing, syncmer_prints, toxicity, url_filters

CLASH = ["key", "block", "fp", "h", "salt", "bucket", "size", "part", "turn", "twin", "score", "anchor", "trusted", "_doc", "_key", "_source", "_labelled", "_chosen", "_first", "_shard", "draws", "component_id", "gram", "text_bytes"]
PLAIN = "the cat sat on a mat and then it ran off to find some more of the very same kind of food as before "
ROWS = [
    (1, PLAIN, "en", "a"), (1, PLAIN, "en", "a"), (2, PLAIN, "en", "a"), (3, None, "en", None), (4, "", None, "b"), (None, PLAIN + "x", "en", "b"), (None, None, None, None),
    (5, "der hund und die katze " * 3, "de", "b"), (6, "z" * 200_000, "de", "b"), (7, "word " * 30_000, "en", "c"), (8, "   \n\n\t ", "en", "c"), (9, "🙂 123 !!", None, "c"), (10, PLAIN.upper(), "en", "b"),
]


@pytest.fixture(scope="module")
def odd(spark):
    rows = spark.createDataFrame(ROWS, "doc_id long, text string, lang string, source string").withColumn("n_chars", F.length("text").cast("long"))
    return rows.withColumns({c: F.lit(1) for c in CLASH})


@pytest.fixture(scope="module")
def labels(spark):
    return spark.createDataFrame([(1, 1, 0), (2, 1, 1), (5, 0, 0), (7, 0, 1), (None, 1, 1), (10, None, None)], "doc_id long, quality int, toxic int").withColumns({c: F.lit(1) for c in ("score", "fold", "trusted")})


VOCABULARY = lambda: byte_bpe.read_vocabulary(_tokenizer_assets.path("byte_bpe_50k.tiktoken"), _tokenizer_assets.PATTERN)
OPERATORS = {
    "quality": lambda d, l: quality_rules.judge(d, quality_rules.fit(d, l)),
    "language": lambda d, l: language_id.predict(d, language_id.fit(d)),
    "mixing": lambda d, l: source_mixing.mix(z := source_mixing.sized_rows(d), source_mixing.plan(z)),
    "toxicity": lambda d, l: toxicity.score(d, toxicity.fit(d, l)),
    "licenses": lambda d, l: license_scans.scan_licenses(d),
    "prints": lambda d, l: syncmer_prints.fingerprints(d),
    "simhash": lambda d, l: simhash_dedup.near_duplicates(d),
    "sharding": lambda d, l: byte_sharding.shard(d),
    "encoding": lambda d, l: byte_bpe.encode_digest(d, VOCABULARY()),
}


@pytest.mark.parametrize("name", OPERATORS)
def test_every_row_gets_a_result(name, odd, labels):
    found = OPERATORS[name](odd, labels).collect()
    assert sorted((r["doc_id"] is None, r["doc_id"] or 0) for r in found) == sorted((r[0] is None, r[0] or 0) for r in ROWS)


@pytest.mark.parametrize("name", OPERATORS)
def test_empty_tables(name, odd, labels):
    assert OPERATORS[name](odd.where("false"), labels.where("false")).collect() == []
    assert len(OPERATORS[name](odd, labels.where("false")).collect()) == len(ROWS)


def test_repeated_rows_and_nulls(odd, labels):
    by = lambda name: [r.asDict() for r in OPERATORS[name](odd, labels).collect()]
    for name in ("quality", "language", "toxicity", "licenses", "encoding"):
        same = [{k: v for k, v in r.items() if k != "doc_id"} for r in by(name) if r["doc_id"] in (1, 2)]
        assert len(same) == 3 and all(x == same[0] for x in same)
    assert {r["lang_pred"] for r in by("language") if r["doc_id"] in (3, 4, 8, 9)} == {"und"}
    assert {(r["fingerprint"], r["component_id"]) for r in by("simhash") if r["doc_id"] in (3, 4, 8)} == {("0" * 16, 3)}
    assert [r["size"] for r in by("sharding") if r["doc_id"] == 3] == [8]
    assert all(r["n_tokens"] == 0 for r in by("encoding") if r["doc_id"] in (3, 4))


def test_urls(spark):
    rows = [(1, None), (2, ""), (3, "no scheme"), (4, "http://"), (5, "https://A.Example.NET/de/81?x#y"), (5, "https://A.Example.NET/de/81?x#y"), (None, "http://x.net/de/1"), (7, "http://x.org/es/" + "q" * 50_000), (8, "http://h\n.com/en/\n"), (9, "a://b://c/d")]
    pages = spark.createDataFrame(rows, "page_id long, url string").withColumns({c: F.lit("z") for c in ("host", "path", "rule", "score", "gram", "text")})
    found = {r["page_id"]: r for r in url_filters.filter_urls(pages).collect()}
    assert (found[1]["host"], found[1]["path"], found[1]["rule"]) == ("", "", None) and found[5]["rule"] == "example.net/de/8" and found[5]["host"] == "a.example.net"
    assert found[9]["host"] == "b:" and found[9]["path"] == "//c/d" and found[None]["verdict"] == "allow" and found[7]["verdict"] == "block"
    assert url_filters.filter_urls(pages).count() == len(rows) and url_filters.filter_urls(pages.where("false")).collect() == []
    assert {r["verdict"] for r in url_filters.filter_urls(pages.where("page_id = 3")).collect()} == {"allow"}


def test_a_url_of_a_megabyte_takes_linear_time(spark):
    import time

    pages = spark.createDataFrame([(i, u) for i, u in enumerate(["http://x.com/en/a", "http://x.net/de/b", None, None])], "page_id long, url string")

    def seconds(length):
        long = spark.createDataFrame([(9, "http://a.b/" + "abcdefghij" * (length // 10)), (10, "http://a.b/é" + "🙂" * 300)], pages.schema)
        began = time.perf_counter()
        assert url_filters.filter_urls(pages.union(long)).count() == 6
        return time.perf_counter() - began

    seconds(100)
    assert seconds(1_000_000) < 3 * seconds(100) + 30


@pytest.mark.parametrize("stage", range(5))
def test_stages(stage, spark, odd, labels, tmp_path):
    labels.write.parquet(f"{tmp_path}/labels.parquet")
    name, run = corpus_pipeline.STAGES[stage]
    for docs in (odd, odd.where("false")):
        out = run(spark, docs, str(tmp_path))
        rows = out.collect()
        assert stage == 4 or out.columns == odd.columns
        if stage == 2 and rows:
            kept = [r["doc_id"] for r in rows if r["doc_id"] is not None]
            assert sorted(kept) == sorted(set(kept)) and 1 in kept and 2 not in kept and 10 not in kept


def test_pipeline_against_brute_force(spark, sf_dir):
    """The last three stages over what the filters kept: one row of each component, drawn as planned, encoded exactly."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    good = corpus_pipeline.language_stage(spark, corpus_pipeline.quality_stage(spark, docs, sf_dir), sf_dir)
    single = simhash_dedup.keep_one_of_each(good)
    groups = simhash_dedup.near_groups(simhash_dedup.near_fingerprints(good)).groupBy("root").agg(F.min("least.id").alias("least"))
    assert sorted(r["doc_id"] for r in single.collect()) == sorted(r["least"] for r in groups.collect())
    plan = source_mixing.plan(z := source_mixing.sized_rows(single))
    draws = sum(r["draws"] for r in source_mixing.mix(z, plan).collect())
    out = corpus_pipeline.run(spark, sf_dir)
    assert out.count() == draws and out.columns == ["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"]
