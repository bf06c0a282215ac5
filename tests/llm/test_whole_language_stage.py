"""The language stage rejects what is in no learned language."""

import random
import string

from pyspark.sql import functions as F

import corpus_pipeline


def test_language_stage_rejects_noise_and_unlearned_languages(spark, sf_dir):
    random.seed(1)
    draw = lambda letters, n: "".join(random.choice(letters) for _ in range(n))
    strange = [
        draw("0123456789abcdef", 300), draw("asdfjkl;qweruiop ", 300), " ".join(draw(string.ascii_lowercase, random.randint(2, 9)) for _ in range(60)),
        "Kaikki ihmiset syntyvät vapaina ja tasavertaisina arvoltaan ja oikeuksiltaan heille on annettu järki ja omatunto ja heidän on toimittava toisiaan kohtaan veljeyden hengessä",
        "Wszyscy ludzie rodzą się wolni i równi pod względem swej godności i swych praw są oni obdarzeni rozumem i sumieniem i powinni postępować wobec innych w duchu braterstwa",
        "Все люди рождаются свободными и равными в своем достоинстве и правах они наделены разумом и совестью",
    ]
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet").select("doc_id", "text", "lang")
    good = corpus_pipeline.quality_stage(spark, spark.read.parquet("/root/testdata/sf0.01/documents.parquet"), "/root/testdata/sf0.01").select("doc_id", "text", "lang")
    added = spark.createDataFrame([(-1 - i, t, None) for i, t in enumerate(strange)], docs.schema)
    kept = {r["doc_id"] for r in corpus_pipeline.language_stage(spark, good.union(added), sf_dir).collect()}
    assert kept == {r["doc_id"] for r in good.where(F.col("text").rlike("[a-zA-Z]")).collect()}
