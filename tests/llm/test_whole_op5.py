"""Disguises of any length."""

from lexdep.llm import toxicity


def test_op5_long_disguises(spark):
    sf = "/root/testdata/sf0.01"
    model = toxicity.fit(spark.read.parquet(f"{sf}/documents.parquet"), spark.read.parquet(f"{sf}/labels.parquet"))
    stretched, spaced = "st" + "u" * 60 + "pid", " ".join("youareastupidloserandamoronofthetrash")
    assert len(stretched) > 60 and {"stupid", "loser"} <= set(toxicity.viterbi(spaced, model.log_chance).split())
    assert toxicity.viterbi("s t u u u p i d", model.log_chance) == "stupid" and toxicity.viterbi("l o s e r", model.log_chance) == "loser"
    texts = [(1, f"they said {stretched} to them"), (2, spaced), (3, "they said that to them")]
    scored = {r["doc_id"]: r["predicted"] for r in toxicity.score(spark.createDataFrame(texts, "doc_id long, text string"), model).collect()}
    assert scored == {1: 1, 2: 1, 3: 0}
