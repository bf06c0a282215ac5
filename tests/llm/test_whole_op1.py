import numpy as np
import pytest
from pyspark.sql import functions as F

from lexdep.llm import quality_rules


def test_all_labels_count(spark):
    """More labelled rows than the former bound of 20,000."""
    ids = spark.range(30_000).withColumnRenamed("id", "doc_id")
    marks = ids.withColumn("quality", (F.col("doc_id") % 3 > 0).cast("int"))
    assert quality_rules.labelled_sample(marks).count() == 30_000
    texts = ids.withColumn("text", F.concat(F.lit("w"), F.col("doc_id").cast("string")))
    own = quality_rules.labelled_sample(marks).where("fold = 0 and quality = 1").count()
    model = quality_rules.fit(texts, marks, 4)
    raw = quality_rules.bucket_counts(texts, 4)
    share = (raw + 0.5) / (raw.sum() + 8)
    held = texts.join(quality_rules.labelled_sample(marks).where("fold = 0 and quality = 1"), "doc_id")
    target = quality_rules.bucket_counts(held, 4)
    assert target.sum() == own > 9_000
    assert model.log_ratio.tolist() == pytest.approx(np.log((target + 4096 * share) / (target.sum() + 4096) / share).tolist())


def test_threshold_equals_the_one_of_all_scores(spark):
    rnd = np.random.default_rng(2)
    for rows in (
        [(float(s), int(s + rnd.normal() > 0)) for s in np.round(rnd.normal(size=500), 2)], [(float(s), 1) for s in rnd.normal(size=700)],
        [(0.5, 1), (0.5, 0)], [(0.25, 1)], [(1.0, 0)], [],
    ):
        score, quality = np.array([s for s, _ in rows]), np.array([q for _, q in rows])
        found = quality_rules.choose_threshold(spark.createDataFrame(rows, "score double, quality int"))
        if not rows or not quality.any():
            want = -np.inf
        elif quality.all():
            want = np.quantile(score, 0.002)
        else:
            values = np.unique(score)
            cuts = np.concatenate(([-np.inf], (values[1:] + values[:-1]) / 2))
            loss = [quality_rules.LOSS_WEIGHT * np.mean(score[quality == 1] < c) + np.mean(score[quality == 0] >= c) for c in cuts]
            want = cuts[np.argmin(np.round(loss, 12))]
        assert found == pytest.approx(want)
