"""The threshold of op2 comes from held-out trusted rows alone."""

import random

from pyspark.sql import functions as F

from partflow.llm import kneser_ney


def test_threshold_is_a_held_out_score(spark):
    rnd = random.Random(4)
    docs = spark.createDataFrame([(i, "en", " ".join(rnd.choice(["alpha", "beta", "gamma", "delta"]) for _ in range(30))) for i in range(60)], "doc_id long, lang string, text string")
    labels = spark.createDataFrame([(i, 1, 0) for i in range(60)], "doc_id long, quality int, toxic int")
    rows = kneser_ney.classify(docs, labels, order=3).join(kneser_ney.trusted(labels), "doc_id").where(F.col("held_out")).collect()
    assert len(rows) > 3 and {r["threshold"] for r in rows} == {max(r["score"] for r in rows)}
