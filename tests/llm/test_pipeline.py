"""The pipeline's stages on a small table: each removes what it should and keeps the rest."""

from pyspark.sql import functions as F

import corpus_pipeline


def test_stages(spark, small):
    docs = corpus_pipeline.documents(spark, small)
    seen = {}
    for name, stage in corpus_pipeline.STAGES:
        out = corpus_pipeline.keep_table(stage(spark, docs, small), "t")
        seen[name] = out.count()
        if name != "packing":
            assert out.columns == docs.columns
            assert out.join(docs, "doc_id", "left_anti").count() == 0
        docs = out
    assert 100 < seen["quality_classifier"] <= 200
    assert seen["quality_classifier"] >= seen["exact_dedup"] >= seen["ngram_join"] == seen["suffix_dedup"] <= seen["packing"]
    assert docs.groupBy("sequence_id").agg(F.sum("length").alias("n")).filter("n > 4096").count() == 0
