"""The pipeline's decisions, stage by stage, on the smallest tables."""

import corpus_pipeline as pipe
from deid_engine.llm import decontaminate, jaccard, langid


def test_stages(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    assert len(pipe.STAGES) == 5
    one = pipe.language_id(spark, docs, sf)
    assert one.columns == docs.columns and one.count() == langid.identify(docs).where("lang_pred <> 'und' AND score >= 0.2").count()
    two = pipe.ngram_jaccard(spark, docs, sf).cache()
    classes = jaccard.similarity_join(docs)
    assert {r["doc_id"] for r in two.collect()} == {r["class_id"] for r in classes.collect()}
    three = pipe.benchmark_leaks(spark, docs, sf)
    bad = decontaminate.contamination(docs, spark.read.parquet(f"{sf}/benchmark.parquet")).where("contaminated")
    assert three.count() == docs.count() - bad.count()
    four = pipe.personal_data(spark, docs, sf)
    assert four.count() == docs.count() and four.where("text LIKE '%[EMAIL]%'").count() > 0
    assert pipe.packing(spark, docs, sf).select("doc_id").distinct().count() == docs.count()
