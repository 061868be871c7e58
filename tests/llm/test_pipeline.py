"""The pipeline's stages, each held against its own input."""

import corpus_pipeline
from ranklens.llm import mixing, triejoin


def test_stages_on_given_tables(spark):
    sf_dir = "/root/testdata/sf0.001"
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    good = corpus_pipeline.quality_rules(spark, docs, sf_dir).cache()
    assert good.columns == docs.columns and good.exceptAll(docs).isEmpty() and 0 < good.count() < docs.count()
    alone = corpus_pipeline.near_duplicates(spark, good, sf_dir).cache()
    groups = triejoin.shingle_components(good, 5, 80, 100).select("component_id").distinct().count()
    assert alone.count() == groups and alone.columns == docs.columns
    mixed = corpus_pipeline.source_mix(spark, alone, sf_dir).cache()
    assert mixed.count() == mixing.mix(alone).agg({"copies": "sum"}).first()[0]
    packed = corpus_pipeline.best_two_fit(spark, mixed, sf_dir)
    assert packed.where("piece = 0").count() == mixed.count()
    assert corpus_pipeline.run(spark, sf_dir).count() == packed.count()


def test_near_duplicates_with_repeated_ids(spark):
    docs = spark.createDataFrame([(1, "a b c d e f g"), (1, "a b c d e f g"), (2, "a b c d e f g"), (3, None), (None, "x y z"), (4, "q")], "doc_id long, text string")
    got = corpus_pipeline.near_duplicates(spark, docs, "")
    assert sorted((r.doc_id for r in got.collect()), key=repr) == [1, 3, 4, None]
