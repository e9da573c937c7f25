import corpus_pipeline


def test_stages_keep_columns_and_clean_documents(spark):
    sf = "/root/testdata/sf0.001"
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    good = {r.doc_id for r in spark.read.parquet(f"{sf}/labels.parquet").filter("quality = 1").collect()}
    for name, stage in corpus_pipeline.STAGES[:3]:
        new = stage(spark, docs, sf)
        assert new.columns == docs.columns, name
        docs = corpus_pipeline.stored(new, name)
    assert len(good & {r.doc_id for r in docs.collect()}) >= 0.98 * len(good)
    assert corpus_pipeline.run(spark, sf).count() > 0
