import corpus_pipeline


def test_stages_run_in_order_and_keep_columns(spark):
    sf = "/root/testdata/sf0.001"
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    for name, stage in corpus_pipeline.STAGES[:3]:
        out = stage(spark, docs, sf)
        assert out.columns == docs.columns, name
    out = corpus_pipeline.run(spark, sf)
    rows = out.collect()
    assert rows and all(r.n_tokens == len(r.token_ids) for r in rows)


def test_empty_table(spark):
    docs = spark.read.parquet("/root/testdata/sf0.001/documents.parquet").limit(0)
    for _, stage in corpus_pipeline.STAGES:
        assert stage(spark, docs, "").count() == 0
