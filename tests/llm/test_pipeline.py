import corpus_pipeline


def test_stages_and_run(spark, sf_dir):
    assert [n for n, _ in corpus_pipeline.STAGES] == ["language", "near_duplicates", "decontaminate", "mix", "shard"]
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for _, stage in corpus_pipeline.STAGES[:-1]:
        out = stage(spark, docs, sf_dir)
        assert out.columns == docs.columns
        docs = out
    once = sorted(map(tuple, corpus_pipeline.run(spark, sf_dir).select("doc_id", "shard").collect()), key=str)
    assert once and once == sorted(map(tuple, corpus_pipeline.run(spark, sf_dir).select("doc_id", "shard").collect()), key=str)
