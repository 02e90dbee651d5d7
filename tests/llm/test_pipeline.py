import corpus_pipeline


def test_stages_take_effect(spark):
    sf = "/root/testdata/sf0.001"
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    columns, counts = docs.columns, [docs.count()]
    for name, stage in corpus_pipeline.STAGES[:4]:
        docs = stage(spark, docs, sf).cache()
        assert docs.columns == columns, name
        counts.append(docs.count())
    assert counts[1] < counts[0] and counts[2] == counts[1] and counts[3] < counts[2]
    last = corpus_pipeline.STAGES[4][1](spark, docs, sf)
    assert last.count() == counts[4] and last.where("not parity").count() == 0
