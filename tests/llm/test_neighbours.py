import numpy as np

from graphloom.llm import neighbours


def test_few_vectors_with_many_copies(spark):
    vectors = [[1.0, 0.0], [0.0, 1.0], [3.0, 4.0]]
    rows = [(i, vectors[0 if i % 40 == 0 else 1 if i < 5 else 2]) for i in range(200)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>")
    got = neighbours.nearest(df, every=10).orderBy("query_id", "rank").collect()
    want = []
    for q in range(0, 200, 10):
        near = sorted((float(np.hypot(*np.subtract(rows[q][1], v))), i) for i, v in rows if i != q)
        want += [(q, r + 1, i, s) for r, (s, i) in enumerate(near[:10])]
    assert [(r["query_id"], r["rank"], r["vec_id"], r["score"]) for r in got] == want


def test_recall_with_the_parameters_in_use(spark):
    df = spark.read.parquet("/root/testdata/sf0.01/embeddings.parquet")
    share = neighbours.recall(neighbours.nearest(df), df)
    print("recall", share)
    assert share >= 0.9
