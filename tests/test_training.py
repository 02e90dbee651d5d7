import numpy as np
import pytest

from graphloom.operators import layers as L
from graphloom.operators import shared
from graphloom.sources.graphs import Graph


def small(seed=3, n=14):
    rng = np.random.default_rng(seed)
    pairs = {(int(a), int(b)) for a, b in rng.integers(0, n - 1, (24, 2)) if a != b}  # the last node has no arc
    arcs = sorted(pairs | {(b, a) for a, b in pairs})
    src, dst = np.array(arcs).T
    return rng, rng.normal(size=(n, 5)), src, dst


@pytest.mark.parametrize("model", L.MODELS)
@pytest.mark.parametrize("last", [False, True])
def test_gradients_by_differences(model, last):
    rng, h, src, dst = small()
    w = L.start_weights(model, 5, 4, 4, 2, heads=2)[0] if not last else L.start_weights(model, 5, 4, 3, 1, heads=2)[0]
    w["bias"] = rng.normal(size=w["bias"].shape)
    degree = np.bincount(dst, minlength=len(h)).astype(float)
    own = np.array([0, 3, 4, 9, 13])
    inside = np.isin(dst, own)
    piece = lambda x: L.Piece(x, degree, own, src[inside], dst[inside])
    g = rng.normal(size=L.forward(model, w, piece(h), last).shape)
    value = lambda x: float((L.forward(model, w, piece(x), last) * g).sum())
    back, grads = L.backward(model, w, piece(h), g, last)
    eps = 1e-6
    for at in np.ndindex(h.shape):
        up, down = h.copy(), h.copy()
        up[at] += eps
        down[at] -= eps
        assert abs((value(up) - value(down)) / (2 * eps) - back[at]) < 1e-5
    for n, v in w.items():
        for at in np.ndindex(v.shape):
            keep = v[at]
            v[at] = keep + eps
            high = value(h)
            v[at] = keep - eps
            low = value(h)
            v[at] = keep
            assert abs((high - low) / (2 * eps) - grads[n][at]) < 1e-5, n


@pytest.mark.parametrize("model,sync,average", [("mean", "epoch", "gradients"), ("conv", "layer", "gradients"), ("attention", "layer", "gradients"), ("conv", "epoch", "parameters")])
def test_shared_in_bins_equals_one_worker(spark, model, sync, average):
    rng, h, src, dst = small(8)
    n = len(h)
    label = np.where(np.arange(n) % 5 == 4, -1, rng.integers(0, 3, n))
    split = np.array([0, 0, 2, 0, 1, 0, 2] * 2)
    g = Graph(spark.createDataFrame([(i,) for i in range(n)], "node_id long"), spark.createDataFrame(list(zip(src.tolist(), dst.tolist())), "src long, dst long"))
    features = spark.createDataFrame([(i, h[i].tolist()) for i in range(n)], "node_id long, h array<double>")
    labels = spark.createDataFrame([(i, None if label[i] < 0 else int(label[i]), int(split[i])) for i in range(n)], "node_id long, label int, split int")
    parts = spark.createDataFrame([(i, i % 3) for i in range(n)], "node_id long, part_id int")
    plain = average == "parameters"  # under plain steps both averages are the same
    options = dict(model=model, epochs=2, hidden=4, heads=2, rate=0.1, plain=plain)
    got = shared.fit(g, features, labels, parts, 3, 5, bin_size=2, sync=sync, average=average, **options)
    want = shared.fit_alone(h, src, dst, label, split, 3, **options)
    assert np.allclose([x[1] for x in got.history], [x[1] for x in want.history], atol=1e-9)
    assert [x[3] for x in got.history] == pytest.approx([x[3] for x in want.history])
    for a, b in zip(got.weights, want.weights):
        assert all(np.allclose(a[k], b[k], atol=1e-9) for k in b)


def test_compared_trainers_run_on_spark_in_bins(spark, monkeypatch):
    from pyspark.sql import DataFrame

    from graphloom.operators import train

    rng, h, src, dst = small(5)
    n = len(h)
    label = np.where(np.arange(n) % 5 == 4, -1, rng.integers(0, 3, n))
    split, part = np.array([0, 0, 2, 0, 1, 0, 2] * 2), np.arange(n) % 3
    nodes = spark.createDataFrame([(i,) for i in range(n)], "node_id long")
    graph = Graph(nodes, spark.createDataFrame([*zip(src.tolist(), dst.tolist()), (0, n + 7)], "src long, dst long"))  # an arc to no node
    features = spark.createDataFrame([(i, h[i].tolist()) for i in range(n)], "node_id long, h array<double>")
    labels = spark.createDataFrame([(i, None if label[i] < 0 else int(label[i]), int(split[i])) for i in range(n)], "node_id long, label int, split int")
    parts = spark.createDataFrame([(i, int(part[i])) for i in range(n)], "node_id long, part_id int")

    def no_graph_on_the_driver(*_):
        raise AssertionError("the graph came to the driver")

    monkeypatch.setattr(DataFrame, "toArrow", no_graph_on_the_driver)
    train_n = int(((split == 0) & (label >= 0)).sum())
    got = train.curves(graph, features, labels, parts, 3, epochs=3, hidden=4, rate=0.1, bin_size=2, batch=train_n, fanouts=(99, 99)).collect()
    by = {k: sorted(r[1:] for r in got if r["trainer"] == k) for k in train.TRAINERS}
    for kind in ("full", "isolated"):
        alone = list(train.train_alone(kind, h, src[np.argsort(dst, kind="stable")], np.sort(dst), part, label, split, 3, 4, 3, 0.1))
        assert np.allclose(by[kind], alone, atol=1e-9), kind
    # a batch of all nodes with all of their neighbours is the full graph
    assert np.allclose(by["sampled"], by["full"], atol=1e-9)
    assert len(by["boundary_half"]) == 3 and not np.allclose(by["boundary_half"], by["full"])
    # batches of two, two neighbours a hop: a step for each batch
    few = train.curves(graph, features, labels, parts, 3, epochs=2, hidden=4, rate=0.1, trainers=("isolated", "sampled"), batch=2, fanouts=(2, 1)).collect()
    assert {(r["epoch"], r["updates"]) for r in few if r["trainer"] == "sampled"} == {(e, e * -(-train_n // 2)) for e in (1, 2)}
    assert all(np.isfinite(r["loss"]) for r in few)
