"""Queries whose form was changed so that they hold on larger tables."""

import numpy as np
from pyspark.sql import functions as F

from graphloom.operators import order as O
from graphloom.plans import workloads
from graphloom.sources import graphs as G


def test_bin_limits_follow_the_graph(spark):
    arcs = spark.createDataFrame([(1, 2), (2, 1), (3, 1), (1, 3), (4, 1)], "src long, dst long")
    got = {tuple(r) for r in O.graph_bin_limits(G.Graph(G.touched(arcs), arcs), [64, 16, 16, 4], 1 << 20, heads=8).collect()}
    size = [4 * w + 4 * 8 * 2 for w in (80, 32, 20)]  # five arcs, three nodes with one: two neighbours
    assert got == {(k, s, (1 << 19) // s) for k, s in enumerate(size)}
    assert O.graph_bin_limits(G.Graph(G.touched(arcs), arcs.where("src < 0")), [64, 16], 1 << 20).first()["node_limit"] == (1 << 19) // 320
    plan = workloads.QUERIES["bin_limits"](spark, "/root/testdata/sf0.001")._jdf.queryExecution().toString()
    assert "lineitem.parquet" in plan


def test_coactive_degrees_need_no_arcs(spark, monkeypatch):
    sf = "/root/testdata/sf0.001"
    want = {tuple(r) for r in G.coactive(spark, sf).degrees().collect()}
    # blocks smaller than the users, too
    for width in (64, 16384):
        assert {tuple(r) for r in G.coactive_degrees(spark, sf, width).collect()} == want
    monkeypatch.setattr(G, "_met", None)  # no pairs are made
    assert workloads.QUERIES["graph_stats_coactive"](spark, sf).count() == 1


def test_no_table_stays_from_an_experiment(spark):
    from graphloom.plans import lineage

    def made():
        return lineage.cut(spark.range(10)).agg(F.sum("id").alias("n"))

    def tables():
        root = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(lineage.shared_dir(spark))
        fs = root.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration())
        return len(fs.listStatus(root)) if fs.exists(root) else 0

    before = tables()
    assert lineage.settled(spark, made).first()["n"] == 45
    assert tables() == before + 1


def test_arcs_of_a_batch_and_sums_by_place():
    from graphloom.operators import train

    rng = np.random.default_rng(0)
    dst, rows = np.sort(rng.integers(0, 30, 200)), rng.normal(size=(200, 3))
    front = rng.permutation(30)[:7]
    first = np.searchsorted(dst, np.arange(31))
    assert np.array_equal(train.arcs_into(first, front), np.flatnonzero(np.isin(dst, front)))
    want = np.zeros((30, 3))
    np.add.at(want, dst, rows)
    assert np.array_equal(train.summed(dst, rows, 30), want)


def test_partitions_of_one_graph_share_their_coarsening(spark, monkeypatch):
    from graphloom.operators import partition as P
    from graphloom.plans import experiments

    calls = []
    monkeypatch.setattr(P, "coarsen", lambda g, n, *_, make=P.coarsen: calls.append(n) or make(g, n))
    monkeypatch.setattr(P, "multilevel", lambda g, n, coarse=None, **_: (P.coarsen(g, n) if coarse is None else None) or P.chunk_parts(g.nodes, n))
    monkeypatch.setattr(experiments, "traced", lambda g, parts, *_, **__: parts.selectExpr("part_id", "1L as shared"))
    workloads.QUERIES["experiment_full_graph"](spark, "/root/testdata/sf0.001")
    assert calls == [16, 16]  # once for each graph
