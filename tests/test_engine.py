"""Worked example of eight nodes in three parts, and invariants on given tables."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from graphloom.operators import messages as M
from graphloom.operators import order as O
from graphloom.operators import partition as P
from graphloom.operators import schedule as S
from graphloom.operators import train as T
from graphloom.sources import graphs as G

SF = "/root/testdata/sf0.001"
EDGES = [(0, 1), (1, 2), (0, 2), (2, 3), (3, 4), (4, 5), (5, 3), (5, 6)]  # node 7 is isolated
PARTS = {0: 0, 1: 0, 2: 1, 3: 1, 4: 1, 5: 2, 6: 2, 7: 2}


@pytest.fixture(scope="module")
def toy(spark):
    pairs = spark.createDataFrame(EDGES + [(1, 0), (4, 4)], "src long, dst long")  # a repeat and a loop
    nodes = spark.range(8).withColumnRenamed("id", "node_id")
    return G.Graph(nodes, G.canonicalise(pairs).cache()), spark.createDataFrame(list(PARTS.items()), "node_id long, part_id int").cache()


def rows(df, *cols):
    return sorted(tuple(r[c] for c in cols) for r in df.collect())


def near():
    out = {i: set() for i in range(8)}
    for a, b in EDGES:
        out[a].add(b)
        out[b].add(a)
    return out


def test_canonical_graph_and_degrees(toy):
    g, _ = toy
    assert g.arcs.count() == 2 * len(EDGES)
    assert rows(g.degrees(), "node_id", "degree") == [(i, len(n)) for i, n in near().items()]


def test_cost_factors_by_hand(toy):
    g, parts = toy
    n = near()
    want = []
    for p in range(3):
        mine = [v for v in n if PARTS[v] == p]
        want.append((p, len(mine), sum(len(n[v]) for v in mine), len({u for v in mine for u in n[v] if PARTS[u] != p})))
    assert rows(P.cost_factors(g, parts), "part_id", "nodes", "edges", "halo") == want
    # what is sent in all is what is received in all
    assert sum(r["halo_out"] for r in P.halo_out(g, parts).collect()) == sum(x[3] for x in want)


def test_counters_follow_moves(toy, spark):
    g, parts = toy
    moves = spark.createDataFrame([(2, 1, 0), (5, 2, 1)], "node_id long, p_from int, p_to int")
    kept = P.apply_moves(P.affinity(g, parts), g, moves)
    again = P.affinity(g, P.moved(parts, moves))
    assert rows(kept, "node_id", "part_id", "cnt") == rows(again, "node_id", "part_id", "cnt")


def test_rebalance_keeps_counts_and_never_worsens(toy):
    g, parts = toy
    before = [r["nodes"] for r in P.cost_factors(g, parts).orderBy("part_id").collect()]
    out, trace = P.rebalance(g, parts, 3, max_rounds=5)
    f = P.cost_factors(g, out).orderBy("part_id").collect()
    assert [r["nodes"] for r in f] == before
    assert max(r["halo"] for r in f) <= trace.rounds[0][1]
    assert trace.reason in ("converged", "cycle", "rounds", "no candidates")


def test_one_part_has_no_halo(toy):
    g, _ = toy
    one = g.nodes.select("node_id", F.lit(0).alias("part_id"))
    s = P.cost_summary(P.cost_factors(g, one)).first()
    assert s["total_halo"] == 0 and s["halo_gap"] == 0.0


def test_breadth_first_and_priority(toy):
    g, parts = toy
    order = O.breadth_first(g, parts)
    assert rows(order, "part_id", "bfs_pos", "node_id") == [(0, 0, 0), (0, 1, 1), (1, 0, 2), (1, 1, 3), (1, 2, 4), (2, 0, 5), (2, 1, 6), (2, 2, 7)]
    lst = O.priority_list(g, parts, order)
    by_part = {p: [v for q, _, v in rows(lst, "part_id", "pos", "node_id") if q == p] for p in range(3)}
    assert by_part == {0: [0, 1], 1: [2, 3, 4], 2: [5, 6, 7]}
    assert rows(O.pack(lst, 2), "part_id", "bin_id", "node_id")[:4] == [(0, 0, 0), (0, 0, 1), (1, 0, 2), (1, 0, 3)]


def test_queue_in_closed_form(spark):
    rng = np.random.default_rng(0)
    jobs = [(p, i, int(rng.integers(0, 50)), int(rng.integers(1, 9))) for p in range(3) for i in range(20)]
    df = S.queue_finish(spark.createDataFrame(jobs, "p int, i int, r long, s long"), ["p"], "i", "r", "s", "f")
    for p in range(3):
        at, want = 0, []
        for _, i, r, s in (j for j in jobs if j[0] == p):
            at = max(at, r) + s
            want.append(at)
        assert [r["f"] for r in df.where(f"p = {p}").orderBy("i").collect()] == want


def test_policies_are_ordered(toy):
    g, parts = toy
    bins = O.pack(O.priority_list(g, parts, O.breadth_first(g, parts)), 1).cache()
    costs, inputs = S.bin_costs(g, parts, bins).cache(), S.bin_inputs(g, bins).cache()
    spans = {p: S.makespan(S.simulate(costs, inputs, 2, p)).first()[0] for p in S.POLICIES}
    assert spans["multi"] <= spans["intra"] <= spans["sequential"]
    assert spans["multi"] <= spans["inter"] <= spans["sequential"]


def test_gradient_by_differences():
    rng = np.random.default_rng(1)
    x, arcs, label = rng.normal(size=(5, 3)), np.array([(0, 1), (1, 0), (2, 3), (3, 2), (1, 2)]), np.array([0, 1, 0, 1, 0])
    net, on = T.Net(T.start_weights(3, 4, 2, 2)), np.ones(5, bool)
    kept = net.forward(x, *arcs.T)
    _, grad = T.softmax_loss(kept[-1][2], label, on)
    g = net.backward(kept, grad, *arcs.T)
    for k, name in ((0, "near"), (1, "own"), (0, "bias")):
        w = net.weights[k][name]
        at = (0,) * w.ndim
        for sign in (1, -1):
            w[at] += sign * 1e-6
            if sign == 1:
                up = T.softmax_loss(net.forward(x, *arcs.T)[-1][2], label, on)[0]
            w[at] -= sign * 1e-6
        w[at] -= 1e-6
        down = T.softmax_loss(net.forward(x, *arcs.T)[-1][2], label, on)[0]
        w[at] += 1e-6
        assert abs((up - down) / 2e-6 - g[k][name][at]) < 1e-4


def test_multilevel_beats_chunks_on_halo(spark):
    g = G.docsim(spark, SF)
    g = G.Graph(g.nodes.cache(), g.arcs.cache())
    total = lambda parts: P.cost_summary(P.cost_factors(g, parts)).first()["total_halo"]
    assert total(P.multilevel(g, 4, coarse_nodes=60)) < total(P.chunk_parts(g.nodes, 4))


def test_forward_is_the_same_in_any_order(spark):
    g = G.copart2(spark, SF)
    a = M.forward_integer(g, 4, 4)
    b = M.forward_integer(G.Graph(g.nodes.orderBy(F.desc("node_id")), g.arcs.orderBy(F.rand(1))), 4, 4)
    assert S.reconstruction(a, b, 4).first()[0] == 0


def test_streams_equal_batches(spark, tmp_path):
    from graphloom.streaming import live

    spark.createDataFrame([(0, 1, 1), (0, 2, 1), (1, 1, 1)], "part_id int, node_id long, step long").coalesce(1).write.parquet(str(tmp_path / "in" / "a"))
    spark.createDataFrame([(0, 1, -1), (0, 2, 1), (0, 3, 1)], "part_id int, node_id long, step long").coalesce(1).write.parquet(str(tmp_path / "in" / "b"))
    stream = live.read_stream(spark, str(tmp_path / "in" / "*"), "part_id int, node_id long, step long")
    out = live.drain(live.halo_stream(stream), "halo_out_test", "update", str(tmp_path / "ckpt"))
    assert {r["part_id"]: r["halo"] for r in out.collect() if r["part_id"] == 1} == {1: 1}
    assert 2 in [r["halo"] for r in out.where("part_id = 0").collect()]
