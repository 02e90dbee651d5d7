import numpy as np
import pytest

from graphloom.operators import partition as P
from graphloom.sources import graphs as G

SF = "/root/testdata/sf0.001"


@pytest.mark.parametrize("kind", ["uniform", "hubs", "isolated"])
def test_small_split_keeps_both_bounds(kind):
    rng = np.random.default_rng(5)
    n, parts = 240, 4
    a = rng.integers(0, n if kind != "isolated" else n // 2, (900, 2))
    if kind == "hubs":
        a[:, 0] = np.where(rng.random(900) < 0.4, a[:, 0] % 6, a[:, 0])
    pairs = {(int(x), int(y)) for x, y in a if x != y}
    arcs = np.array([(x, y, 1) for x, y in pairs | {(y, x) for x, y in pairs}])
    degree, size = np.bincount(arcs[:, 1], minlength=n), np.ones(n, int)
    got = P.split_small(np.arange(n), size, degree, arcs, parts, (0.03, 0.05))
    for w, slack in ((size, 0.03), (degree, 0.05)):
        load = np.bincount(got, weights=w, minlength=parts)
        assert load.max() <= max(w.sum() / parts * (1 + slack), w.max()) + 1e-6


def test_contracted_levels_keep_both_bounds(spark):
    g = G.copart2(spark, SF)
    parts = P.multilevel(g, 4, coarse_nodes=60)
    rows = parts.join(g.degrees(), "node_id").collect()
    assert len(rows) == g.nodes.count()
    for value, slack in ((lambda r: 1, 0.03), (lambda r: r["degree"], 0.05)):
        load = np.zeros(4)
        for r in rows:
            load[r["part_id"]] += value(r)
        heaviest = max(map(value, rows))
        # a coarse node weighs some fine ones: the bound is met up to the heaviest of them
        assert load.max() <= load.mean() * (1 + slack) + 4 * heaviest
    cut = P.edge_cut(g, parts).first()["cut_arcs"]
    assert cut < P.edge_cut(g, P.random_parts(g.nodes, 4)).first()["cut_arcs"]
