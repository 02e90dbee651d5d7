"""The convolution and attention models as queries with SQL text."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..functions.portable import mix, weight
from ..operators import messages as M
from ..operators import partition as P
from ..operators import shared
from ..sources import graphs as G
from ..sources.graphs_sql import over
from .lineage import cut, dense_rank
from .workloads import D, FEATURES, N, _wide, query

HEADS, WIDTH = 8, 2  # heads, and elements of each


def _matrix(layer: int, d_in: int, d_out: int, scale: float) -> list[list[float]]:
    return [[weight(layer, i, j) * scale for j in range(d_out)] for i in range(d_in)]


def _scaled(g):
    return M.integer_features(g.nodes, D).select("node_id", F.transform("h", lambda x: x / 100.0).alias("h"))


def _times(t: str, cells: list[str], w, j: int) -> str:
    return "(" + " + ".join(f"{t}.{c} * {w[i][j]!r}::DOUBLE" for i, c in enumerate(cells)) + ")"


_X = "x AS (SELECT node_id, " + ", ".join(f"h{i} / 100.0::DOUBLE AS h{i}" for i in range(D)) + " FROM h)"
_LOOPED = "deg AS (SELECT node_id, count(dst) AS degree FROM nodes LEFT JOIN arcs ON dst = node_id GROUP BY 1), looped AS (SELECT src, dst FROM arcs UNION ALL SELECT node_id, node_id FROM nodes)"
_CELLS = [f"h{i}" for i in range(D)]
_CONV = [_matrix(k, D, D, 0.1) for k in range(2)]


def _conv_sql(x: str, w, relu: bool) -> str:
    summed = f"SELECT dst AS node_id, {', '.join(f'sum({c} / sqrt((a.degree + 1.0::DOUBLE) * (b.degree + 1.0::DOUBLE))) AS {c}' for c in _CELLS)} FROM looped JOIN {x} ON {x}.node_id = src JOIN deg a ON a.node_id = src JOIN deg b ON b.node_id = dst GROUP BY 1"
    out = [f"greatest({_times('s', _CELLS, w, j)}, 0) AS h{j}" if relu else f"{_times('s', _CELLS, w, j)} AS h{j}" for j in range(D)]
    return f"SELECT node_id, {', '.join(out)} FROM ({summed}) s"


@query("forward2_conv", over("copart2", "SELECT node_id, " + ", ".join(f"round(h{i}, 6) AS h{i}" for i in range(D)) + " FROM c2", f"{FEATURES}, {_X}, {_LOOPED}, c1 AS ({_conv_sql('x', _CONV[0], True)}), c2 AS ({_conv_sql('c1', _CONV[1], False)})"))
def forward2_conv(spark, sf):
    """Two layers of the convolution model."""
    g = G.copart2(spark, sf)
    return _wide(M.forward_convolution(g, _scaled(g), [D, D, D], _CONV), D, "h", "h", digits=6)


@query("layer_conv", over("copart2", "SELECT node_id, " + ", ".join(f"round(h{i}, 6) AS h{i}" for i in range(D)) + " FROM c1", f"{FEATURES}, {_X}, {_LOOPED}, c1 AS ({_conv_sql('x', _CONV[0], True)})"))
def layer_conv(spark, sf):
    g = G.copart2(spark, sf)
    return _wide(M.linear(M.aggregate(g, _scaled(g), D, "symnorm"), "a", D, _CONV[0], relu=True), D, "h", "h", digits=6)


_ATT = [(_matrix(10 + k, D if not k else HEADS * WIDTH, HEADS * WIDTH, 0.1), _matrix(20 + k, HEADS, WIDTH, 0.05), _matrix(30 + k, HEADS, WIDTH, 0.05)) for k in range(2)]


def _att_sql(name: str, x: str, cells: list[str], layer, last: bool) -> str:
    """Clauses z_, e_ and the layer's output `name`."""
    w, left, right = layer
    z = f"z_{name} AS (SELECT node_id, " + ", ".join(f"{_times(x, cells, w, k * WIDTH + i)} AS z{k}_{i}" for k in range(HEADS) for i in range(WIDTH)) + f" FROM {x})"
    dot = lambda t, k, v: "(" + " + ".join(f"{t}.z{k}_{i} * {v[k][i]!r}::DOUBLE" for i in range(WIDTH)) + ")"
    raw = lambda k: f"({dot('b', k, left)} + {dot('a', k, right)})"
    e = f"e_{name} AS (SELECT dst, " + ", ".join(f"a.z{k}_{i}" for k in range(HEADS) for i in range(WIDTH)) + ", " + ", ".join(f"exp(CASE WHEN {raw(k)} > 0 THEN {raw(k)} ELSE {raw(k)} * 0.2::DOUBLE END) AS p{k}" for k in range(HEADS))
    e += f" FROM looped JOIN z_{name} a ON a.node_id = src JOIN z_{name} b ON b.node_id = dst)"
    value = lambda k, i: f"sum(p{k} * z{k}_{i}) / sum(p{k})"
    out = [f"({' + '.join(value(k, i) for k in range(HEADS))}) / {HEADS} AS h{i}" for i in range(WIDTH)] if last else [f"greatest({value(k, i)}, 0) AS h{k * WIDTH + i}" for k in range(HEADS) for i in range(WIDTH)]
    return f"{z}, {e}, {name} AS (SELECT dst AS node_id, {', '.join(out)} FROM e_{name} GROUP BY 1)"


_INNER = [f"h{i}" for i in range(HEADS * WIDTH)]


@query("forward2_attention", over("copart2", "SELECT node_id, " + ", ".join(f"round(h{i}, 6) AS h{i}" for i in range(WIDTH)) + " FROM a2", f"{FEATURES}, {_X}, {_LOOPED}, {_att_sql('a1', 'x', _CELLS, _ATT[0], False)}, {_att_sql('a2', 'a1', _INNER, _ATT[1], True)}"))
def forward2_attention(spark, sf):
    """Two layers of the attention model: eight heads in a row, then averaged."""
    g = G.copart2(spark, sf)
    return _wide(M.forward_attention(g, _scaled(g), [D, WIDTH, WIDTH], _ATT, HEADS), WIDTH, "h", "h", digits=6)


def teacher(g, h):
    """(node_id, label, split): quartiles of what a fixed two-layer network on the whole graph gives, ties by id."""
    score = M.forward_integer(g, D, D).select("node_id", F.element_at("h", 1).alias("score"))
    ranked, total = dense_rank(cut(score.select((F.col("score") * 2**24 + F.col("node_id")).alias("by"), "node_id"), "scores"), "by")
    fold = F.pmod(mix(F.col("node_id")), F.lit(10))
    split = F.when(fold < 6, 0).when(fold < 8, 1).otherwise(2)
    return ranked.select("node_id", F.least(F.floor(F.col("rank") * 4 / max(total, 1)), F.lit(3)).cast("int").alias("label"), split.alias("split"))


def _trained(model: str, sync: str):
    def run(spark, sf):
        g = G.copart2(spark, sf)
        g = G.Graph(cut(g.nodes, "nodes"), cut(g.arcs, "arcs"))
        h = cut(_scaled(g), "features")
        done = shared.fit(g, h, cut(teacher(g, h), "teacher"), P.modulo_parts(g.nodes, N), 4, D, model=model, bin_size=200, epochs=2, hidden=16, heads=HEADS, rate=0.05, sync=sync)
        rows = [(model, sync, e, round(loss, 9), n, round(hit, 9)) for e, loss, n, hit in done.history]
        return spark.createDataFrame(rows, "model string, sync string, epoch int, loss double, labelled long, accuracy double")

    return run


for _model, _sync in (("mean", "epoch"), ("conv", "layer"), ("attention", "layer")):
    query(f"train_shared_{_model}")(_trained(_model, _sync))
