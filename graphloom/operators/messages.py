"""Message passing: neighbour aggregation, updates, loss, gradients and optimiser steps as Spark plans.

Node vectors are arrays of fixed length in a column h beside node_id. A layer is one join of arcs with the vectors on
the source and one aggregate by destination; sums are taken element by element in the hash aggregate, so that they
combine before the shuffle and a hub costs one row for each map task.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.portable import feature, weight
from ..sources.graphs import Graph


def integer_features(nodes: DataFrame, d: int) -> DataFrame:
    return nodes.select("node_id", F.array(*[feature(F.col("node_id"), i) for i in range(d)]).alias("h"))


def _elements(how, d: int, of: str = "h") -> list[Column]:
    return [how(F.element_at(of, i + 1)).alias(f"_{i}") for i in range(d)]


def _packed(d: int, f=lambda c: c) -> Column:
    return F.array(*[f(F.col(f"_{i}")) for i in range(d)])


def aggregate(graph: Graph, h: DataFrame, d: int, how: str = "sum") -> DataFrame:
    """(node_id, a): the neighbours' vectors by sum, mean, max or symmetric normalisation; 0 where there are none."""
    arcs = graph.arcs
    if how == "symnorm":
        degrees = graph.degrees()
        loops = graph.nodes.select(F.col("node_id").alias("src"), F.col("node_id").alias("dst"))
        all_arcs = arcs.unionByName(loops)
        scaled = h.join(degrees, "node_id").select(F.col("node_id").alias("src"), "h", F.col("degree").alias("ds"))
        at = degrees.select(F.col("node_id").alias("dst"), F.col("degree").alias("dd"))
        rows = all_arcs.join(scaled, "src").join(at, "dst").withColumn("w", 1 / F.sqrt((F.col("ds") + 1) * (F.col("dd") + 1)))
        sums = rows.groupBy("dst").agg(*[F.sum(F.element_at("h", i + 1) * F.col("w")).alias(f"_{i}") for i in range(d)])
        return sums.select(F.col("dst").alias("node_id"), _packed(d).alias("a"))
    rows = arcs.join(h.select(F.col("node_id").alias("src"), "h"), "src")
    fold = {"sum": F.sum, "mean": F.sum, "max": F.max}[how]
    sums = rows.groupBy("dst").agg(*_elements(fold, d), F.count(F.lit(1)).alias("n"))
    value = (lambda c: c / F.col("n")) if how == "mean" else (lambda c: c)
    found = sums.select(F.col("dst").alias("node_id"), _packed(d, value).alias("a"))
    zero = F.array(*[F.lit(0.0 if how == "mean" else 0) for _ in range(d)])
    return graph.nodes.join(found, "node_id", "left").select("node_id", F.coalesce("a", zero).alias("a"))


def attention(graph: Graph, z: DataFrame, d: int, left: list[list[float]], right: list[list[float]], slope: float = 0.2) -> DataFrame:
    """(node_id, a): for each head a softmax over N(v) and v of leaky-relu(left . z_v + right . z_u), heads in a row."""
    dot = lambda v: sum((F.element_at("h", i + 1) * F.lit(float(x)) for i, x in enumerate(v)), F.lit(0.0))
    heads = len(left)
    scored = z.select("node_id", "h", F.array(*[dot(v) for v in left]).alias("l"), F.array(*[dot(v) for v in right]).alias("r"))
    loops = graph.nodes.select(F.col("node_id").alias("src"), F.col("node_id").alias("dst"))
    rows = graph.arcs.unionByName(loops).join(scored.select(F.col("node_id").alias("src"), "h", "r"), "src")
    rows = rows.join(scored.select(F.col("node_id").alias("dst"), "l"), "dst")
    raw = lambda k: F.element_at("l", k + 1) + F.element_at("r", k + 1)
    e = rows.select("dst", "h", F.array(*[F.when(raw(k) > 0, raw(k)).otherwise(raw(k) * slope) for k in range(heads)]).alias("e"))
    top = e.groupBy("dst").agg(*[F.max(F.element_at("e", k + 1)).alias(f"m{k}") for k in range(heads)])
    p = e.join(top, "dst").select("dst", "h", F.array(*[F.exp(F.element_at("e", k + 1) - F.col(f"m{k}")) for k in range(heads)]).alias("p"))
    parts = [F.sum(F.element_at("p", k + 1)).alias(f"s{k}") for k in range(heads)]
    parts += [F.sum(F.element_at("p", k + 1) * F.element_at("h", i + 1)).alias(f"v{k}_{i}") for k in range(heads) for i in range(d)]
    out = p.groupBy("dst").agg(*parts)
    return out.select(F.col("dst").alias("node_id"), F.array(*[F.col(f"v{k}_{i}") / F.col(f"s{k}") for k in range(heads) for i in range(d)]).alias("a"))


def attention_heads(graph: Graph, z: DataFrame, heads: int, width: int, left, right, slope: float = 0.2, average: bool = False) -> DataFrame:
    """(node_id, a): the same with a stretch of `width` elements of h for each head; heads in a row, or averaged for a last layer."""
    dot = lambda k, v: sum((F.element_at("h", k * width + i + 1) * F.lit(float(x)) for i, x in enumerate(v)), F.lit(0.0))
    scored = z.select("node_id", "h", F.array(*[dot(k, left[k]) for k in range(heads)]).alias("l"), F.array(*[dot(k, right[k]) for k in range(heads)]).alias("r"))
    loops = graph.nodes.select(F.col("node_id").alias("src"), F.col("node_id").alias("dst"))
    rows = graph.arcs.unionByName(loops).join(scored.select(F.col("node_id").alias("src"), "h", "r"), "src")
    rows = rows.join(scored.select(F.col("node_id").alias("dst"), "l"), "dst")
    raw = F.zip_with("l", "r", lambda x, y: x + y)
    e = rows.select("dst", "h", F.transform(raw, lambda x: F.when(x > 0, x).otherwise(x * slope)).alias("e"))
    top = e.groupBy("dst").agg(*[F.max(F.element_at("e", k + 1)).alias(f"m{k}") for k in range(heads)])
    p = e.join(top, "dst").select("dst", "h", F.array(*[F.exp(F.element_at("e", k + 1) - F.col(f"m{k}")) for k in range(heads)]).alias("p"))
    sums = [F.sum(F.element_at("p", k + 1)).alias(f"s{k}") for k in range(heads)]
    sums += [F.sum(F.element_at("p", k + 1) * F.element_at("h", k * width + i + 1)).alias(f"v{k}_{i}") for k in range(heads) for i in range(width)]
    out = p.groupBy("dst").agg(*sums)
    value = lambda k, i: F.col(f"v{k}_{i}") / F.col(f"s{k}")
    cells = [sum((value(k, i) for k in range(heads)), F.lit(0.0)) / heads for i in range(width)] if average else [value(k, i) for k in range(heads) for i in range(width)]
    return out.select(F.col("dst").alias("node_id"), F.array(*cells).alias("a"))


def times(c: str, d_in: int, w) -> list[Column]:
    """The products of a vector column with the columns of w(i, j), as expressions; w is small and becomes literals."""
    i_max, outs = d_in, w
    return [sum((F.element_at(c, i + 1) * F.lit(outs[i][j]) for i in range(i_max)), F.lit(0)) for j in range(len(outs[0]))]


def integer_weights(layer: int, d_in: int, d_out: int) -> list[list[int]]:
    return [[weight(layer, i, j) for j in range(d_out)] for i in range(d_in)]


def update(own: DataFrame, a: DataFrame, d_in: int, w_own, w_near, relu: bool = True) -> DataFrame:
    """(node_id, h): own vector and aggregate through two matrices, added, then the activation."""
    both = own.join(a, "node_id")
    sums = [x + y for x, y in zip(times("h", d_in, w_own), times("a", d_in, w_near))]
    return both.select("node_id", F.array(*[F.greatest(s, F.lit(0)) if relu else s for s in sums]).alias("h"))


def linear(rows: DataFrame, c: str, d_in: int, w, relu: bool = False) -> DataFrame:
    """(node_id, h): one matrix on column c, then the activation: the convolution's update, and the map before attention."""
    return rows.select("node_id", F.array(*[F.greatest(s, F.lit(0.0)) if relu else s for s in times(c, d_in, w)]).alias("h"))


def forward_convolution(graph: Graph, h: DataFrame, widths: list[int], weights) -> DataFrame:
    """Each layer: normalised sum over neighbours and the node itself, a matrix, and (but for the last) the activation."""
    for k, w in enumerate(weights):
        h = linear(aggregate(graph, h, widths[k], "symnorm"), "a", widths[k], w, relu=k < len(weights) - 1)
    return h


def forward_attention(graph: Graph, h: DataFrame, widths: list[int], layers, heads: int) -> DataFrame:
    """Each layer: a map for each head, attention; heads stand in a row, in the last layer they are averaged.

    layers: (matrix, left, right) each; widths: of the input, then of one head in each layer.
    """
    d = widths[0]
    for k, (w, left, right) in enumerate(layers):
        last = k == len(layers) - 1
        a = attention_heads(graph, linear(h, "h", d, w), heads, widths[k + 1], left, right, average=last)
        h = a.select("node_id", F.col("a").alias("h") if last else F.transform("a", lambda x: F.greatest(x, F.lit(0.0))).alias("h"))
        d = heads * widths[k + 1]
    return h


def forward_integer(graph: Graph, d: int, hidden: int, layers: int = 2, how: str = "sum") -> DataFrame:
    """The exact forward pass with integer features and weights; the last layer has no activation."""
    h = integer_features(graph.nodes, d)
    width = d
    for k in range(layers):
        a = aggregate(graph, h, width, how)
        h = update(h, a, width, integer_weights(2 * k, width, hidden), integer_weights(2 * k + 1, width, hidden), relu=k < layers - 1)
        width = hidden
    return h


def receptive_field(arcs: DataFrame, seeds: DataFrame, hops: int) -> DataFrame:
    """(seed, node_id, hop): every node at its least number of hops from a seed."""
    seen = seeds.select(F.col("node_id").alias("seed"), "node_id", F.lit(0).alias("hop"))
    front = seen
    back = arcs.select(F.col("dst").alias("node_id"), F.col("src").alias("next"))
    for k in range(1, hops + 1):
        step = front.join(back, "node_id").select("seed", F.col("next").alias("node_id"), F.lit(k).alias("hop")).distinct()
        front = step.join(seen.select("seed", "node_id"), ["seed", "node_id"], "left_anti")
        seen = seen.unionByName(front)
    return seen


def cross_entropy(logits: DataFrame, labels: DataFrame, classes: int) -> DataFrame:
    """(node_id, loss, grad): softmax cross-entropy and its gradient on labelled nodes."""
    top = F.array_max("h")
    e = F.transform("h", lambda x: F.exp(x - top))
    total = F.aggregate(e, F.lit(0.0), lambda a, x: a + x)
    rows = logits.select("node_id", F.transform("h", lambda x: x.cast("double")).alias("h")).join(labels.where("label is not null"), "node_id")
    hot = lambda x, i: x / total - F.when(i == F.col("label"), F.lit(1.0)).otherwise(F.lit(0.0))
    return rows.select("node_id", (F.log(total) + top - F.element_at("h", (F.col("label") + 1).cast("int"))).alias("loss"), F.transform(e, hot).alias("grad"))


def backward_inputs(graph: Graph, grad: DataFrame, d: int) -> DataFrame:
    """Gradient that reaches the inputs of a sum aggregation: the arcs reversed."""
    turned = Graph(graph.nodes, graph.arcs.select(F.col("dst").alias("src"), F.col("src").alias("dst")))
    return aggregate(turned, grad, d, "sum")


def parameter_gradient(left: DataFrame, grad: DataFrame, d_in: int, d_out: int) -> DataFrame:
    """(i, j, g): the sum over nodes of the outer products of inputs and gradients; one row leaves each map task."""
    both = left.select("node_id", F.col("h").alias("x")).join(grad.select("node_id", F.col("h").alias("y")), "node_id")
    sums = both.agg(*[F.sum(F.element_at("x", i + 1) * F.element_at("y", j + 1)).alias(f"g{i}_{j}") for i in range(d_in) for j in range(d_out)])
    cells = [F.struct(F.lit(i).alias("i"), F.lit(j).alias("j"), F.col(f"g{i}_{j}").alias("g")) for i in range(d_in) for j in range(d_out)]
    return sums.select(F.explode(F.array(*cells)).alias("c")).select("c.*")


def combine(grads: DataFrame, how: str = "weighted") -> DataFrame:
    """(i, j, g) from the parts' (part_id, n, i, j, g): the mean over parts, plain or weighted by their labelled nodes."""
    value = F.sum(F.col("g") * F.col("n")) / F.sum("n") if how == "weighted" else F.avg("g")
    return grads.groupBy("i", "j").agg(value.alias("g"))


def sgd(params: DataFrame, grads: DataFrame, rate: float) -> DataFrame:
    return params.join(grads, ["i", "j"], "left").select("i", "j", (F.col("w") - F.lit(rate) * F.coalesce("g", F.lit(0.0))).alias("w"))


def predict(logits: DataFrame) -> DataFrame:
    return logits.select("node_id", (F.array_position("h", F.array_max("h")) - 1).cast("int").alias("predicted"))


def link_scores(h: DataFrame, pairs: DataFrame) -> DataFrame:
    """(src, dst, score): the dot product of the two ends."""
    a, b = h.select(F.col("node_id").alias("src"), F.col("h").alias("x")), h.select(F.col("node_id").alias("dst"), F.col("h").alias("y"))
    dot = F.aggregate(F.zip_with("x", "y", lambda u, v: u * v), F.lit(0).cast("long"), lambda s, t: s + t)
    return pairs.join(a, "src").join(b, "dst").select("src", "dst", dot.alias("score"))
