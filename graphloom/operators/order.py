"""Visit orders, priority lists, bins and their subgraphs."""

from __future__ import annotations

import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..plans.lineage import cut
from ..sources.graphs import Graph
from .partition import ends


def inner_arcs(graph: Graph, parts: DataFrame) -> DataFrame:
    """(part_id, src, dst): arcs with both ends in one part."""
    return ends(graph.arcs, parts).where("p_src = p_dst").select(F.col("p_dst").alias("part_id"), "src", "dst")


def components(graph: Graph, parts: DataFrame, max_rounds: int = 40) -> DataFrame:
    """(node_id, component): the least id that arcs inside the part reach, by least labels and pointer jumps."""
    arcs = cut(inner_arcs(graph, parts).select("src", "dst"), "inner")
    label = cut(graph.nodes.select("node_id", F.col("node_id").alias("component")), "labels")
    for _ in range(max_rounds):
        near = arcs.join(label, F.col("src") == F.col("node_id")).groupBy(F.col("dst").alias("node_id")).agg(F.min("component").alias("near"))
        down = label.join(near, "node_id", "left").select("node_id", "component", F.least("component", F.coalesce("near", "component")).alias("low"))
        up = label.select(F.col("node_id").alias("low"), F.col("component").alias("jump"))
        new = cut(down.join(up, "low").select("node_id", F.least("low", "jump").alias("component"), (F.least("low", "jump") < F.col("component")).alias("changed")), "labels")
        label = new.select("node_id", "component")
        if new.where("changed").isEmpty():
            return label
    raise RuntimeError("components: labels still change")


def _visit(key, nodes: pa.Table, arcs: pa.Table) -> pa.Table:
    near: dict[int, list[int]] = {}
    for s, d in zip(arcs.column("src").to_pylist(), arcs.column("dst").to_pylist()):
        near.setdefault(s, []).append(d)
    seen, order = set(), []
    for root in sorted(nodes.column("node_id").to_pylist()):
        if root in seen:
            continue
        seen.add(root)
        at = len(order)
        order.append(root)
        while at < len(order):
            for v in sorted(near.get(order[at], ())):
                if v not in seen:
                    seen.add(v)
                    order.append(v)
            at += 1
    part = nodes.column("part_id")[0].as_py() if len(nodes) else key[0].as_py()
    return pa.table({"part_id": pa.array([part] * len(order), pa.int32()), "node_id": pa.array(order, pa.int64()), "bfs_pos": pa.array(range(len(order)), pa.int64())})


def breadth_first(graph: Graph, parts: DataFrame) -> DataFrame:
    """(part_id, node_id, bfs_pos): breadth-first visits from the least id of each component of a part, neighbours in
    ascending order. A part is what one worker holds, so one task reads its nodes and inner arcs."""
    nodes = parts.select("part_id", "node_id").groupBy("part_id")
    arcs = inner_arcs(graph, parts).groupBy("part_id")
    return nodes.cogroup(arcs).applyInArrow(_visit, "part_id int, node_id long, bfs_pos long")


def levels(graph: Graph, parts: DataFrame, max_rounds: int = 60) -> DataFrame:
    """(node_id, level): hops from the least id of each component, by frontiers; for parts beyond one task."""
    arcs = cut(inner_arcs(graph, parts).select("src", "dst"), "inner")
    found = cut(components(graph, parts).where("node_id = component").select("node_id", F.lit(0).alias("level")), "levels")
    front = found
    for k in range(1, max_rounds):
        step = arcs.join(front, F.col("src") == F.col("node_id")).select(F.col("dst").alias("node_id")).distinct()
        front = cut(step.join(found, "node_id", "left_anti").select("node_id", F.lit(k).alias("level")), "front")
        if front.isEmpty():
            return found
        found = cut(found.unionByName(front), "levels")
    raise RuntimeError("levels: the frontier does not end")


def remote_neighbours(graph: Graph, parts: DataFrame) -> DataFrame:
    """(part_id, node_id, remote): for every node its neighbours in other parts."""
    far = ends(graph.arcs, parts).where("p_src <> p_dst").groupBy(F.col("dst").alias("node_id")).agg(F.count(F.lit(1)).alias("remote"))
    return parts.join(far, "node_id", "left").select("part_id", "node_id", F.coalesce("remote", F.lit(0)).cast("long").alias("remote"))


def priority_list(graph: Graph, parts: DataFrame, order: DataFrame, by: str = "boundary") -> DataFrame:
    """(part_id, pos, node_id, is_boundary): nodes with remote neighbours first, each group in the given order
    (bfs_pos); or by falling number of remote neighbours; or by id alone."""
    rows = remote_neighbours(graph, parts).join(order.select("node_id", "bfs_pos"), "node_id").withColumn("is_boundary", F.col("remote") > 0)
    first = {"boundary": [F.desc("is_boundary"), "bfs_pos"], "remote_degree": [F.desc("remote"), "bfs_pos"], "id": ["node_id"]}[by]
    return rows.withColumn("pos", (F.row_number().over(Window.partitionBy("part_id").orderBy(*first)) - 1).cast("long")).select("part_id", "pos", "node_id", "is_boundary")


def bin_limits(spark, widths: list[int], memory: int, kind: str = "mean", heads: int = 1, mean_degree: int = 0) -> DataFrame:
    """(layer, bytes_a_node, node_limit): half of the memory over what a node takes in and gives out in each layer; attention
    adds a number for each head and neighbour."""
    rows = []
    for k in range(len(widths) - 1):
        size = 4 * (widths[k] + widths[k + 1]) + (4 * heads * mean_degree if kind == "attention" else 0)
        rows.append((k, size, max(1, memory // 2 // size)))
    return spark.createDataFrame(rows, "layer int, bytes_a_node long, node_limit long")


def graph_bin_limits(graph: Graph, widths: list[int], memory: int, heads: int = 8) -> DataFrame:
    """The same for the attention model on a graph, with its mean degree (rounded up) as the number of neighbours."""
    layers = F.explode(F.array(*[F.struct(F.lit(k).alias("layer"), F.lit(a + b).alias("width")) for k, (a, b) in enumerate(zip(widths, widths[1:]))])).alias("x")
    # count before distinct: a row for each node
    degrees = graph.arcs.groupBy("dst").agg(F.count(F.lit(1)).alias("degree"))
    mean = degrees.agg(F.coalesce(F.ceil(F.sum("degree") / F.count(F.lit(1))), F.lit(0)).alias("mean"))
    size = (F.lit(4) * F.col("x.width") + F.lit(4 * heads) * F.col("mean")).cast("long")
    rows = mean.select(layers, "mean").select("x.layer", size.alias("bytes_a_node"))
    return rows.select("layer", "bytes_a_node", F.greatest(F.lit(1), F.floor(F.lit(memory // 2) / F.col("bytes_a_node"))).cast("long").alias("node_limit"))


def pack(order: DataFrame, limit: int) -> DataFrame:
    """(part_id, bin_id, node_id): runs of the priority list with `limit` targets."""
    return order.select("part_id", F.floor(F.col("pos") / limit).cast("long").alias("bin_id"), "node_id")


def pack_layers(order: DataFrame, limits: DataFrame) -> DataFrame:
    """The same for each layer's own limit; limits has a row for each layer."""
    return order.join(F.broadcast(limits), how="cross").select("part_id", "layer", F.floor(F.col("pos") / F.col("node_limit")).cast("long").alias("bin_id"), "node_id")


def pack_ready(order: DataFrame, ready: DataFrame, limit: int) -> DataFrame:
    """Bins of the ready nodes only, in the order of the list."""
    rows = order.join(ready.select("node_id"), "node_id", "left_semi")
    pos = F.row_number().over(Window.partitionBy("part_id").orderBy("pos")) - 1
    return rows.select("part_id", F.floor(pos / limit).cast("long").alias("bin_id"), "node_id")


def pack_subgraphs(graph: Graph, parts: DataFrame, limit: int) -> DataFrame:
    """Whole components in the order of their least id, without priority: a new bin when the running size passes the limit."""
    comp = components(graph, parts).join(parts, "node_id")
    sizes = comp.groupBy("part_id", "component").agg(F.count(F.lit(1)).alias("n"))
    before = F.coalesce(F.sum("n").over(Window.partitionBy("part_id").orderBy("component").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    bins = sizes.select("part_id", "component", F.floor(before / limit).cast("long").alias("bin_id"))
    return comp.join(bins, ["part_id", "component"]).select("part_id", "bin_id", "node_id")


def _closure_pack(limit: int):
    def run(key, order: pa.Table, arcs: pa.Table) -> pa.Table:
        near: dict[int, list[int]] = {}
        for s, d in zip(arcs.column("src").to_pylist(), arcs.column("dst").to_pylist()):
            near.setdefault(d, []).append(s)
        rows = sorted(zip(order.column("pos").to_pylist(), order.column("node_id").to_pylist()))
        held, bin_id, out = set(), 0, []
        for _, v in rows:
            more = ({v} | set(near.get(v, ()))) - held
            if held and len(held) + len(more) > limit:
                held, bin_id = set(), bin_id + 1
                more = {v} | set(near.get(v, ()))
            held |= more
            out.append(bin_id)
        part = order.column("part_id")[0].as_py() if rows else 0
        return pa.table({"part_id": pa.array([part] * len(rows), pa.int32()), "bin_id": pa.array(out, pa.int64()), "node_id": pa.array([v for _, v in rows], pa.int64())})

    return run


def pack_closure(graph: Graph, parts: DataFrame, order: DataFrame, limit: int) -> DataFrame:
    """Next-fit bins whose distinct targets and neighbours stay within the limit (a node larger than it is a bin)."""
    at = parts.select(F.col("node_id").alias("dst"), "part_id")
    arcs = graph.arcs.join(at, "dst").select(F.col("part_id").alias("of_part"), "src", "dst")
    return order.groupBy("part_id").cogroup(arcs.groupBy("of_part")).applyInArrow(_closure_pack(limit), "part_id int, bin_id long, node_id long")


def bin_subgraph(bins: DataFrame, graph: Graph) -> DataFrame:
    """(part_id, bin_id, node_id, role): the targets of each bin and the neighbours that come along."""
    near = bins.join(graph.arcs, F.col("node_id") == F.col("dst")).select("part_id", "bin_id", F.col("src").alias("node_id")).distinct()
    context = near.join(bins, ["part_id", "bin_id", "node_id"], "left_anti")
    return bins.withColumn("role", F.lit("target")).unionByName(context.withColumn("role", F.lit("context")))


def send_table(graph: Graph, parts: DataFrame) -> DataFrame:
    """(part_id, node_id, to_parts): where a node's output goes."""
    far = ends(graph.arcs, parts).where("p_src <> p_dst")
    return far.groupBy(F.col("p_src").alias("part_id"), F.col("src").alias("node_id")).agg(F.sort_array(F.collect_set("p_dst")).alias("to_parts"))
