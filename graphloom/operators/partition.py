"""Assignments of nodes to parts, their costs, halo counters, and the two-stage partitioner.

Stage one is multilevel: heavy-edge matching contracts the graph level by level in Spark until it fits the driver's
bounded kernel, which grows and refines a split under bounds on node count and degree; projecting back, rounds of
label moves refine it in Spark. Stage two swaps nodes between the parts of largest and smallest halo.
"""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.portable import mix
from ..plans.lineage import cut, dense_rank
from ..sources.graphs import Graph

# ---- assignments --------------------------------------------------------------------------------


def random_parts(nodes: DataFrame, n: int, seed: int = 0) -> DataFrame:
    return nodes.select("node_id", F.pmod(mix(F.col("node_id"), seed), F.lit(n)).cast("int").alias("part_id"))


def modulo_parts(nodes: DataFrame, n: int) -> DataFrame:
    return nodes.select("node_id", F.pmod(F.col("node_id"), F.lit(n)).cast("int").alias("part_id"))


def chunk_parts(nodes: DataFrame, n: int) -> DataFrame:
    """Equal runs of ids in order (the first ones take what is over), from global ranks and not a one-task sort."""
    ranked, total = dense_rank(nodes.select("node_id"), "node_id")
    size, over = divmod(total, n)
    r, edge = F.col("rank"), over * (size + 1)
    part = F.when(r < edge, F.floor(r / (size + 1))).otherwise(over + F.floor((r - edge) / max(size, 1)))
    return ranked.select("node_id", part.cast("int").alias("part_id"))


def degree_chunks(graph: Graph, n: int) -> DataFrame:
    """Runs of ids with about equal sums of degrees: a running sum by ranges of ids."""
    degrees = graph.degrees()
    ranked, total = dense_rank(degrees, "node_id", carry="degree")
    return ranked.select("node_id", F.least(F.floor(F.col("before") * n / max(total, 1)), F.lit(n - 1)).cast("int").alias("part_id"))


# ---- costs --------------------------------------------------------------------------------------


def ends(arcs: DataFrame, parts: DataFrame) -> DataFrame:
    """arcs with p_src and p_dst."""
    a = parts.select(F.col("node_id").alias("src"), F.col("part_id").alias("p_src"))
    b = parts.select(F.col("node_id").alias("dst"), F.col("part_id").alias("p_dst"))
    return arcs.join(a, "src").join(b, "dst")


def cost_factors(graph: Graph, parts: DataFrame) -> DataFrame:
    """(part_id, nodes, edges, halo): the three loads of each part."""
    counts = parts.groupBy("part_id").agg(F.count(F.lit(1)).alias("nodes"))
    both = ends(graph.arcs, parts)
    edges = both.groupBy(F.col("p_dst").alias("part_id")).agg(F.count(F.lit(1)).alias("edges"))
    foreign = both.where("p_src <> p_dst").select(F.col("p_dst").alias("part_id"), "src").distinct()
    halo = foreign.groupBy("part_id").agg(F.count(F.lit(1)).alias("halo"))
    zero = lambda c: F.coalesce(c, F.lit(0)).cast("long").alias(c)
    return counts.join(edges, "part_id", "left").join(halo, "part_id", "left").select("part_id", "nodes", zero("edges"), zero("halo"))


def approximate_halo(graph: Graph, parts: DataFrame, error: float = 0.02) -> DataFrame:
    """(part_id, halo) by sketches: no distinct rows are shuffled."""
    far = ends(graph.arcs, parts).where("p_src <> p_dst")
    return far.groupBy(F.col("p_dst").alias("part_id")).agg(F.approx_count_distinct("src", error).alias("halo"))


def cost_summary(factors: DataFrame) -> DataFrame:
    """The balance goals in one row: largest node count, largest degree sum, total and largest halo, and the halo gap."""
    top = F.max("halo")
    gap = F.when(top > 0, 1 - F.min("halo") / top).otherwise(F.lit(0.0))
    imbalance = lambda c: F.round(F.max(c) / F.avg(c), 6).alias(f"imbalance_{c}")
    return factors.agg(F.max("nodes").alias("max_nodes"), F.max("edges").alias("max_degree"), F.sum("halo").alias("total_halo"), top.alias("max_halo"), F.round(gap, 6).alias("halo_gap"), imbalance("nodes"), imbalance("edges"))


def edge_cut(graph: Graph, parts: DataFrame) -> DataFrame:
    return ends(graph.arcs, parts).agg(F.count_if(F.col("p_src") != F.col("p_dst")).alias("cut_arcs"), F.count(F.lit(1)).alias("arcs"))


def traffic(graph: Graph, parts: DataFrame) -> DataFrame:
    """(p_src, p_dst, rows): vectors that one part sends to another for a layer."""
    far = ends(graph.arcs, parts).where("p_src <> p_dst").select("src", "p_src", "p_dst").distinct()
    return far.groupBy("p_src", "p_dst").agg(F.count(F.lit(1)).alias("rows"))


def halo_out(graph: Graph, parts: DataFrame) -> DataFrame:
    """(part_id, halo_out): sums over the part's nodes of the other parts next to them."""
    return traffic(graph, parts).groupBy(F.col("p_src").alias("part_id")).agg(F.sum("rows").alias("halo_out"))


def layer_bytes(factors: DataFrame, widths: list[int]) -> DataFrame:
    """(part_id, layer, bytes): what each part receives for the input of each layer, four bytes a number."""
    cells = F.array(*[F.struct(F.lit(k).alias("layer"), F.lit(w).alias("width")) for k, w in enumerate(widths)])
    return factors.select("part_id", "halo", F.explode(cells).alias("x")).select("part_id", "x.layer", (F.col("halo") * F.col("x.width") * 4).alias("bytes"))


def closure(graph: Graph, parts: DataFrame, hops: int) -> DataFrame:
    """(part_id, node_id): the parts with all nodes within `hops` of them."""
    have = parts.select("part_id", "node_id")
    for _ in range(hops):
        near = have.join(graph.arcs, F.col("node_id") == F.col("dst")).select("part_id", F.col("src").alias("node_id"))
        have = have.unionByName(near).distinct()
    return have


def replication(graph: Graph, parts: DataFrame, hops: int) -> DataFrame:
    """(copies, nodes, factor): work of replicated training against shared layers."""
    n = graph.nodes.agg(F.count(F.lit(1)).alias("nodes"))
    copies = closure(graph, parts, hops).agg(F.count(F.lit(1)).alias("copies"))
    return copies.crossJoin(n).select("copies", "nodes", F.round(F.col("copies") / F.col("nodes"), 6).alias("factor"))  # one row each


# ---- halo counters ------------------------------------------------------------------------------


def affinity(graph: Graph, parts: DataFrame) -> DataFrame:
    """(node_id, part_id, cnt): arcs from a node into each part, kept for all nodes, so that moves need no special case."""
    at = parts.select(F.col("node_id").alias("dst"), "part_id")
    return graph.arcs.join(at, "dst").groupBy(F.col("src").alias("node_id"), "part_id").agg(F.count(F.lit(1)).alias("cnt"))


def apply_moves(counters: DataFrame, graph: Graph, moves: DataFrame) -> DataFrame:
    """The counters after moves (node_id, p_from, p_to): only neighbours of moved nodes change."""
    near = graph.arcs.join(moves, F.col("dst") == F.col("node_id")).select("src", "p_from", "p_to")
    lost = near.select(F.col("src").alias("node_id"), F.col("p_from").alias("part_id"), F.lit(-1).cast("long").alias("cnt"))
    won = near.select(F.col("src").alias("node_id"), F.col("p_to").alias("part_id"), F.lit(1).cast("long").alias("cnt"))
    return counters.unionByName(lost).unionByName(won).groupBy("node_id", "part_id").agg(F.sum("cnt").alias("cnt")).where("cnt > 0")


def moved(parts: DataFrame, moves: DataFrame) -> DataFrame:
    m = moves.select("node_id", "p_to")
    return parts.join(m, "node_id", "left").select("node_id", F.coalesce("p_to", "part_id").alias("part_id"))


def halo_sizes(counters: DataFrame, parts: DataFrame, n: int) -> DataFrame:
    """(part_id, halo) from the counters; parts without a halo count 0."""
    own = parts.select("node_id", F.col("part_id").alias("own"))
    found = counters.join(own, "node_id").where("part_id <> own").groupBy("part_id").agg(F.count(F.lit(1)).alias("halo"))
    every = counters.sparkSession.range(n).select(F.col("id").cast("int").alias("part_id"))
    return every.join(found, "part_id", "left").select("part_id", F.coalesce("halo", F.lit(0)).cast("long").alias("halo"))


def swap_candidates(counters: DataFrame, parts: DataFrame, degrees: DataFrame, p_max: int, p_min: int) -> tuple[DataFrame, DataFrame]:
    """The nodes of the fullest part by remote neighbours, and those of the emptiest by what they would bring along."""
    inside = parts.join(degrees, "node_id").join(counters.withColumnRenamed("part_id", "at"), "node_id", "left")
    own = inside.where(F.col("part_id") == p_max).groupBy("node_id", "degree").agg(F.coalesce(F.sum(F.when(F.col("at") == p_max, F.col("cnt"))), F.lit(0)).alias("c"))
    out = own.select("node_id", (F.col("degree") - F.col("c")).alias("remote"))
    other = inside.where(F.col("part_id") == p_min).groupBy("node_id", "degree").agg(F.coalesce(F.sum(F.when(F.col("at") == p_max, F.col("cnt"))), F.lit(0)).alias("c"))
    return out, other.select("node_id", (F.col("degree") - F.col("c")).alias("remote"))


@dataclass
class Trace:
    rounds: list[tuple[int, int, int, float]] = field(default_factory=list)
    reason: str = ""


def rebalance(graph: Graph, parts: DataFrame, n: int, gamma: float = 0.005, max_rounds: int = 50, stop_rule: str = "gap", batch: int = 1, degree_slack: float | None = None, on_cycle: str = "stop", memory: int = 5) -> tuple[DataFrame, Trace]:
    """Swap nodes between the parts of largest and smallest halo until the gap closes, a cycle shows, or rounds end.

    Each round reads n numbers and at most a few nodes a swap to the driver; counters change only near the moved nodes. With
    batch over 1, the first `batch` nodes of both sides change places at once. With `degree_slack`, swaps that bring a part's
    degree sum over (1 + slack) times the mean are passed over. on_cycle "tabu" goes on past a repeated state, leaving out
    what was swapped in the last `memory` rounds. The best assignment met is returned.
    """
    degrees = cut(graph.degrees(), "degrees")
    counters, trace, seen, last = cut(affinity(graph, parts), "affinity"), Trace(), set(), None
    best, best_halo, recent = parts, None, []
    loads = {r["part_id"]: r["d"] for r in parts.join(degrees, "node_id").groupBy("part_id").agg(F.sum("degree").alias("d")).collect()}
    bound = None if degree_slack is None else max(sum(loads.values()) / n * (1 + degree_slack), max(loads.values(), default=0) if loads else 0)
    for r in range(max_rounds + 1):
        sizes = sorted((x["halo"], x["part_id"]) for x in halo_sizes(counters, parts, n).collect())
        low, high = sizes[0][0], sizes[-1][0]
        p_max = min(p for h, p in sizes if h == high)
        p_min = min(p for h, p in sizes if h == low)
        gap = 1 - low / high if high else 0.0
        trace.rounds.append((r, high, low, gap))
        if best_halo is None or high < best_halo:
            best, best_halo = parts, high
        if gap < gamma if stop_rule == "gap" else last is not None and abs(gap - last) < gamma:
            trace.reason = "converged"
            break
        state = parts.agg(F.sum(F.xxhash64("node_id", "part_id").cast("decimal(38,0)"))).first()[0]
        if state in seen and on_cycle == "stop":
            trace.reason = "cycle"
            break
        seen.add(state)
        last = gap
        if r == max_rounds or p_max == p_min:
            trace.reason = "rounds"
            break
        out, other = swap_candidates(counters, parts, degrees, p_max, p_min)
        if on_cycle == "tabu" and recent:
            held = [x for turn in recent[-memory:] for x in turn]
            out, other = (side.where(~F.col("node_id").isin(held)) for side in (out, other))
        few = batch if degree_slack is None else 16 * batch
        a = out.join(degrees, "node_id").orderBy(F.desc("remote"), "node_id").limit(few).collect()
        b = other.join(degrees, "node_id").orderBy("remote", "node_id").limit(few).collect()
        pairs = []
        for x in a:
            for y in b:
                shift = x["degree"] - y["degree"]
                if any(y["node_id"] == z["node_id"] for _, z in pairs) or bound is not None and max(loads[p_max] - shift, loads[p_min] + shift) > bound:
                    continue
                pairs.append((x, y))
                loads[p_max], loads[p_min] = loads[p_max] - shift, loads[p_min] + shift
                break
            if len(pairs) == batch:
                break
        if not pairs:
            trace.reason = "no candidates"
            break
        rows = [(x["node_id"], p_max, p_min) for x, _ in pairs] + [(y["node_id"], p_min, p_max) for _, y in pairs]
        recent.append([x[0] for x in rows])
        moves = F.broadcast(graph.nodes.sparkSession.createDataFrame(rows, "node_id long, p_from int, p_to int"))
        counters, parts = cut(apply_moves(counters, graph, moves), "affinity"), cut(moved(parts, moves), "parts")
    return best, trace


# ---- multilevel ---------------------------------------------------------------------------------


def heavy_matches(arcs: DataFrame) -> DataFrame:
    """(node_id, mate): pairs that choose each other by the heaviest arc (then the least id); node_id < mate."""
    choice = arcs.groupBy("dst").agg(F.max(F.struct("weight", (-F.col("src")).alias("s"))).alias("m")).select(F.col("dst").alias("node_id"), (-F.col("m.s")).alias("mate"))
    back = choice.select(F.col("node_id").alias("mate"), F.col("mate").alias("node_id"))
    return choice.join(back, ["node_id", "mate"]).where("node_id < mate")


def leaf_matches(arcs: DataFrame, weights: DataFrame, matches: DataFrame) -> DataFrame:
    """(node_id, mate) among nodes that heavy_matches left over: those with the same heaviest neighbour in pairs by id, and
    nodes without a neighbour likewise; hubs, whose leaves can't all be matched with them, shrink too."""
    taken = matches.select("node_id").unionByName(matches.select(F.col("mate").alias("node_id")))
    free = weights.select("node_id").join(taken, "node_id", "left_anti")
    choice = arcs.groupBy("dst").agg(F.max(F.struct("weight", (-F.col("src")).alias("s"))).alias("m")).select(F.col("dst").alias("node_id"), (-F.col("m.s")).alias("hub"))
    # the leaves of a hub are dealt by a slot of their ids, so that no window holds them all
    slot = F.floor(F.col("node_id") / 4096)
    w = Window.partitionBy("hub", "slot").orderBy("node_id")
    rows = free.join(choice, "node_id", "left").select("node_id", F.coalesce("hub", F.lit(-1)).alias("hub"), slot.alias("slot")).withColumn("at", F.row_number().over(w) - 1)
    pairs = rows.groupBy("hub", "slot", F.floor(F.col("at") / 2).alias("two")).agg(F.min("node_id").alias("node_id"), F.max("node_id").alias("mate"))
    return pairs.where("node_id < mate").select("node_id", "mate")


def contract(arcs: DataFrame, weights: DataFrame, matches: DataFrame) -> tuple[DataFrame, DataFrame, DataFrame]:
    """Arcs, weights and the map (node_id, to) of the graph in which matched nodes are one."""
    to = weights.select("node_id").join(matches.select(F.col("mate").alias("node_id"), F.col("node_id").alias("to")), "node_id", "left").select("node_id", F.coalesce("to", "node_id").alias("to"))
    a, b = to.select(F.col("node_id").alias("src"), F.col("to").alias("s")), to.select(F.col("node_id").alias("dst"), F.col("to").alias("d"))
    new = arcs.join(a, "src").join(b, "dst").where("s <> d").groupBy(F.col("s").alias("src"), F.col("d").alias("dst")).agg(F.sum("weight").alias("weight"))
    w = weights.join(to, "node_id").groupBy(F.col("to").alias("node_id")).agg(F.sum("size").alias("size"), F.sum("degree").alias("degree"))
    return new, w, to


def split_small(nodes: np.ndarray, size: np.ndarray, degree: np.ndarray, arcs: np.ndarray, n: int, slack=(0.03, 0.05), rounds: int = 12) -> np.ndarray:
    """Parts of a small weighted graph: breadth-first growth by heaviest link, then moves that cut less within the bounds.

    A part has grown when the larger of its two loads, against the mean of the parts, is full. Parts over a bound then shed
    nodes to any part with room, so that both bounds hold (where a node is heavier than a bound, the node is the bound).
    """
    index = {int(x): i for i, x in enumerate(nodes)}
    near: list[dict[int, float]] = [{} for _ in nodes]
    for s, d, w in arcs:
        near[index[int(d)]][index[int(s)]] = float(w)
    weight = np.stack([size, degree], 1).astype(float)
    mean = np.maximum(weight.sum(0) / n, 1e-9)
    bound = np.maximum(mean * (1 + np.array(slack)), weight.max(0) if len(nodes) else 0)
    part, load = np.full(len(nodes), -1), np.zeros((n, 2))
    heavy = np.argsort(-(weight / mean).max(1), kind="stable")

    def put(i: int, p: int) -> None:
        if part[i] >= 0:
            load[part[i]] -= weight[i]
        part[i] = p
        load[p] += weight[i]

    def links(i: int) -> np.ndarray:
        out = np.zeros(n)
        for j, w in near[i].items():
            if part[j] >= 0:
                out[part[j]] += w
        return out

    fresh = 0
    for p in range(n):
        pull: dict[int, float] = {}
        while (load[p] / mean).max() < 1 - 1e-9:
            free = [(w, -i) for i, w in pull.items() if part[i] < 0 and (load[p] + weight[i] <= bound + 1e-9).all()]
            if free:
                i = -max(free)[1]
            else:
                while fresh < len(nodes) and part[fresh] >= 0:
                    fresh += 1
                i = fresh if fresh < len(nodes) else None
                if i is None or load[p].any() and not (load[p] + weight[i] <= bound + 1e-9).all():
                    break
            put(i, p)
            pull.pop(i, None)
            for j, w in near[i].items():
                if part[j] < 0:
                    pull[j] = pull.get(j, 0.0) + w
    for i in heavy:
        if part[i] < 0:
            put(i, int(np.argmin(((load + weight[i]) / bound).max(1))))
    for _ in range(4 * len(nodes)):  # shed
        over = (load / bound).max(1)
        p = int(np.argmax(over))
        if over[p] <= 1 + 1e-9:
            break
        mine = np.flatnonzero(part == p)
        after = ((load[None] + weight[mine][:, None]) / bound).max(2)
        after[:, p] = np.inf
        left = ((load[p] - weight[mine]) / bound).max(1)
        mark = np.maximum(np.maximum(after, left[:, None]), 1.0)
        if mark.min() < over[p] - 1e-12:
            ties = np.argwhere(mark <= mark.min() + 1e-12)[:64]
            pull = [links(mine[i]) for i, _ in ties]  # the one that adds least to the cut
            i, q = ties[int(np.argmin([x[p] - x[q] for x, (_, q) in zip(pull, ties)]))]
            put(mine[i], int(q))
            continue
        best = None
        for q in range(n):  # no node alone helps: two that change places
            others = np.flatnonzero(part == q)
            if q == p or not len(others):
                continue
            shift = weight[mine][:, None] - weight[others][None]
            worst = np.maximum(((load[p] - shift) / bound).max(2), ((load[q] + shift) / bound).max(2))
            i, j = np.unravel_index(int(np.argmin(worst)), worst.shape)
            if worst[i, j] < over[p] - 1e-12 and (best is None or worst[i, j] < best[0]):
                best = (worst[i, j], mine[i], others[j], q)
        if best is None:
            break
        _, i, j, q = best
        put(i, q)
        put(j, p)
    if (load / bound).max() > 1 + 1e-9:  # still not: heaviest first to the part that stays lightest, then less cut by the moves below
        kept, worst = part.copy(), (load / bound).max()
        for restart in range(2):
            part[:], load[:] = -1, 0
            for i in heavy if not restart else np.argsort(-weight[:, 1], kind="stable"):
                put(i, int(np.argmin(((load + weight[i]) / mean).max(1) + 1e-6 * (load / mean).sum(1))))
            if (load / bound).max() < worst:
                break
        else:
            part[:], load[:] = -1, 0
            for i, q in enumerate(kept):
                put(i, int(q))
    for _ in range(rounds):
        moves = 0
        for i in range(len(nodes)):
            to = links(i)
            room = (load + weight[i] <= bound + 1e-9).all(1)
            room[part[i]] = False
            gain = np.where(room, to - to[part[i]], -1.0)
            p = int(np.argmax(gain))
            if gain[p] > 0:
                put(i, p)
                moves += 1
        if not moves:
            break
    return part


def refine(graph_arcs: DataFrame, weights: DataFrame, parts: DataFrame, n: int, slack=(0.03, 0.05)) -> DataFrame:
    """One round of label moves: each boundary node asks for the part that holds most of its links; the largest gains
    enter, as far as the part's free room in nodes and degree goes. Nodes of even and odd hash move in turn."""
    total = weights.agg(F.sum("size").alias("s"), F.sum("degree").alias("d"), F.max("size").alias("ms"), F.max("degree").alias("md")).first()
    bound = [max(t / n * (1 + x), m) for t, x, m in ((total["s"] or 0, slack[0], total["ms"] or 0), (total["d"] or 0, slack[1], total["md"] or 0))]
    for turn in (0, 1):
        own = parts.join(weights, "node_id")
        load = own.groupBy("part_id").agg(F.sum("size").alias("s"), F.sum("degree").alias("d"))
        at = parts.select(F.col("node_id").alias("src"), F.col("part_id").alias("p"))
        pull = graph_arcs.join(at, "src").groupBy(F.col("dst").alias("node_id"), "p").agg(F.sum("weight").alias("w"))
        mine = pull.join(own, "node_id").where(F.pmod(mix(F.col("node_id")), F.lit(2)) == turn)
        best = mine.groupBy("node_id", "part_id", "size", "degree").agg(F.max(F.struct("w", (-F.col("p")).alias("q"))).alias("top"), F.coalesce(F.max(F.when(F.col("p") == F.col("part_id"), F.col("w"))), F.lit(0)).alias("here"))
        ask = best.select("node_id", "size", "degree", (-F.col("top.q")).alias("to"), (F.col("top.w") - F.col("here")).alias("gain"), "part_id").where("gain > 0 and to <> part_id")
        first = Window.partitionBy("to").orderBy(F.desc("gain"), "node_id").rowsBetween(Window.unboundedPreceding, 0)
        room = load.select(F.col("part_id").alias("to"), (F.lit(bound[0]) - F.col("s")).alias("rs"), (F.lit(bound[1]) - F.col("d")).alias("rd"))
        inside = ask.withColumn("cs", F.sum("size").over(first)).withColumn("cd", F.sum("degree").over(first)).join(room, "to").where("cs <= rs and cd <= rd")
        parts = cut(parts.join(inside.select("node_id", "to"), "node_id", "left").select("node_id", F.coalesce("to", "part_id").cast("int").alias("part_id")), "parts")
    return parts


Coarse = tuple[list[tuple[DataFrame, DataFrame, DataFrame]], DataFrame, DataFrame]


def coarsen(graph: Graph, n: int, coarse_nodes: int = 1000, coarse_arcs: int = 200_000) -> Coarse:
    """(arcs, weights, map) of each level, and arcs and weights of the coarsest graph. Contraction goes on until nodes and arcs
    are within their bounds; it does not depend on the bounds of parts, so that several partitions can share it."""
    arcs = cut(graph.arcs.withColumn("weight", F.lit(1).cast("long")), "arcs")
    weights = cut(graph.degrees().withColumn("size", F.lit(1).cast("long")), "weights")
    levels, count = [], weights.count()
    least = max(8 * n, 64)
    while count > coarse_nodes or count > least and arcs.count() > coarse_arcs:
        matches = cut(heavy_matches(arcs), "matches")
        matches = matches.unionByName(leaf_matches(arcs, weights, matches))
        new, w, to = contract(arcs, weights, cut(matches, "matches"))
        new, w, to = cut(new, "arcs"), cut(w, "weights"), cut(to, "map")
        levels.append((arcs, weights, to))
        smaller = w.count()
        if smaller == count:
            raise RuntimeError("multilevel: no two nodes can be matched")
        arcs, weights, count = new, w, smaller
    return levels, arcs, weights


def multilevel(graph: Graph, n: int, slack=(0.03, 0.05), coarse_nodes: int = 1000, rounds: int = 2, balance_degree: bool = True, coarse_arcs: int = 200_000, coarse: Coarse | None = None) -> DataFrame:
    """Stage one: least cut within bounds on node count and (unless switched off) degree sum. Without the bound on
    degrees this is the min-cut baseline. coarse: what coarsen() gives for the same graph, n and bounds."""
    spark = graph.nodes.sparkSession
    if not balance_degree:
        slack = (slack[0], 1e9)
    levels, arcs, weights = coarse or coarsen(graph, n, coarse_nodes, coarse_arcs)
    # the coarsest graph is bounded by coarse_nodes, and so are its arcs
    rows, links = weights.orderBy("node_id").collect(), arcs.collect()
    ids, size, degree = (np.array([r[c] for r in rows], np.int64) for c in ("node_id", "size", "degree"))
    split = split_small(ids, size, degree, np.array([(x["src"], x["dst"], x["weight"]) for x in links], np.int64).reshape(-1, 3), n, slack)
    parts = spark.createDataFrame([(int(i), int(p)) for i, p in zip(ids, split)], "node_id long, part_id int")
    for finer, w, to in reversed(levels):
        parts = cut(to.join(parts.withColumnRenamed("node_id", "to"), "to").select("node_id", "part_id"), "parts")
        for _ in range(rounds):
            parts = refine(finer, w, parts, n, slack)
    return parts


def locality_aware(graph: Graph, n: int, gamma: float = 0.005, max_rounds: int = 20) -> tuple[DataFrame, Trace]:
    """Both stages."""
    return rebalance(graph, multilevel(graph, n), n, gamma, max_rounds, degree_slack=0.05)


def materialise(graph: Graph, parts: DataFrame, path: str) -> None:
    """Each part's nodes and the arcs that end in them, written by part."""
    arcs = graph.arcs.join(parts.withColumnRenamed("node_id", "dst"), "dst")
    arcs.repartition("part_id").sortWithinPartitions("part_id", "dst", "src").write.partitionBy("part_id").parquet(f"{path}/arcs")
    parts.repartition("part_id").write.partitionBy("part_id").parquet(f"{path}/nodes")
