"""Trainers compared with each other: layer-shared training in bins (shared.py) on the full graph, isolated parts, boundary
sampling and sampled mini-batches.

curves() trains them with Spark. Net is the mean-aggregate model in numpy; train_alone() trains the same variants with the whole
graph in one worker's memory: what curves() must equal on small graphs.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..plans.lineage import cut, dense_rank
from ..sources.graphs import Graph


def start_weights(d_in: int, hidden: int, classes: int, layers: int, seed: int = 1) -> list[dict[str, np.ndarray]]:
    rng, widths = np.random.default_rng(seed), [d_in] + [hidden] * (layers - 1) + [classes]
    return [{n: rng.normal(size=(a, b)) / np.sqrt(a) for n in ("own", "near")} | {"bias": np.zeros(b)} for a, b in zip(widths, widths[1:])]


@dataclass
class Adam:
    """Adaptive-moment steps; `plain` makes them plain gradient steps."""

    rate: float = 0.01
    plain: bool = False
    t: int = 0

    def step(self, weights, grads) -> None:
        self.t += 1
        if not hasattr(self, "m"):
            self.m = [{k: np.zeros_like(v) for k, v in w.items()} for w in weights]
            self.v = [{k: np.zeros_like(v) for k, v in w.items()} for w in weights]
        for w, g, m, v in zip(weights, grads, self.m, self.v):
            for k in w:
                if self.plain:
                    w[k] -= self.rate * g[k]
                    continue
                m[k] = 0.9 * m[k] + 0.1 * g[k]
                v[k] = 0.999 * v[k] + 0.001 * g[k] ** 2
                w[k] -= self.rate * (m[k] / (1 - 0.9**self.t)) / (np.sqrt(v[k] / (1 - 0.999**self.t)) + 1e-8)


def softmax_loss(logits: np.ndarray, label: np.ndarray, on: np.ndarray) -> tuple[float, np.ndarray]:
    """Summed loss and its gradient on the rows `on` (label >= 0)."""
    e = np.exp(logits - logits.max(1, keepdims=True))
    p = e / e.sum(1, keepdims=True)
    grad = np.zeros_like(p)
    at = np.flatnonzero(on)
    grad[at] = p[at]
    grad[at, label[at]] -= 1
    return float(-np.log(np.maximum(p[at, label[at]], 1e-300)).sum()), grad


def summed(at: np.ndarray, rows: np.ndarray, n: int) -> np.ndarray:
    """The sums of rows (row, column) by their place `at`, 0 to n - 1, in the order they come."""
    return np.stack([np.bincount(at, weights=rows[:, c], minlength=n) for c in range(rows.shape[1])], 1)


class Net:
    """Mean-aggregate model on arcs given as numbers (src, dst) of n nodes."""

    def __init__(self, weights: list[dict[str, np.ndarray]]):
        self.weights = weights

    @staticmethod
    def spread(x: np.ndarray, src: np.ndarray, dst: np.ndarray, n: int, scale: np.ndarray) -> np.ndarray:
        return summed(dst, x[src], n) * scale[:, None]

    def forward(self, x: np.ndarray, src: np.ndarray, dst: np.ndarray) -> list[tuple[np.ndarray, np.ndarray, np.ndarray]]:
        n, kept, h = len(x), [], x
        scale = 1.0 / np.maximum(np.bincount(dst, minlength=n), 1)
        for k, w in enumerate(self.weights):
            a = self.spread(h, src, dst, n, scale)
            z = h @ w["own"] + a @ w["near"] + w["bias"]
            kept.append((h, a, z))
            h = np.maximum(z, 0) if k < len(self.weights) - 1 else z
        return kept

    def backward(self, kept, grad: np.ndarray, src: np.ndarray, dst: np.ndarray) -> list[dict[str, np.ndarray]]:
        n, out = len(grad), []
        scale = 1.0 / np.maximum(np.bincount(dst, minlength=n), 1)
        for k in range(len(self.weights) - 1, -1, -1):
            (h, a, z), w = kept[k], self.weights[k]
            if k < len(self.weights) - 1:
                grad = grad * (z > 0)
            out.append({"own": h.T @ grad, "near": a.T @ grad, "bias": grad.sum(0)})
            back = (grad @ w["near"].T) * scale[:, None]
            below = grad @ w["own"].T
            grad = below + summed(src, back[dst], n)
        return out[::-1]

    def accuracy(self, x, src, dst, label, on) -> float:
        return float((self.forward(x, src, dst)[-1][2].argmax(1)[on] == label[on]).mean()) if on.any() else 0.0


# ---- the compared trainers ----------------------------------------------------------------------

TRAINERS = ("full", "isolated", "boundary_half", "sampled")


def arcs_into(first_arc: np.ndarray, nodes: np.ndarray) -> np.ndarray:
    """The ascending numbers of the arcs that end in `nodes`, where those of node i are first_arc[i] to first_arc[i + 1]."""
    nodes = np.sort(nodes)
    start, n = first_arc[nodes], first_arc[nodes + 1] - first_arc[nodes]
    return np.arange(n.sum()) + np.repeat(start - (np.cumsum(n) - n), n)


def train_alone(kind: str, x, src, dst, part, label, split, epochs: int, hidden: int, classes: int, rate: float, seed: int = 1, batch: int = 64, fanouts=(25, 10)) -> Iterator[tuple[int, int, float, float]]:
    """(epoch, updates, loss, test accuracy) after each epoch."""
    net, opt, rng = Net(start_weights(x.shape[1], hidden, classes, 2, seed)), Adam(rate), np.random.default_rng(seed)
    train, test, updates = (split == 0) & (label >= 0), (split == 2) & (label >= 0), 0
    inside = part[src] == part[dst]
    first_arc = np.searchsorted(dst, np.arange(len(x) + 1))  # arcs lie in the order of dst
    for epoch in range(1, epochs + 1):
        s, d, loss = src, dst, 0.0
        if kind == "isolated":
            s, d = src[inside], dst[inside]
        elif kind == "boundary_half":
            halo = rng.random(len(x)) < 0.5
            keep = inside | halo[src]
            s, d = src[keep], dst[keep]
        if kind == "sampled":
            order = rng.permutation(np.flatnonzero(train))
            for at in range(0, len(order), batch):
                seeds, front, rows = order[at : at + batch], order[at : at + batch], []
                for f in fanouts:
                    near = arcs_into(first_arc, front)
                    near = near[rng.permutation(len(near))]
                    near = near[np.argsort(dst[near], kind="stable")]
                    first = np.r_[True, dst[near][1:] != dst[near][:-1]] if len(near) else np.empty(0, bool)
                    rank = np.arange(len(near)) - np.maximum.accumulate(np.where(first, np.arange(len(near)), 0)) if len(near) else near
                    near = near[rank < f]
                    rows.append(near)
                    front = np.union1d(front, src[near])
                e = np.unique(np.concatenate(rows))
                # only nodes that the batch reaches; the others have no gradient
                at_hand = np.union1d(front, seeds)
                own_src, own_dst = np.searchsorted(at_hand, src[e]), np.searchsorted(at_hand, dst[e])
                on = np.zeros(len(at_hand), bool)
                on[np.searchsorted(at_hand, seeds)] = True
                kept = net.forward(x[at_hand], own_src, own_dst)
                part_loss, grad = softmax_loss(kept[-1][2], label[at_hand], on)
                opt.step(net.weights, net.backward(kept, grad / len(seeds), own_src, own_dst))
                loss, updates = loss + part_loss, updates + 1
        else:
            kept = net.forward(x, s, d)
            loss, grad = softmax_loss(kept[-1][2], label, train)
            opt.step(net.weights, net.backward(kept, grad / max(train.sum(), 1), s, d))
            updates += 1
        # isolated workers see no other part when they are tested, either
        use = (src[inside], dst[inside]) if kind == "isolated" else (src, dst)
        yield epoch, updates, loss / max(train.sum(), 1), net.accuracy(x, *use, label, test)


def _seeds(nodes: DataFrame, epochs: int, batch: int, seed: int) -> DataFrame:
    """(epoch, batch, node_id): all labelled training nodes in each epoch, in a random order of its own."""
    on = nodes.where("split = 0 and label is not null").select("node_id", F.explode(F.sequence(F.lit(1), F.lit(epochs))).alias("epoch"))
    by = F.struct("epoch", F.xxhash64(F.lit(seed), "epoch", "node_id").alias("drawn"), "node_id")
    ranked, total = dense_rank(on.withColumn("by", by), "by")
    at = F.col("rank") - (F.col("epoch") - 1) * (total // epochs)
    return ranked.select("epoch", F.floor(at / batch).cast("long").alias("batch"), "node_id")


def _batch_rows(nodes: DataFrame, arcs: DataFrame, seeds: DataFrame, fanouts, seed: int) -> DataFrame:
    """(epoch, batch, kind, a, b, h, label): for each batch what it reaches, nodes (kind 0; label: of seeds only) and then
    arcs (kind 1, from b to a). Of the arcs into a node that a batch has reached, each hop draws at most its fan-out."""
    front, drawn = cut(seeds.select("epoch", "batch", "node_id"), "front"), None
    for hop, f in enumerate(fanouts):
        w = Window.partitionBy("epoch", "batch", "dst").orderBy(F.xxhash64(F.lit(seed + hop), "epoch", "batch", "dst", "src"), "src")
        met = front.join(arcs, F.col("node_id") == F.col("dst")).select("epoch", "batch", "dst", "src")
        picked = cut(met.withColumn("_n", F.row_number().over(w)).where(F.col("_n") <= f).drop("_n"), "drawn")
        drawn = picked if drawn is None else drawn.unionByName(picked)
        front = cut(front.unionByName(picked.select("epoch", "batch", F.col("src").alias("node_id"))).distinct(), "front")
    mine = seeds.select("epoch", "batch", "node_id", F.lit(True).alias("seed"))
    held = front.join(nodes, "node_id").join(mine, ["epoch", "batch", "node_id"], "left")
    held = held.select("epoch", "batch", F.lit(0).alias("kind"), F.col("node_id").alias("a"), F.lit(None).cast("long").alias("b"), "h", F.when(F.col("seed"), F.col("label")).alias("label"))
    links = drawn.distinct().select("epoch", "batch", F.lit(1).alias("kind"), F.col("dst").alias("a"), F.col("src").alias("b"), F.lit(None).cast("array<double>").alias("h"), F.lit(None).cast("int").alias("label"))
    return held.unionByName(links)


def _grouped(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[int, pa.Table]]:
    """(epoch, rows) of each mini-batch, from rows in the order of epochs and batches."""
    held, at = [], None
    for b in batches:
        epoch, batch = (b.column(c).to_numpy() for c in ("epoch", "batch"))
        ends = np.flatnonzero((epoch[1:] != epoch[:-1]) | (batch[1:] != batch[:-1])) + 1
        for low, high in zip([0, *ends], [*ends, len(epoch)]):
            if low == high:
                continue
            key = int(epoch[low]), int(batch[low])
            if held and key != at:
                yield at[0], pa.Table.from_batches(held)
                held = []
            at = key
            held.append(b.slice(low, high - low))
    if held:
        yield at[0], pa.Table.from_batches(held)


def _stepped(d: int, hidden: int, classes: int, rate: float, seed: int):
    """Rows of mini-batches in their order to (epoch, updates, loss, weights) after each epoch; holds one batch at a time."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        net, opt = Net(start_weights(d, hidden, classes, 2, seed)), Adam(rate)
        at, updates, loss = None, 0, 0.0

        def state() -> pa.RecordBatch:
            flat = np.concatenate([w[k].ravel() for w in net.weights for k in sorted(w)])
            return pa.RecordBatch.from_arrays([pa.array([at], pa.int32()), pa.array([updates], pa.int64()), pa.array([loss]), pa.array([flat.tolist()])], names=["epoch", "updates", "loss", "weights"])

        for epoch, rows in _grouped(batches):
            if at is not None and epoch != at:
                yield state()
                loss = 0.0
            at = epoch
            node = pc.equal(rows.column("kind"), 0)
            nodes, arcs = rows.filter(node), rows.filter(pc.invert(node))
            ids = nodes.column("a").to_numpy()  # in their order
            dst, src = (np.searchsorted(ids, arcs.column(c).to_numpy()) for c in ("a", "b"))
            x = nodes.column("h").combine_chunks().flatten().to_numpy(zero_copy_only=False).reshape(-1, d)
            label = pc.fill_null(nodes.column("label"), -1).to_numpy().astype(np.int64)
            kept = net.forward(x, src, dst)
            more, grad = softmax_loss(kept[-1][2], label, label >= 0)
            opt.step(net.weights, net.backward(kept, grad / (label >= 0).sum(), src, dst))
            loss, updates = loss + more, updates + 1
        if at is not None:
            yield state()

    return run


def fit_sampled(nodes: DataFrame, arcs: DataFrame, classes: int, d: int, epochs: int, hidden: int, rate: float, seed: int = 1, batch: int = 64, fanouts=(25, 10)) -> list[tuple[int, float, list[dict[str, np.ndarray]]]]:
    """(updates, summed loss, weights) after each epoch of sampled mini-batches. nodes: (node_id, h, label, split).

    All blocks are drawn and joined by Spark. Each update needs the weights of the one before, so one task takes the steps;
    the batches pass through it in their order, one in memory at a time."""
    rows = _batch_rows(nodes, arcs, cut(_seeds(nodes, epochs, batch, seed), "seeds"), fanouts, seed)
    in_turn = rows.repartition(1).sortWithinPartitions("epoch", "batch", "kind", "a", "b")
    found = {r["epoch"]: r for r in in_turn.mapInArrow(_stepped(d, hidden, classes, rate, seed), "epoch int, updates long, loss double, weights array<double>").collect()}
    out = []
    for epoch in range(1, epochs + 1):
        weights, at = start_weights(d, hidden, classes, 2, seed), 0
        if epoch in found:
            flat = np.array(found[epoch]["weights"])
            for w in weights:
                for k in sorted(w):
                    w[k], at = flat[at : at + w[k].size].reshape(w[k].shape), at + w[k].size
        out.append((found[epoch]["updates"], found[epoch]["loss"], weights) if epoch in found else (0, 0.0, weights))
    return out


def curves(graph: Graph, features: DataFrame, labels: DataFrame, parts: DataFrame, classes: int, epochs: int = 20, hidden: int = 16, rate: float = 0.02, trainers=TRAINERS, seed: int = 1, bin_size: int = 1000, batch: int = 64, fanouts=(25, 10)) -> DataFrame:
    """(trainer, epoch, updates, loss, accuracy): the compared trainers, on graphs of any size.

    The full trainer is layer-shared training in bins (shared.py); the isolated one has only the arcs inside parts, also when
    it is tested; boundary_half takes half of the foreign neighbours in each epoch. These run side by side in one table of
    bins. What comes to the driver is bounded by parts, parameters and epochs.
    labels: (node_id, label or null, split: 0 train, 1 valid, 2 test)."""
    from . import shared
    from .schedule import RUN

    spark = graph.nodes.sparkSession
    h = F.transform("h", lambda v: v.cast("double")).alias("h")
    nodes = graph.nodes.join(features, "node_id").join(labels, "node_id").join(parts, "node_id")
    nodes = cut(nodes.select("node_id", h, F.col("label").cast("int").alias("label"), "split", "part_id"), "nodes")
    if nodes.isEmpty():
        return spark.createDataFrame([], "trainer string, epoch long, updates long, loss double, accuracy double")
    d = nodes.select(F.size("h")).first()[0]
    s, t = (nodes.select(F.col("node_id").alias(c), F.col("part_id").alias(f"_{c}")) for c in ("src", "dst"))
    arcs = cut(graph.arcs.join(s, "src").join(t, "dst").select("src", "dst", (F.col("_src") != F.col("_dst")).alias("foreign")), "arcs")

    whole = [k for k in trainers if k != "sampled"]
    stack = whole or ["full"]  # the sampled trainer is tested on the full one's bins
    if "sampled" in trainers and "isolated" in stack and len(stack) == 1:
        stack = [*stack, "full"]
    runs = F.explode(F.sequence(F.lit(0), F.lit(len(stack) - 1))).alias("run")
    kind = F.element_at(F.array(*[F.lit(k) for k in stack]), F.col("run") + 1)
    of = lambda c: (F.col(c) * 64 + F.col("run")).alias(c)
    every = cut(nodes.select("*", runs).select(of("node_id"), "h", "label", "split", (F.col("part_id") + F.col("run") * RUN).cast("int").alias("part_id")), "nodes")
    links = arcs.select("*", runs).where((kind != "isolated") | ~F.col("foreign"))
    links = cut(links.select(of("src"), of("dst"), ((kind == "boundary_half") & F.col("foreign")).alias("halved")), "arcs")
    bins = shared.make_bins(Graph(every.select("node_id"), links), every.select("node_id", "part_id"), bin_size)
    x, told = every.select("node_id", "h"), every.select("node_id", "label", "split")

    def taken(epoch: int, arcs: DataFrame) -> DataFrame:
        return arcs.where(~F.col("halved") | (F.pmod(F.xxhash64(F.lit(seed), F.lit(epoch), "src"), F.lit(2)) == 0)).drop("halved")

    rows = []
    if whole:
        done = shared.fit_runs(bins, x, told, classes, d, runs=len(stack), epochs=epochs, hidden=hidden, rate=rate, seed=seed, arcs_at=taken)
        hits = shared.accuracies(bins, x, told, d, {r: done[r].after for r in range(len(whole))})
        rows += [(k, e, e, done[r].history[e - 1][1], hits[r][e - 1]) for r, k in enumerate(whole) for e in range(1, epochs + 1)]
    if "sampled" in trainers:
        got = fit_sampled(nodes, arcs.select("src", "dst"), classes, d, epochs, hidden, rate, seed, batch, fanouts)
        open_run = next(r for r, k in enumerate(stack) if k != "isolated")
        hits = shared.accuracies(bins, x, told, d, {open_run: [w for _, _, w in got]})[open_run]
        n = max(nodes.where("split = 0 and label is not null").count(), 1)
        rows += [("sampled", e, u, loss / n, hit) for e, ((u, loss, _), hit) in enumerate(zip(got, hits), 1)]
    return spark.createDataFrame(rows, "trainer string, epoch long, updates long, loss double, accuracy double")


# ---- who needs what -------------------------------------------------------------


def routes(graph: Graph, parts: DataFrame) -> DataFrame:
    """(node_id, part_id): the foreign parts that need a node; fixed for all epochs and layers."""
    from .partition import ends

    return ends(graph.arcs, parts).where("p_src <> p_dst").select(F.col("src").alias("node_id"), F.col("p_dst").alias("part_id")).distinct()
