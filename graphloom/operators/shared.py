"""Layer-shared training on Spark, in bins.

Every layer of every epoch is a join of the vectors with the static table of who holds what, and one grouped kernel for
each bin of each part: a task holds a bin's targets and their neighbours, never a part. Gradients go back the same way,
bin by bin in reverse: the kernel takes the inputs again and gives each held node its share of the gradient, and the
parameters' gradients by part. Parts are combined after an epoch, or layer by layer while lower layers are due.
"""

from __future__ import annotations

import copy
from collections.abc import Callable
from dataclasses import dataclass, field, replace

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.lineage import cut
from ..sources.graphs import Graph
from . import layers as L
from . import order as O
from .schedule import RUN
from .train import Adam


@dataclass
class Bins:
    """held: (part_id, bin_id, node_id, own, degree); arcs: (part_id, bin_id, src, dst, other columns) into targets; parts:
    (node_id, part_id)."""

    held: DataFrame
    arcs: DataFrame
    parts: DataFrame


def make_bins(graph: Graph, parts: DataFrame, size: int) -> Bins:
    """Bins of `size` targets of each part, boundary nodes first; written once and used by all epochs and layers."""
    order = parts.select("node_id", F.col("node_id").alias("bfs_pos"))
    bins = cut(O.pack(O.priority_list(graph, parts, order), size), "bins")
    own = bins.select("part_id", "bin_id", F.col("node_id").alias("dst"))
    more = [c for c in graph.arcs.columns if c not in ("src", "dst")]
    arcs = cut(graph.arcs.join(own, "dst").select("part_id", "bin_id", "src", "dst", *more), "arcs")
    held = O.bin_subgraph(bins, graph).join(graph.degrees(), "node_id")
    return Bins(cut(held.select("part_id", "bin_id", "node_id", (F.col("role") == "target").alias("own"), "degree"), "held"), arcs, parts)


def _vectors(t: pa.Table, name: str, width: int) -> np.ndarray:
    return t.column(name).combine_chunks().flatten().to_numpy(zero_copy_only=False).reshape(-1, width)


def _piece(held: pa.Table, arcs: pa.Table, d: int) -> tuple[L.Piece, np.ndarray, pa.Table]:
    ids = held.column("node_id").to_numpy()
    order = np.argsort(ids)
    held, ids = held.take(pa.array(order)), ids[order]
    own = np.flatnonzero(held.column("own").to_numpy(zero_copy_only=False))
    src, dst = (np.searchsorted(ids, arcs.column(c).to_numpy()) for c in ("src", "dst"))
    # sums must not depend on the order in which rows come
    by = np.lexsort((src, dst))
    return L.Piece(_vectors(held, "h", d), held.column("degree").to_numpy().astype(float), own, src[by], dst[by]), ids, held


def _listed(x: np.ndarray) -> pa.Array:
    x = np.ascontiguousarray(x, np.float64)
    return pa.ListArray.from_arrays(pa.array(np.arange(len(x) + 1, dtype=np.int32) * x.shape[1]), pa.array(x.ravel()))


def _forward(model: str, of_run: list[dict], d: int, last: bool):
    def run(key, held: pa.Table, arcs: pa.Table) -> pa.Table:
        p, ids, _ = _piece(held, arcs, d)
        z = L.forward(model, of_run[key[0].as_py() // RUN], p, last)
        return pa.table({"node_id": pa.array(ids[p.own]), "z": _listed(z)})

    return run


def _backward(model: str, of_run: list[dict], d: int, last: bool):
    names = sorted(of_run[0])

    def run(key, held: pa.Table, arcs: pa.Table) -> pa.Table:
        w = of_run[key[0].as_py() // RUN]
        p, ids, held = _piece(held, arcs, d)
        back, grads = L.backward(model, w, p, _vectors(held.take(pa.array(p.own)), "g", len(w["bias"])), last)
        flat = np.concatenate([grads[n].ravel() for n in names])
        rows = pa.concat_arrays([_listed(back), _listed(flat[None])])
        part = key[0].as_py()
        return pa.table({"part_id": pa.array([part] * (len(ids) + 1), pa.int32()), "node_id": pa.array([*ids.tolist(), None], pa.int64()), "g": rows})

    return run


def _unpacked(flat: np.ndarray, w: dict) -> dict:
    out, at = {}, 0
    for n in sorted(w):
        out[n] = flat[at : at + w[n].size].reshape(w[n].shape)
        at += w[n].size
    return out


@dataclass
class Run:
    """What training gives: the weights, (epoch, loss, labelled, test accuracy) before each epoch's step, and the weights
    after each."""

    weights: list[dict[str, np.ndarray]]
    history: list[tuple[int, float, int, float]] = field(default_factory=list)
    after: list[list[dict[str, np.ndarray]]] = field(default_factory=list)


def _added(rows: DataFrame, by: str, width: int) -> DataFrame:
    sums = rows.groupBy(by).agg(*[F.sum(F.element_at("g", i + 1)).alias(f"_{i}") for i in range(width)])
    return sums.select(by, F.array(*[F.col(f"_{i}") for i in range(width)]).alias("g"))


def fit(graph: Graph, features: DataFrame, labels: DataFrame, parts: DataFrame, classes: int, d: int, bin_size: int = 1000, **options) -> Run:
    """Layer-shared training of one run; see fit_runs()."""
    return fit_runs(make_bins(graph, cut(parts, "parts"), bin_size), features, labels, classes, d, **options)[0]


def fit_runs(
    bins: Bins, features: DataFrame, labels: DataFrame, classes: int, d: int, runs: int = 1, model: str = "mean", epochs: int = 2, hidden: int = 16, layers: int = 2, heads: int = 8,
    rate: float = 0.02, seed: int = 1, plain: bool = False, sync: str = "epoch", combine: str = "weighted", average: str = "gradients", arcs_at: Callable[[int, DataFrame], DataFrame] | None = None,
) -> list[Run]:
    """Layer-shared training; labels: (node_id, label or null, split: 0 train, 1 valid, 2 test).

    Runs with weights of their own go on side by side in one table of bins: the part ids of run r are r * RUN and more.
    arcs_at: the arcs (of bins.arcs) that an epoch takes. sync: parameters step after an epoch or after each layer's
    gradient. combine: parts count by their labelled nodes ("weighted": equal to one worker) or alike ("plain").
    average: the parts' "gradients", or their "parameters" after each took a step of its own. To the driver come n numbers
    for each parameter and part.
    """
    done = [Run(L.start_weights(model, d, hidden, classes, layers, heads, seed)) for _ in range(runs)]
    widths = [d] + [hidden] * (layers - 1) + [classes]
    x = cut(features.select("node_id", F.transform("h", lambda v: v.cast("double")).alias("h")), "features")
    told = cut(labels.join(bins.parts, "node_id").select("node_id", "part_id", "label", "split"), "labels")
    counted = {r["part_id"]: r["n"] for r in told.where("split = 0 and label is not null").groupBy("part_id").agg(F.count(F.lit(1)).alias("n")).collect()}
    counts = [{p: n for p, n in counted.items() if p // RUN == r} for r in range(runs)]
    total = [max(sum(c.values()), 1) for c in counts]
    shared, alone = Adam(rate, plain), {p: Adam(rate, plain) for p in counted}
    steps = [[copy.deepcopy(shared) for _ in range(layers)] for _ in range(runs)]
    of_parts = {p: [copy.deepcopy(a) for _ in range(layers)] for p, a in alone.items()}

    def step(r: int, k: int, of_part: dict[int, np.ndarray]) -> None:
        w, counts_r = done[r].weights[k], counts[r]
        share = {p: (n / total[r] if combine == "weighted" else 1 / len(counts_r)) for p, n in counts_r.items()}
        grads = {p: _unpacked(of_part[p] / n, w) for p, n in counts_r.items()}
        if average == "gradients":
            steps[r][k].step([w], [{n: sum(share[p] * grads[p][n] for p in counts_r) for n in w}])
            return
        moved = {}
        for p in counts_r:
            moved[p] = copy.deepcopy(w)
            of_parts[p][k].step([moved[p]], [grads[p]])
        for n in w:
            w[n] = sum(share[p] * moved[p][n] for p in counts_r)

    for epoch in range(1, epochs + 1):
        inputs, outs, h = [], [], x
        arcs = (arcs_at(epoch, bins.arcs) if arcs_at else bins.arcs).groupBy("part_id", "bin_id")
        for k in range(layers):
            inputs.append(h)
            held = bins.held.join(h, "node_id")
            z = held.groupBy("part_id", "bin_id").cogroup(arcs).applyInArrow(_forward(model, [run.weights[k] for run in done], widths[k], k == layers - 1), "node_id long, z array<double>")
            z = cut(z, "layer")
            outs.append(z)
            h = z.select("node_id", F.transform("z", lambda v: F.greatest(v, F.lit(0.0))).alias("h"))
        top = F.array_max("z")
        e = F.transform("z", lambda v: F.exp(v - top))
        sums = F.aggregate(e, F.lit(0.0), lambda s, v: s + v)
        on = F.col("label").isNotNull() & (F.col("split") == 0)
        hot = F.transform(e, lambda v, i: F.when(on, v / sums - F.when(i == F.col("label"), F.lit(1.0)).otherwise(F.lit(0.0))).otherwise(F.lit(0.0)))
        loss = F.when(on, F.log(sums) + top - F.element_at("z", (F.col("label") + 1).cast("int")))
        hit = F.when(F.col("label").isNotNull() & (F.col("split") == 2), (F.array_position("z", top) - 1 == F.col("label")).cast("double"))
        of_run = F.floor(F.col("part_id") / RUN).cast("int").alias("run")
        grad = cut(outs[-1].join(told, "node_id").select("node_id", of_run, hot.alias("g"), loss.alias("loss"), hit.alias("hit")), "graded")
        seen = {r["run"]: (r["loss"] or 0.0, r["hit"] or 0.0) for r in grad.groupBy("run").agg(F.sum("loss").alias("loss"), F.avg("hit").alias("hit")).collect()}
        for r, run in enumerate(done):
            loss, hit = seen.get(r, (0.0, 0.0))
            run.history.append((epoch, loss / total[r], sum(counts[r].values()), hit))
        grad, found = grad.select("node_id", "g"), []
        for k in range(layers - 1, -1, -1):
            ws = [run.weights[k] for run in done]
            # only targets have an output; what a bin holds beside them comes with zeros
            none = F.array(*[F.lit(0.0)] * widths[k + 1])
            held = bins.held.join(inputs[k], "node_id").join(grad, "node_id", "left").withColumn("g", F.coalesce("g", none))
            owed = held.groupBy("part_id", "bin_id").cogroup(arcs).applyInArrow(_backward(model, ws, widths[k], k == layers - 1), "part_id int, node_id long, g array<double>")
            owed = cut(owed, "owed")
            size = sum(v.size for v in ws[0].values())
            of_part = {p: np.zeros(size) for p in counted}
            positions = owed.where("node_id is null").select("part_id", F.posexplode("g").alias("at", "v")).groupBy("part_id", "at").agg(F.sum("v").alias("v"))
            for r in positions.collect():  # parts times parameters
                # parts without labels of their own still owe gradients to what others of their run learn from
                p = r["part_id"] if r["part_id"] in counted else min(counts[r["part_id"] // RUN], default=None)
                if p is not None:
                    of_part[p][r["at"]] += r["v"]
            found.append((k, of_part))
            if k:
                below = _added(owed.where("node_id is not null").select("node_id", "g"), "node_id", widths[k])
                on_z = F.zip_with("g", "z", lambda u, v: F.when(v > 0, u).otherwise(F.lit(0.0)))
                grad = cut(below.join(outs[k - 1], "node_id").select("node_id", on_z.alias("g")), "grad")
            if sync == "layer":
                for r in range(runs):
                    if counts[r]:
                        step(r, k, of_part)  # while the layer below is due
        for r, run in enumerate(done):
            if sync != "layer" and counts[r]:
                for k, of_part in found:
                    step(r, k, of_part)
            run.after.append(copy.deepcopy(run.weights))
    return done


def _forward_each(model: str, of_run: dict[int, list[dict]], d: int, first: bool, last: bool):
    """The outputs under each of a run's weights, in a row; of the last layer the classes."""

    def run(key, held: pa.Table, arcs: pa.Table) -> pa.Table:
        ws = of_run[key[0].as_py() // RUN]
        p, ids, _ = _piece(held, arcs, d if first else d * len(ws))
        zs = [L.forward(model, w, p if first else replace(p, h=p.h[:, i * d : (i + 1) * d]), last) for i, w in enumerate(ws)]
        z = np.stack([v.argmax(1) for v in zs], 1) if last else np.maximum(np.concatenate(zs, 1), 0)
        return pa.table({"node_id": pa.array(ids[p.own]), "z": _listed(z)})

    return run


def accuracies(bins: Bins, features: DataFrame, labels: DataFrame, d: int, of_run: dict[int, list[list[dict[str, np.ndarray]]]], model: str = "mean") -> dict[int, list[float]]:
    """The test accuracy under each of the weights of a run, all in one pass through the bins; all arcs are used."""
    at = F.floor(F.col("part_id") / RUN).cast("int")
    mine = at.isin(list(of_run))
    layers = len(next(iter(of_run.values()))[0])
    arcs = bins.arcs.where(mine).groupBy("part_id", "bin_id")
    h = features.select("node_id", F.transform("h", lambda v: v.cast("double")).alias("h"))
    for k in range(layers):
        held = bins.held.where(mine).join(h, "node_id")
        width = d if k == 0 else next(iter(of_run.values()))[0][k]["own" if model == "mean" else "w"].shape[0]
        kernel = _forward_each(model, {r: [w[k] for w in ws] for r, ws in of_run.items()}, width, k == 0, k == layers - 1)
        h = cut(held.groupBy("part_id", "bin_id").cogroup(arcs).applyInArrow(kernel, "node_id long, z array<double>").withColumnRenamed("z", "h"), "layer")
    told = labels.where("split = 2 and label is not null").join(bins.parts, "node_id").select("node_id", "label", at.alias("run"))
    hits = h.join(told, "node_id").select("run", "label", F.posexplode("h").alias("at", "v")).groupBy("run", "at").agg(F.avg((F.col("v") == F.col("label")).cast("double")).alias("hit"))
    out = {r: [0.0] * len(ws) for r, ws in of_run.items()}
    for r in hits.collect():  # runs times weights
        out[r["run"]][r["at"]] = r["hit"]
    return out


def fit_alone(h: np.ndarray, src: np.ndarray, dst: np.ndarray, label: np.ndarray, split: np.ndarray, classes: int, model: str = "mean", epochs: int = 2, hidden: int = 16, layers: int = 2, heads: int = 8, rate: float = 0.02, seed: int = 1, plain: bool = False) -> Run:
    """One worker with the whole graph in memory: what shared training must equal. label -1: none."""
    run, opt = Run(L.start_weights(model, h.shape[1], hidden, classes, layers, heads, seed)), Adam(rate, plain)
    degree, every = np.bincount(dst, minlength=len(h)).astype(float), np.arange(len(h))
    by = np.lexsort((src, dst))
    src, dst = src[by], dst[by]
    on, test = (label >= 0) & (split == 0), (label >= 0) & (split == 2)
    for epoch in range(1, epochs + 1):
        pieces, zs, x = [], [], h
        for k, w in enumerate(run.weights):
            pieces.append(L.Piece(x, degree, every, src, dst))
            zs.append(L.forward(model, w, pieces[-1], k == layers - 1))
            x = np.maximum(zs[-1], 0)
        e = np.exp(zs[-1] - zs[-1].max(1, keepdims=True))
        p = e / e.sum(1, keepdims=True)
        g = np.zeros_like(p)
        g[on] = p[on]
        g[np.flatnonzero(on), label[on]] -= 1
        loss = float(-np.log(p[np.flatnonzero(on), label[on]]).sum())
        run.history.append((epoch, loss / max(on.sum(), 1), int(on.sum()), float((zs[-1].argmax(1) == label)[test].mean()) if test.any() else 0.0))
        grads = [{}] * layers
        for k in range(layers - 1, -1, -1):
            g, found = L.backward(model, run.weights[k], pieces[k], g, k == layers - 1)
            grads[k] = {n: v / max(on.sum(), 1) for n, v in found.items()}
            if k:
                g = g * (zs[k - 1] > 0)
        opt.step(run.weights, grads)
    return run
