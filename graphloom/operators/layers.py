"""One layer of each model on a piece of a graph, forward and backward, in numpy.

A piece holds the input vectors of its targets and of their neighbours, the degree of each of these nodes, and all arcs
that end in a target; so a part, a bin or a whole graph are all pieces. Models: "mean" (own vector and mean of the
neighbours through two matrices), "conv" (degree-normalised sum with a self loop, one matrix), "attention" (a map for
each head, softmax over neighbours and the node itself; heads in a row, averaged in the last layer).
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np

MODELS = ("mean", "conv", "attention")
SLOPE = 0.2


def start_weights(model: str, d_in: int, hidden: int, classes: int, layers: int, heads: int = 8, seed: int = 1) -> list[dict[str, np.ndarray]]:
    """Parameters of each layer; `hidden` is the whole width of an inner layer, a multiple of the heads."""
    rng, out, d = np.random.default_rng(seed), [], d_in
    for k in range(layers):
        last = k == layers - 1
        width = classes if last else hidden
        draw = lambda a, b: rng.normal(size=(a, b)) / np.sqrt(a)
        if model == "mean":
            w = {"own": draw(d, width), "near": draw(d, width)}
        elif model == "conv":
            w = {"w": draw(d, width)}
        else:
            each = width if last else width // heads
            w = {"w": draw(d, heads * each), "left": rng.normal(size=(heads, each)) / np.sqrt(each), "right": rng.normal(size=(heads, each)) / np.sqrt(each)}
        out.append(w | {"bias": np.zeros(width)})
        d = width
    return out


@dataclass
class Piece:
    """h: input rows; degree: of each row; own: the rows that are targets; src, dst: rows at the ends of each arc."""

    h: np.ndarray
    degree: np.ndarray
    own: np.ndarray
    src: np.ndarray
    dst: np.ndarray

    def looped(self) -> tuple[np.ndarray, np.ndarray]:
        return np.r_[self.src, self.own], np.r_[self.dst, self.own]

    def added(self, at: np.ndarray, rows: np.ndarray) -> np.ndarray:
        out = np.zeros((len(self.h), *rows.shape[1:]))
        np.add.at(out, at, rows)
        return out


def _mean(p: Piece) -> tuple[np.ndarray, np.ndarray]:
    scale = 1.0 / np.maximum(np.bincount(p.dst, minlength=len(p.h)), 1)
    return p.added(p.dst, p.h[p.src]) * scale[:, None], scale


def _coefficients(p: Piece) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    s, d = p.looped()
    return s, d, 1.0 / np.sqrt((p.degree[s] + 1.0) * (p.degree[d] + 1.0))


def _attended(w: dict, p: Piece):
    heads = len(w["left"])
    z = (p.h @ w["w"]).reshape(len(p.h), heads, -1)
    s, d = p.looped()
    raw = np.einsum("nki,ki->nk", z, w["left"])[d] + np.einsum("nki,ki->nk", z, w["right"])[s]
    e = np.where(raw > 0, raw, SLOPE * raw)
    top = np.full((len(p.h), heads), -np.inf)
    np.maximum.at(top, d, e)
    x = np.exp(e - top[d])
    return z, s, d, raw, x / p.added(d, x)[d]


def forward(model: str, w: dict, p: Piece, last: bool) -> np.ndarray:
    """Outputs of the targets before the activation."""
    if model == "mean":
        return p.h[p.own] @ w["own"] + _mean(p)[0][p.own] @ w["near"] + w["bias"]
    if model == "conv":
        s, d, c = _coefficients(p)
        return p.added(d, p.h[s] * c[:, None])[p.own] @ w["w"] + w["bias"]
    z, s, d, _, share = _attended(w, p)
    out = p.added(d, z[s] * share[:, :, None])[p.own]
    return (out.mean(1) if last else out.reshape(len(p.own), -1)) + w["bias"]


def backward(model: str, w: dict, p: Piece, g: np.ndarray, last: bool) -> tuple[np.ndarray, dict]:
    """Gradient of all input rows, and of the parameters, from the gradient g of the targets' outputs."""
    grads = {"bias": g.sum(0)}
    if model == "mean":
        a, scale = _mean(p)
        near = np.zeros((len(p.h), w["near"].shape[0]))
        near[p.own] = (g @ w["near"].T) * scale[p.own][:, None]
        back = p.added(p.src, near[p.dst])
        back[p.own] += g @ w["own"].T
        return back, grads | {"own": p.h[p.own].T @ g, "near": a[p.own].T @ g}
    full = np.zeros((len(p.h), g.shape[1]))
    full[p.own] = g
    if model == "conv":
        s, d, c = _coefficients(p)
        a = p.added(d, p.h[s] * c[:, None])
        return p.added(s, (full @ w["w"].T)[d] * c[:, None]), grads | {"w": a.T @ full}
    z, s, d, raw, share = _attended(w, p)
    heads = z.shape[1]
    out = np.repeat(full[:, None] / heads, heads, 1) if last else full.reshape(len(p.h), heads, -1)
    to_share = np.einsum("aki,aki->ak", out[d], z[s])
    dz = p.added(s, out[d] * share[:, :, None])
    of_e = share * (to_share - p.added(d, share * to_share)[d])
    of_raw = np.where(raw > 0, of_e, SLOPE * of_e)
    left, right = p.added(d, of_raw), p.added(s, of_raw)
    dz += left[:, :, None] * w["left"] + right[:, :, None] * w["right"]
    flat = dz.reshape(len(p.h), -1)
    return flat @ w["w"].T, grads | {"w": p.h.T @ flat, "left": np.einsum("nk,nki->ki", left, z), "right": np.einsum("nk,nki->ki", right, z)}
