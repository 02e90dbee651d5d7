"""Word hashes, winnowed anchors and the stretches of text around them, with numpy.

A window is `width` consecutive words. Of the `gram`-word sequences in a window, the one of least hash (the first
of equals) is its anchor; equal windows have equal anchors at equal places. Windows in a row with one anchor form
a unit: its words are those of all its windows, at most 2 * width - gram.
"""

from __future__ import annotations

import numpy as np

_ODD_A, _ODD_B = np.uint64(0x9E3779B97F4A7C15), np.uint64(0xC2B2AE3D27D4EB4F)
_powers: dict[int, np.ndarray] = {}


def _mix(h: np.ndarray) -> np.ndarray:
    h = (h ^ (h >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    h = (h ^ (h >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return h ^ (h >> np.uint64(31))


def _power(base: np.uint64, n: int) -> np.ndarray:
    """base ** 0 ... base ** n modulo 2 ** 64."""
    have = _powers.get(int(base))
    if have is None or len(have) <= n:
        have = np.full(max(n + 1, 1 << 12), base, np.uint64)
        have[0] = 1
        have = np.multiply.accumulate(have)
        _powers[int(base)] = have
    return have[: n + 1]


_INVERSE = np.uint64(pow(int(_ODD_B), -1, 1 << 64))


def word_hashes(words: list[bytes]) -> np.ndarray:
    from xxhash import xxh64_intdigest

    return np.fromiter(map(xxh64_intdigest, words), np.uint64, len(words))


def gram_hashes(h: np.ndarray, gram: int) -> np.ndarray:
    """A hash for each `gram` words in a row."""
    n = len(h) - gram + 1
    out = h[:n].copy()
    for i in range(1, gram):
        out = out * _ODD_A + h[i : n + i]
    return _mix(out)


def least_at(g: np.ndarray, span: int) -> np.ndarray:
    """Where the least of each `span` values in a row stands, the first of equals."""
    at, have = np.arange(len(g)), 1
    while have < span:
        step = min(have, span - have)
        a, b = at[:-step], at[step:]
        at = np.where(g[b] < g[a], b, a)
        have += step
    return at


class Ranges:
    """Hashes of any range of words of one text, from one running sum."""

    def __init__(self, h: np.ndarray):
        n = len(h)
        self.sums = np.zeros(n + 1, np.uint64)
        np.cumsum(_mix(h ^ np.uint64(0x5851F42D4C957F2D)) * _power(_ODD_B, n)[:n], out=self.sums[1:])
        self.back = _power(_INVERSE, n)

    def of(self, start: np.ndarray, end: np.ndarray) -> np.ndarray:
        return _mix((self.sums[end] - self.sums[start]) * self.back[start] + (end - start).astype(np.uint64))


def units(h: np.ndarray, width: int, gram: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """First window, number of windows, and the anchor's hash of each unit of a text with these word hashes."""
    if len(h) < width:
        return np.empty(0, np.int64), np.empty(0, np.int64), np.empty(0, np.uint64)
    g = gram_hashes(h, gram)
    owner = least_at(g, width - gram + 1)
    first = np.flatnonzero(np.r_[True, owner[1:] != owner[:-1]])
    return first, np.diff(np.r_[first, len(owner)]), g[owner[first]]
