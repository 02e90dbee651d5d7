"""Lines of texts, their five-character shingles and minimum hashes, with Arrow's string functions and numpy.

A line is compared in lower case, with runs of ASCII white space as one blank and none at its ends. Shingles are over
characters (code points), not bytes. All lines of a batch lie in one array of code points; a run of lines of some ten
thousand characters is worked on at a time, so that memory does not depend on the size of a batch.

The queries use linesig.py, which needs no Python on the executors; this form serves tests.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

from .anchors import _mix

CHARACTERS = 5
BANDS, ROWS = 12, 6
#: Sets up to this size have bands of minimum hashes; larger ones, and those a fifth smaller, have bands along the circle.
SHORT = 120
_rng = np.random.default_rng(29)
_TIMES32 = _rng.integers(0, 1 << 31, BANDS * ROWS, dtype=np.uint32) * np.uint32(2) + np.uint32(1)
_FLIP32 = _rng.integers(0, 1 << 32, BANDS * ROWS, dtype=np.uint32)
_POINTS = np.arange(BANDS, dtype=np.uint64) * np.uint64((1 << 32) // BANDS)
_OF_PLACE32 = _rng.integers(0, 1 << 31, CHARACTERS, dtype=np.uint32) * np.uint32(2) + np.uint32(1)
_OF_PLACE64 = _rng.integers(0, 1 << 63, CHARACTERS, dtype=np.uint64) * np.uint64(2) + np.uint64(1)


def split_lines(texts: pa.Array) -> tuple[np.ndarray, np.ndarray, pa.Array]:
    """Row and number (from 0) of every line with a word, and the line as it is compared."""
    if not len(texts):
        return np.empty(0, np.int64), np.empty(0, np.int64), pa.array([], pa.large_string())
    lists = pc.split_pattern(pc.fill_null(texts.cast(pa.large_string()), ""), "\n")
    row, lines = pc.list_parent_indices(lists).to_numpy(), pc.list_flatten(lists)
    at = np.arange(len(row)) - np.flatnonzero(np.r_[True, row[1:] != row[:-1]])[row]
    odd = pc.match_substring_regex(lines, r"[\t-\r]|  ")
    if pc.any(odd).as_py():
        lines = pc.replace_with_mask(lines, odd, pc.replace_substring_regex(pc.filter(lines, odd), r"[\t-\r ]+", " "))
    lines = pc.utf8_lower(pc.utf8_trim(lines, " "))
    some = pc.greater(pc.binary_length(lines), 0)
    where = some.to_numpy(zero_copy_only=False)
    return row[where], at[where], pc.filter(lines, some)


def line_hashes(lines: pa.Array) -> np.ndarray:
    from xxhash import xxh64_intdigest

    return np.fromiter(map(xxh64_intdigest, lines.cast(pa.large_binary()).to_pylist()), np.uint64, len(lines)).view(np.int64)


def lengths(lines: pa.Array) -> np.ndarray:
    return pc.utf8_length(lines).to_numpy(zero_copy_only=False).astype(np.int64)


def code_points(lines: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """The code points of all lines in a row, and where each line begins (one more: the end)."""
    lines = lines.cast(pa.large_string())
    ends = np.frombuffer(lines.buffers()[1], np.int64)[lines.offset : lines.offset + len(lines) + 1]
    data = lines.buffers()[2]
    raw = np.frombuffer(data, np.uint8)[ends[0] : ends[-1]] if data is not None else np.empty(0, np.uint8)
    if not len(raw) or raw.max() < 128:
        return raw.astype(np.uint32), ends - ends[0]
    return np.frombuffer(raw.tobytes().decode().encode("utf-32-le"), np.uint32), np.r_[0, np.cumsum(lengths(lines))]


def chunks(starts: np.ndarray, size: int = 1 << 15) -> Iterator[tuple[int, int]]:
    """Runs of lines of about `size` characters."""
    i, n = 0, len(starts) - 1
    while i < n:
        j = max(i + 1, int(np.searchsorted(starts, starts[i] + size, "right")) - 1)
        yield i, min(j, n)
        i = j


def _rolled(c: np.ndarray, times: np.ndarray) -> np.ndarray:
    n = len(c) - CHARACTERS + 1
    out = c[:n] * times[0]
    for k in range(1, CHARACTERS):
        out += c[k : n + k] * times[k]
    return out


def _scattered(c: np.ndarray) -> np.ndarray:
    """A 32-bit hash for each place; the last places of a line begin no shingle."""
    h = np.zeros(len(c), np.uint32)
    x = _rolled(c, _OF_PLACE32)
    x ^= x >> np.uint32(16)
    x *= np.uint32(0x85EBCA6B)
    x ^= x >> np.uint32(13)
    x *= np.uint32(0xC2B2AE35)
    x ^= x >> np.uint32(16)
    h[: len(x)] = x
    return h


def _minimums(h: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """For each range of h its BANDS * ROWS least values under different maps."""
    n = ends - starts
    first = np.cumsum(n) - n
    h = h[np.arange(n.sum()) + np.repeat(starts - first, n)]
    out, turned = np.empty((len(starts), len(_TIMES32)), np.uint32), np.empty_like(h)
    for j in range(len(_TIMES32)):
        np.bitwise_xor(h, _FLIP32[j], out=turned)
        np.multiply(turned, _TIMES32[j], out=turned)
        out[:, j] = np.minimum.reduceat(turned, first)
    return out


def _following(circle: np.ndarray, first: np.ndarray, n: np.ndarray, points: np.ndarray, rows: int, line: np.ndarray) -> np.ndarray:
    """(line, point, row): the hashes that follow each point on the circle of each line's sorted hashes."""
    at = np.searchsorted(circle, ((line.astype(np.uint64)[:, None] << np.uint64(32)) + points[None]).ravel()).reshape(len(first), len(points)) - first[:, None]
    found = np.empty((*at.shape, rows), np.uint32)
    for r in range(rows):
        found[:, :, r] = circle[np.where(at < n[:, None], at, at % n[:, None]) + first[:, None]]
        at += 1
    return found


def _keys(hashes: np.ndarray, kind: int) -> np.ndarray:
    """A key for each band of hashes (line, band, row)."""
    key = np.broadcast_to(np.arange(hashes.shape[1], dtype=np.uint64) + np.uint64(1 + 1000 * kind), hashes.shape[:2])
    for r in range(hashes.shape[2]):
        key = _mix(key * np.uint64(0x9E3779B97F4A7C15) + hashes[:, :, r])
    return key.view(np.int64)


def band_keys(lines: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """(line, key) of every band, in the order of lines.

    A line shorter than a shingle is like its equals only and has no band. Sets of up to SHORT shingles have bands of
    minimum hashes, larger ones of the hashes that follow fixed points on the circle of all; those between 0.8 * SHORT and
    SHORT have both, since a set of similarity 0.8 is smaller by a fifth at most.
    """
    enough = lengths(lines) >= CHARACTERS
    long = np.flatnonzero(enough)
    c, starts = code_points(lines if enough.all() else pc.filter(lines, pa.array(enough)))
    of_line, keys = [np.empty(0, np.int64)], [np.empty(0, np.int64)]
    for i, j in chunks(starts):
        own = starts[i : j + 1] - starts[i]
        h = _scattered(c[starts[i] : starts[j]])
        ends = own[1:] - (CHARACTERS - 1)
        circle = (np.repeat(np.arange(j - i, dtype=np.uint64), np.diff(own)) << np.uint64(32)) | h
        inside = np.ones(len(h), bool)
        for k in range(CHARACTERS - 1):
            inside[ends + k] = False
        circle = np.sort(circle[inside])
        circle = circle[np.r_[True, circle[1:] != circle[:-1]]]
        first = np.searchsorted(circle, np.arange(j - i, dtype=np.uint64) << np.uint64(32))
        n = np.diff(np.r_[first, len(circle)])
        large, small = np.flatnonzero(5 * n >= 4 * SHORT), np.flatnonzero(n <= SHORT)
        found = []
        if len(large):
            found.append((large, _keys(_following(circle, first[large], n[large], _POINTS, ROWS, large), 0)))
        if len(small):
            found.append((small, _keys(_minimums(h, own[:-1][small], ends[small]).reshape(len(small), BANDS, ROWS), 1)))
        line, key = np.concatenate([np.repeat(x, BANDS) for x, _ in found]), np.concatenate([x.ravel() for _, x in found])
        order = np.argsort(line, kind="stable")
        of_line.append(long[i + line[order]]), keys.append(key[order])
    return np.concatenate(of_line), np.concatenate(keys)


def _elements(lines: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """(line, 64-bit hash) of the shingles of each line, repeats included; a shorter line is one element."""
    c, starts = code_points(lines)
    lens = np.diff(starts)
    short = np.flatnonzero(lens < CHARACTERS)
    line, element = [short], [line_hashes(lines.take(pa.array(short))).view(np.uint64)]
    if len(c) >= CHARACTERS:
        h = _mix(_rolled(c.astype(np.uint64), _OF_PLACE64))
        of = np.repeat(np.arange(len(lens)), lens)
        inside = np.arange(len(c)) < (starts[1:] - (CHARACTERS - 1))[of]
        inside = inside[: len(h)]
        line.append(of[: len(h)][inside]), element.append(h[inside])
    return np.concatenate(line), np.concatenate(element)


def shingle_sets(lines: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """(line, element) of the different shingles of each line."""
    line, element = _elements(lines)
    order = np.lexsort((element, line))
    line, element = line[order], element[order]
    new = np.ones(len(line), bool)
    new[1:] = (line[1:] != line[:-1]) | (element[1:] != element[:-1])
    return line[new], element[new]


def common_elements(a: pa.Array, b: pa.Array) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """For each pair of lines the sizes of both sets and of their intersection."""
    sizes = np.zeros((3, len(a)), np.int64)
    step = 512  # pairs in one sort: 9 bits for the pair, one for the side, the rest of a word for the hash
    for i in range(0, len(a), step):
        part = []
        for side, lines in enumerate((a, b)):
            line, element = _elements(lines.slice(i, step))
            part.append((line.astype(np.uint64) << np.uint64(55)) | (element >> np.uint64(9) & ~np.uint64(1)) | np.uint64(side))
        x = np.sort(np.concatenate(part))
        x = x[np.r_[True, x[1:] != x[:-1]]]
        pair, side, n = (x >> np.uint64(55)).astype(np.int64), (x & np.uint64(1)).astype(bool), min(step, len(a) - i)
        twice = (x[1:] ^ x[:-1]) == 1
        for k, of in enumerate((pair[~side], pair[side], pair[1:][twice])):
            sizes[k, i : i + n] = np.bincount(of, minlength=n)
    return sizes[0], sizes[1], sizes[2]
