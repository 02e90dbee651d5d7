import numpy as np
import pyarrow as pa

from graphloom.llm import linehash


def shingles(t):
    return {t[i : i + 5] for i in range(len(t) - 4)} or {t}


def made(rng, n, alphabet):
    return "".join(alphabet[x] for x in rng.integers(0, len(alphabet), n))


def test_sets_and_intersections():
    rng = np.random.default_rng(1)
    a, b = [], []
    for i in range(1200):
        x = made(rng, int(rng.integers(1, 90)), "ab" if i % 3 else "aé漢😀b ")
        a.append(x)
        b.append(x[: len(x) // 2] + made(rng, int(rng.integers(1, 30)), "ab"))
    na, nb, common = linehash.common_elements(pa.array(a), pa.array(b))
    for i, (x, y) in enumerate(zip(a, b)):
        sx, sy = shingles(x), shingles(y)
        assert (na[i], nb[i], common[i]) == (len(sx), len(sy), len(sx & sy))
    line, element = linehash.shingle_sets(pa.array(a))
    assert np.bincount(line).tolist() == [len(shingles(x)) for x in a]


def test_split_lines_compares_characters():
    row, at, lines = linehash.split_lines(pa.array(["A  b\n\n\tC\x0bd ", None, "", "É"]))
    assert (row.tolist(), at.tolist(), lines.to_pylist()) == ([0, 0, 3], [0, 2, 0], ["a b", "c d", "é"])
    assert len(linehash.split_lines(pa.array([], pa.string()))[2]) == 0


def test_recall_of_bands_by_size_and_similarity():
    """Pairs of similarity 0.8 to 0.85 and above; short lines, lines around the change of bands, long lines."""
    rng = np.random.default_rng(2)
    alphabet = "abcdefghijklmnopqrstuvwxyz"
    for length in (30, 60, 100, 115, 125, 150, 400):
        for low, high, aim in ((0.8, 0.85, 0.95), (0.85, 0.97, 0.99)):
            a, b = [], []
            while len(a) < 400:
                x = made(rng, length, alphabet)
                y = list(x)
                for k in rng.integers(0, length, int(rng.integers(1, 2 + length // 25))):
                    y[k] = alphabet[rng.integers(26)]
                y = "".join(y)[: length - int(rng.integers(0, 1 + length // 10))]
                sx, sy = shingles(x), shingles(y)
                if low <= len(sx & sy) / len(sx | sy) < high:
                    a.append(x), b.append(y)
            keys = [[set(k[of == i]) for i in range(len(a))] for of, k in map(linehash.band_keys, (pa.array(a), pa.array(b)))]
            assert np.mean([bool(x & y) for x, y in zip(*keys)]) >= aim - 0.02, (length, low)
