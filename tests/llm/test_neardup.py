from collections import defaultdict

import numpy as np

import corpus_pipeline
from graphloom.llm import neardup


def five(text):
    w = text.lower().split()
    return {tuple(w[i : i + 5]) for i in range(len(w) - 4)} or {tuple(w)}


def jaccard(a, b):
    a, b = five(a), five(b)
    return len(a & b) / len(a | b)


def edited(rng, words, target):
    """A copy with single words changed, as many as keep the similarity at `target` or more."""
    out, text = list(words), " ".join(words)
    for i in rng.permutation(len(words)):
        new = [*out[:i], f"new{i}", *out[i + 1 :]]
        if jaccard(text, " ".join(new)) >= target:
            out = new
    return out


def test_planted_copies(spark):
    rng = np.random.default_rng(8)
    rows, base = [], {}
    for n, length in enumerate((30, 60, 120, 300, 900)):
        for m, target in enumerate((0.8, 0.85, 0.9, 0.95)):
            i = 10 * (4 * n + m)
            words = [f"w{x}" for x in rng.integers(0, 5000, length)]
            rows += [(i, " ".join(words)), (i + 1, " ".join(edited(rng, words, target)))]
            base[i + 1] = jaccard(rows[-1][1], rows[-2][1])
            # below 0.8: stays
            rows.append((i + 2, " ".join([*words[: length // 2], *[f"x{x}" for x in rng.integers(0, 5000, length // 2)]])))
    assert all(0.8 <= x < 1 or x == 1 for x in base.values()) and sum(x < 0.87 for x in base.values()) >= 7
    rows += [(9000, None), (9001, " "), (9002, "two words"), (9003, "Two\twords"), (None, "two words")]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    left = {r["doc_id"] for r in corpus_pipeline.near_dedup(spark, df, "").collect()}
    want = {i for i, _ in rows if i is None or i < 9000 and i not in base} | {9000, 9002}
    assert left == want


def test_crowded_template(spark):
    rng = np.random.default_rng(9)
    base = [f"w{x}" for x in rng.integers(0, 5000, 200)]
    rows = []
    for i in range(120):  # pairs of 0.9 and more; other pairs near 0.6
        own = [*base, *[f"own{i}x{x}" for x in range(50)]]
        rows += [(2 * i, " ".join(own)), (2 * i + 1, " ".join([*own[:-3], "a", "b", "c"]))]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    got = defaultdict(set)
    for r in neardup.near_duplicates(df, pairs_up_to=8).collect():
        got[r["component_id"]].add(r["doc_id"])
    assert dict(got) == {2 * i: {2 * i, 2 * i + 1} for i in range(120)}


def test_fingerprints_make_candidates_and_jaccard_decides(spark):
    """The stage goes through the fingerprints of simhash.py; what they name is verified."""
    import random

    from graphloom.llm import simhash

    rng = random.Random(5)
    words = [f"w{i}" for i in range(3000)]
    base = [rng.choice(words) for _ in range(400)]
    texts = {0: base, 1: base[:399] + ["x"], 2: [rng.choice(words) for _ in range(400)], 3: ["a"] * 9}
    fps = {k: simhash.text_fingerprint(" ".join(t).encode(), 5) for k, t in texts.items()}
    entries = spark.createDataFrame([(k, f - (f >> 63 << 64)) for k, f in fps.items()], "h long, fp long")
    got = {tuple(r) for r in neardup.alike_fingerprints(entries).collect()}
    assert (0, 1) in got and not {(0, 2), (1, 2), (0, 3), (1, 3)} & got
    docs = spark.createDataFrame([(k, " ".join(t)) for k, t in texts.items()], "doc_id long, text string")
    assert {tuple(r) for r in neardup.near_duplicates(docs).collect()} == {(0, 0), (1, 0), (2, 2), (3, 3)}
