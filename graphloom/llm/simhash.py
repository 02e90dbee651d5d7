"""SimHash near-duplicates by a self-join of binary tries.

Fingerprints: 64 majority bits of the XXH64 values of word shingles. Links: two fingerprints that differ in
at most `budget` bits. The join works on distinct fingerprints, so a group of equal copies is one entry.

Of the (budget + 1) equal blocks of bits, a linked pair agrees on one at least. For each block the fingerprints
are turned so that it comes first; all that share it hang under one trie node. From there pairs of trie nodes
are walked together: differing bits add up on the way down, and a pair is left as soon as they exceed the
budget. A node is a range of the sorted fingerprints, and all pairs of a level are handled at once with numpy.
Each task keeps a spanning forest of the links that it finds, never all of them. A trie node with more than
`hot` fingerprints is first split further, into pairs of its descendants within the budget, each a task.

Null or empty text, and text without a word: fingerprint 0, linked like any other. One or two words: the whole
sequence is the shingle. Repeated rows get the same component. Extra columns are left out; a null id never
becomes a component's id unless all its ids are null.
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import islice

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import cut, partitions
from .components import components

BITS = 64
_BYTE_BITS = np.unpackbits(np.arange(256, dtype=np.uint8)[:, None], axis=1, bitorder="little").astype(np.int64)


# ---- fingerprints -------------------------------------------------------------------------------


def text_fingerprint(text: bytes | None, width: int = 3, seed: int = 42, step: int = 1 << 16) -> int:
    """The fingerprint of one text in UTF-8, as an unsigned number; shingles are hashed `step` at a time."""
    from xxhash import xxh64_intdigest

    words = (text or b"").lower().split()  # bytes: only A-Z and ASCII white space count
    if not words:
        return 0
    if len(words) < width:
        return xxh64_intdigest(b" ".join(words), seed)
    n = len(words) - width + 1
    grams = map(b" ".join, zip(*(words[i:] for i in range(width))))
    ones = np.zeros(BITS, np.int64)
    for start in range(0, n, step):
        size = min(step, n - start)
        h = np.fromiter((xxh64_intdigest(g, seed) for g in islice(grams, size)), np.uint64, size)
        ones += _ones(h)
    return int.from_bytes(np.packbits(2 * ones > n, bitorder="little").tobytes(), "little")


def _ones(h: np.ndarray) -> np.ndarray:
    """How many of the values have each bit set, lowest bit first."""
    rows = h.astype("<u8", copy=False).view(np.uint8).reshape(-1, 8)
    if len(rows) < 500:
        return np.unpackbits(rows, axis=1, bitorder="little").sum(0, dtype=np.int64)
    return np.concatenate([np.bincount(rows[:, j], minlength=256) @ _BYTE_BITS for j in range(8)])


def fingerprints(docs: DataFrame, key: str = "doc_id", text: str = "text", width: int = 3) -> DataFrame:
    """key, fp (the fingerprint's bits as a long) for each row."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            texts = b.column(1).cast(pa.binary()).to_pylist()
            found = np.array([text_fingerprint(t, width) for t in texts], np.uint64).view(np.int64)
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(found)], names=[key, "fp"])

    kind = docs.schema[key].dataType.simpleString()
    return docs.select(F.col(key), F.col(text).cast("string").alias("text")).mapInArrow(run, f"`{key}` {kind}, fp long")


# ---- the trie join ------------------------------------------------------------------------------


class Forest:
    """Union of numbered items, many links at a time; an item's label is the least item of its tree."""

    def __init__(self, n: int):
        self.label = np.arange(n)

    def link(self, u: np.ndarray, v: np.ndarray) -> None:
        while len(u):
            a, b = self.label[u], self.label[v]
            apart = a != b
            if not apart.any():
                return
            u, v, a, b = u[apart], v[apart], a[apart], b[apart]
            np.minimum.at(self.label, np.maximum(a, b), np.minimum(a, b))
            while True:
                up = self.label[self.label]
                if np.array_equal(up, self.label):
                    break
                self.label = up


def _halves(values: np.ndarray, lo: np.ndarray, hi: np.ndarray, depth: int) -> np.ndarray:
    """Where the child with a set bit at `depth` begins in each node's range."""
    bit = np.uint64(1 << (BITS - 1 - depth))
    keep = np.uint64(((1 << depth) - 1) << (BITS - depth)) if depth else np.uint64(0)
    cut_at = (values[lo] & keep) | bit
    return np.clip(np.searchsorted(values, cut_at), lo, hi)


def trie_links(values: np.ndarray, pairs: np.ndarray, depth: int, budget: int, forest: Forest, leaf: int = 256, chunk: int = 1 << 20) -> None:
    """Walk node pairs down the trie over sorted distinct values, and link leaves within the budget.

    pairs: rows (lo1, hi1, lo2, hi2, diff), nodes of `depth` as ranges of values; a node paired with itself
    has equal ranges. A pair of at most `leaf` combinations is compared value by value.
    """
    while len(pairs):
        lo1, hi1, lo2, hi2, diff = pairs.T
        small = ((hi1 - lo1) * (hi2 - lo2) <= leaf) | (depth >= BITS)
        _compare(values, pairs[small], budget, forest, chunk)
        lo1, hi1, lo2, hi2, diff = pairs[~small].T
        if not len(lo1):
            return
        m1, m2, same = _halves(values, lo1, hi1, depth), _halves(values, lo2, hi2, depth), (lo1 == lo2) & (hi1 == hi2)
        below = [(lo1, m1, lo2, m2, diff), (m1, hi1, m2, hi2, diff), (lo1, m1, m2, hi2, diff + 1)]
        below = [np.stack(x, 1) for x in below]
        cross = np.stack((m1, hi1, lo2, m2, diff + 1), 1)[~same]
        pairs = np.concatenate([*below, cross])
        pairs = pairs[(pairs[:, 0] < pairs[:, 1]) & (pairs[:, 2] < pairs[:, 3]) & (pairs[:, 4] <= budget)]
        depth += 1


def _compare(values: np.ndarray, pairs: np.ndarray, budget: int, forest: Forest, chunk: int) -> None:
    sizes = (pairs[:, 1] - pairs[:, 0]) * (pairs[:, 3] - pairs[:, 2])
    ends = np.cumsum(sizes)
    start = 0
    while start < len(pairs):
        base = ends[start - 1] if start else 0
        end = max(start + 1, int(np.searchsorted(ends, base + chunk, side="right")))
        p, n = pairs[start:end], sizes[start:end]
        which = np.repeat(np.arange(len(p)), n)
        at = np.arange(len(which)) - np.repeat(np.cumsum(n) - n, n)
        wide = (p[:, 3] - p[:, 2])[which]
        u, v = p[which, 0] + at // wide, p[which, 2] + at % wide
        near = (u != v) & (np.bitwise_count(values[u] ^ values[v]) <= budget)
        forest.link(u[near], v[near])
        start = end


def _turn(values: np.ndarray, by: int) -> np.ndarray:
    by %= BITS
    return values if not by else (values << np.uint64(by)) | (values >> np.uint64(BITS - by))


def _forest_links(values: np.ndarray, forest: Forest, turn: int) -> tuple[np.ndarray, np.ndarray]:
    moved = np.flatnonzero(forest.label != np.arange(len(values)))
    back = lambda at: _turn(values[at], BITS - turn).view(np.int64)
    return back(moved), back(forest.label[moved])


_LINKS = pa.schema([("a", pa.int64()), ("b", pa.int64())])


def _join_runs(block: int, budget: int, rows: int):
    """For partitions sorted by (turn, fingerprint turned), whole trie nodes of `block` bits together."""

    def solve(turn: np.ndarray, values: np.ndarray) -> Iterator[pa.RecordBatch]:
        for t in np.unique(turn):
            v = values[turn == t]
            head = v >> np.uint64(BITS - block)
            lo = np.flatnonzero(np.r_[True, head[1:] != head[:-1]])
            hi = np.r_[lo[1:], len(v)]
            many = hi - lo > 1
            lo, hi = lo[many], hi[many]
            forest = Forest(len(v))
            trie_links(v, np.stack((lo, hi, lo, hi, np.zeros_like(lo)), 1), block, budget, forest)
            a, b = _forest_links(v, forest, int(t))
            yield pa.RecordBatch.from_arrays([pa.array(a), pa.array(b)], schema=_LINKS)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        turn, values = np.empty(0, np.int64), np.empty(0, np.uint64)
        for b in batches:
            turn = np.r_[turn, b.column("turn").to_numpy()]
            values = np.r_[values, b.column("sorted").to_numpy().view(np.uint64) ^ np.uint64(1 << 63)]
            if len(values) >= rows:
                head = values >> np.uint64(BITS - block)
                ends = np.flatnonzero((head[1:] != head[:-1]) | (turn[1:] != turn[:-1])) + 1
                if len(ends):
                    yield from solve(turn[: ends[-1]], values[: ends[-1]])
                    turn, values = turn[ends[-1] :], values[ends[-1] :]
        if len(values):
            yield from solve(turn, values)

    return run


def _join_split(budget: int):
    """For one pair of descendants of a hot trie node: its fingerprints, of side 0 and 1."""

    def run(key, t):  # Spark reads hints, and would want one for the key
        turn, depth, diff = (int(t.column(c)[0].as_py()) for c in ("turn", "depth", "diff"))
        values = t.column("sorted").to_numpy().view(np.uint64) ^ np.uint64(1 << 63)
        order = np.argsort(values, kind="stable")
        values, side = values[order], t.column("side").to_numpy()[order]
        n, left = len(values), int((side == 0).sum())
        forest = Forest(n)
        if diff == 0:
            pairs = [[0, n, 0, n, 0]]
        else:
            pairs = [[0, left, left, n, diff]] if 0 < left < n else []
        trie_links(values, np.array(pairs, np.int64).reshape(-1, 5), depth, budget, forest)
        a, b = _forest_links(values, forest, turn)
        return pa.Table.from_arrays([pa.array(a), pa.array(b)], schema=_LINKS)

    return run


def hamming_links(fps: DataFrame, budget: int = 3, hot: int = 20_000) -> DataFrame:
    """Links (a, b) that span the pairs of distinct fps (column fp, long) within `budget` differing bits."""
    spark = fps.sparkSession
    blocks = budget + 1
    block = BITS // blocks
    fp = F.col("fp")
    turned = []
    for i in range(blocks):
        by = i * block
        v = fp if not by else F.shiftleft(fp, by).bitwiseOR(F.shiftrightunsigned(fp, BITS - by))
        turned.append(F.struct(F.lit(by).cast("long").alias("turn"), v.alias("v")))
    rows = fps.select(F.explode(F.array(*turned)).alias("x")).select(
        "x.turn",
        F.shiftrightunsigned("x.v", BITS - block).alias("head"),
        F.col("x.v").bitwiseXOR(F.lit(-(1 << 63))).alias("sorted"),  # signed order is the order of the bits
    )
    # at most blocks * 2 ** block rows, whatever the input: 262,144 for the default
    crowded = cut(rows.groupBy("turn", "head").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") > hot), "crowded")
    if crowded.isEmpty():
        plain = rows
        split = None
    else:
        few = F.broadcast(crowded)
        plain = rows.join(few, ["turn", "head"], "left_anti")
        split = _split_hot(rows.join(few, ["turn", "head"]), block, budget, hot)
    links = (
        plain.repartition(partitions(spark), "turn", "head")
        .sortWithinPartitions("turn", "sorted")
        .select("turn", "sorted")
        .mapInArrow(_join_runs(block, budget, 200_000), "a long, b long")
    )
    return links if split is None else links.unionByName(split)


def _split_hot(rows: DataFrame, block: int, budget: int, hot: int) -> DataFrame:
    """Each row to every pair of descendants, `more` bits further down, that it takes part in."""
    # wide enough for about hot / 4 in a descendant; the masks are those within the budget
    more = F.least(F.lit(12), F.ceil(F.log2(F.col("n") / hot)) + 2).cast("int")
    masks = {w: [m for m in range(1 << w) if m.bit_count() <= budget] for w in range(1, 13)}
    choice = F.element_at(F.array(*[F.array(*[F.lit(m) for m in masks[w]]) for w in range(1, 13)]), F.col("more"))
    down = rows.withColumn("more", more).withColumn("mask", F.explode(choice))
    own = F.expr(f"shiftrightunsigned(shiftleft(sorted ^ {-(1 << 63)}, {block}), {BITS} - more)")
    other = own.bitwiseXOR(F.col("mask").cast("long"))
    down = down.select(
        "turn",
        "head",
        "sorted",
        F.least(own, other).alias("p"),
        F.greatest(own, other).alias("q"),
        (own > other).cast("long").alias("side"),
        F.bit_count("mask").cast("long").alias("diff"),
        (F.lit(block) + F.col("more")).cast("long").alias("depth"),
    )
    return down.groupBy("turn", "head", "p", "q").applyInArrow(_join_split(budget), "a long, b long")


# ---- documents ----------------------------------------------------------------------------------


def near_duplicates(docs: DataFrame, key: str = "doc_id", text: str = "text", width: int = 3, budget: int = 3, hot: int = 20_000) -> DataFrame:
    """key, fingerprint (16 hex digits), component_id (least key that links reach) for each row."""
    own = cut(fingerprints(docs, key, text, width), "fingerprints")
    least = cut(own.groupBy("fp").agg(F.min(key).alias("least")), "least")
    found = components(hamming_links(least.select("fp"), budget, hot)).withColumnRenamed("node", "fp")
    linked = cut(least.join(found, "fp"), "linked")
    of_root = cut(linked.groupBy("root").agg(F.min("least").alias("component_id")), "roots")
    of_fp = cut(linked.join(of_root, "root").select("fp", "component_id"), "members")
    every = cut(least.join(of_fp, "fp", "left").select("fp", F.coalesce("component_id", "least").alias("component_id")), "components")
    return own.join(every, "fp").select(key, F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")


def keep_one(docs: DataFrame, key: str = "doc_id", text: str = "text", width: int = 3, budget: int = 3) -> DataFrame:
    """docs without the rows that are not the first of their component; its columns stay as they are.

    Of repeated rows with the id that stays, one stays. Rows without an id can't be told apart and stay.
    """
    found = near_duplicates(docs.select(key, text), key, text, width, budget)
    stay = cut(found.where(F.col(key) == F.col("component_id")).select(F.col(key).alias("_stay")).distinct(), "stay")
    one = docs.join(stay, docs[key] == stay["_stay"], "left_semi").dropDuplicates([key])
    return one.unionByName(docs.where(F.col(key).isNull()))
