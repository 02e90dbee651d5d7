"""Approximate nearest neighbours along shifted Hilbert curves.

Vectors are projected on a few random directions, shifted, and numbered along a Hilbert curve; this is done for
several curves with directions and shifts of their own. Each curve's order is dealt by ranges in Spark, so every
vector has a rank on it, and blocks of equal numbers of ranks are the unit of work: a query visits the blocks that
its window of ranks touches, brings its nearest from each, and these are merged and ranked by exact distance.

The window is fitted, not guessed: for a bounded sample of vectors (`probes`) the true neighbours are found by brute
force, and the window is the least rank difference that reaches the share `aim` of them on one curve at least. Data
without structure get wide windows; nothing is left out of the index.

Equal vectors are one entry with its smallest ids, as many as an answer can hold, so ties go to the smallest ids
and a vector that a third of the rows share is no hot spot. Vectors that are null or zero, or hold nulls or values
that are not finite, or differ in length from the most common length, take no part. Fewer candidates than asked
for: all of them. Empty tables give empty results. Extra columns are left out.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import cut, global_rank


# ---- curves -------------------------------------------------------------------------------------


def hilbert_keys(cells: np.ndarray, bits: int) -> np.ndarray:
    """Positions along the Hilbert curve of integer cells (rows of `dims` values under 2 ** bits)."""
    x = cells.astype(np.int64).copy()
    dims = x.shape[1]
    for level in range(bits - 1, 0, -1):  # undo the turns and reflections of each level
        low = (1 << level) - 1
        for i in range(dims):
            on = (x[:, i] >> level) & 1 == 1
            swap = np.where(on, 0, (x[:, 0] ^ x[:, i]) & low)
            x[:, 0] ^= np.where(on, low, swap)
            x[:, i] ^= swap if i else 0
    for i in range(1, dims):
        x[:, i] ^= x[:, i - 1]
    turn = np.zeros(len(x), np.int64)
    for level in range(bits - 1, 0, -1):
        turn ^= np.where((x[:, -1] >> level) & 1 == 1, (1 << level) - 1, 0)
    x ^= turn[:, None]
    key = np.zeros(len(x), np.int64)
    for level in range(bits - 1, -1, -1):
        for i in range(dims):
            key = (key << 1) | ((x[:, i] >> level) & 1)
    return key


class Curves:
    """Random directions and shifts; `dims * bits` may not exceed 63."""

    def __init__(self, width: int, number: int, dims: int, bits: int, seed: int):
        rng = np.random.default_rng(seed)
        self.number, self.bits, self.dims = number, bits, min(dims, width)
        self.directions = [np.linalg.qr(rng.normal(size=(width, width)))[0][:, : self.dims] for _ in range(number)]
        self.shifts = rng.random((number, self.dims))

    def keys(self, x: np.ndarray, spread: float) -> Iterator[np.ndarray]:
        """For each curve the keys of the rows of x; values beyond 4 spreads share the outer cells."""
        side = 1 << self.bits
        for d, s in zip(self.directions, self.shifts):
            at = (x @ d) / (8 * spread) + 0.5  # nearly all in 0..1
            yield hilbert_keys(np.clip((at + s) / 2 * side, 0, side - 1), self.bits)


# ---- entries ------------------------------------------------------------------------------------


def usable(df: DataFrame, key: str, vector: str) -> DataFrame:
    """(id, v: array<double>) of the vectors that take part, all of one length."""
    v = F.col(vector).cast("array<double>")
    bad = lambda x: x.isNull() | F.isnan(x) | (F.abs(x) == float("inf"))
    fine = df.where(F.col(key).isNotNull() & v.isNotNull()).select(F.col(key).cast("long").alias("id"), v.alias("v"))
    fine = fine.where(~F.exists("v", bad) & F.exists("v", lambda x: x != 0))
    fine = fine.withColumn("v", F.transform("v", lambda x: x + F.lit(0.0)))  # -0.0 is 0.0
    widths = fine.groupBy(F.size("v").alias("w")).count().orderBy(F.desc("count"), "w").limit(1).collect()
    return fine.where(F.size("v") == (widths[0]["w"] if widths else -1))


def entries(vectors: DataFrame, most: int) -> DataFrame:
    """(entry, v, ids): different vectors with their smallest ids, `most` at most; entry is the smallest."""
    first = Window.partitionBy("v").orderBy("id")
    # Spark keeps the first rows of each group before it shuffles
    few = vectors.distinct().withColumn("n", F.row_number().over(first)).where(F.col("n") <= most)
    return few.groupBy("v").agg(F.sort_array(F.collect_list("id")).alias("ids")).select(F.element_at("ids", 1).alias("entry"), "v", "ids")


# ---- kernels ------------------------------------------------------------------------------------


def _matrix(column: pa.ChunkedArray | pa.Array) -> np.ndarray:
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    flat = column.flatten().to_numpy()
    return flat.reshape(len(column), -1)


def _distances(q: np.ndarray, x: np.ndarray) -> np.ndarray:
    return np.maximum((q * q).sum(1)[:, None] + (x * x).sum(1)[None] - 2 * q @ x.T, 0)


def _numbered(curves: Curves, spread: float):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            if not b.num_rows:
                continue
            for c, k in enumerate(curves.keys(_matrix(b.column("v")), spread)):
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(k), c, np.int32)), pa.array(k), b.column("entry")], names=["curve", "key", "entry"])

    return run


def _block_best(k: int):
    """In a block: for each query its k nearest entries by a fast distance."""

    def run(t: pa.Table) -> pa.Table:
        asks = t.column("asks").to_numpy()
        v, entry = _matrix(t.column("v")), t.column("entry").to_numpy()
        q, x = np.flatnonzero(asks), np.flatnonzero(~asks)
        out_q, out_e = [], []
        for start in range(0, len(q), 512):
            part = q[start : start + 512]
            d = _distances(v[part], v[x])
            d[entry[part][:, None] == entry[x][None]] = np.inf  # its own entry is added at the end
            n = min(k, d.shape[1])
            at = np.argpartition(d, n - 1, axis=1)[:, :n] if n else np.empty((len(part), 0), int)
            other = np.isfinite(np.take_along_axis(d, at, 1)).ravel()  # in a short block its own entry is among the n
            out_q.append(np.repeat(entry[part], n)[other])
            out_e.append(entry[x][at].ravel()[other])
        return pa.table({"query": np.concatenate(out_q) if out_q else np.empty(0, np.int64), "entry": np.concatenate(out_e) if out_e else np.empty(0, np.int64)})

    return run


def _probe_best(probes: np.ndarray, ids: np.ndarray, k: int):
    """In a partition: for each probe its k nearest entries."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            if not b.num_rows:
                continue
            entry, d = b.column("entry").to_numpy(), _distances(probes, _matrix(b.column("v")))
            d[ids[:, None] == entry[None]] = np.inf
            n = min(k, d.shape[1])
            at = np.argpartition(d, n - 1, axis=1)[:, :n]
            yield pa.RecordBatch.from_arrays([pa.array(np.repeat(ids, n)), pa.array(entry[at].ravel()), pa.array(np.take_along_axis(d, at, 1).ravel())], names=["query", "entry", "d"])

    return run


# ---- the search ---------------------------------------------------------------------------------


def fitted_window(base: DataFrame, ranks: DataFrame, k: int, probes: int, aim: float) -> int:
    """The rank difference within which, on one curve at least, the share `aim` of true neighbours of the probes lies."""
    sample = base.orderBy(F.xxhash64("entry", F.lit(11)), "entry").limit(probes).select("entry", "v").collect()
    if len(sample) < 2:
        return 1
    ids, v = np.array([r["entry"] for r in sample]), np.array([r["v"] for r in sample])
    found = base.select("entry", "v").mapInArrow(_probe_best(v, ids, k), "query long, entry long, d double")
    best = Window.partitionBy("query").orderBy("d", "entry")
    true = cut(found.withColumn("n", F.row_number().over(best)).where(F.col("n") <= k).select("query", "entry"), "true")  # probes * k rows
    of_query = ranks.join(F.broadcast(true.select("query").distinct()), F.col("entry") == F.col("query")).select("query", "curve", F.col("rank").alias("q_rank"))
    of_entry = ranks.join(F.broadcast(true), "entry").select("query", "entry", "curve", "rank")
    apart = of_entry.join(of_query, ["query", "curve"]).groupBy("query", "entry").agg(F.min(F.abs(F.col("rank") - F.col("q_rank"))).alias("apart"))
    return int(apart.agg(F.percentile("apart", aim)).first()[0] or 1)


def nearest(
    df: DataFrame, key: str = "vec_id", vector: str = "embedding", every: int = 100, k: int = 10, curves: int = 32, dims: int = 8, bits: int = 7, block: int | None = None, probes: int = 128, aim: float = 0.96, seed: int = 5
) -> DataFrame:
    """(query_id, rank, vec_id, score) for the rows whose key is divisible by `every`, against all others."""
    spark = df.sparkSession
    schema = "query_id long, rank int, vec_id long, score double"
    vectors = cut(usable(df, key, vector), "vectors")
    base = cut(entries(vectors, k + 1), "entries")
    some = base.select("v").first()
    if some is None:
        return spark.createDataFrame([], schema)
    width = len(some["v"])
    n, spread = base.agg(F.count(F.lit(1)), F.avg(F.aggregate("v", F.lit(0.0), lambda a, x: a + x * x))).first()
    made = Curves(width, curves, dims, bits, seed)
    keyed = base.select("entry", "v").mapInArrow(_numbered(made, float(np.sqrt(spread / width))), "curve int, key long, entry long")
    ranks = global_rank(keyed, ["curve", "key", "entry"], "rank").select("curve", "entry", (F.col("rank") - F.col("curve") * n).alias("rank"))
    ranks = cut(ranks, "ranks")
    window = fitted_window(base, ranks, k, probes, aim)
    block = block or max(64, min(2048, n // 32))  # a visit should not read much beyond its window
    # queries, by the entry that holds their vector
    asking = cut(vectors.where(F.col("id") % every == 0).join(base.select("v", "entry"), "v").select(F.col("id").alias("query_id"), "entry").distinct(), "asking")
    asked = cut(asking.select("entry").distinct(), "asked")
    # the queries that visit a block come in bounded slices, each with the block's entries
    slices = -(-asked.count() // 4096) or 1
    placed = ranks.join(base.select("entry", "v"), "entry")
    held = placed.select("curve", F.floor(F.col("rank") / block).alias("block"), F.explode(F.sequence(F.lit(0), F.lit(slices - 1))).alias("slice"), F.lit(False).alias("asks"), "entry", "v")
    low, high = F.floor(F.greatest(F.col("rank") - window, F.lit(0)) / block), F.floor(F.least(F.col("rank") + window, F.lit(n - 1)) / block)
    visits = placed.join(asked, "entry").select("curve", F.explode(F.sequence(low, high)).alias("block"), F.pmod(F.xxhash64("entry"), F.lit(slices)).cast("int").alias("slice"), F.lit(True).alias("asks"), "entry", "v")
    found = held.unionByName(visits).groupBy("curve", "block", "slice").applyInArrow(_block_best(k), "query long, entry long")
    pairs = cut(found.distinct(), "pairs")
    # exact distances on the original vectors; own copies belong to the answers too
    q = base.join(asked, "entry").select(F.col("entry").alias("query"), F.col("v").alias("qv"))
    exact = F.sqrt(F.aggregate(F.zip_with("qv", "v", lambda a, b: (a - b) * (a - b)), F.lit(0.0), lambda a, x: a + x))
    scored = pairs.join(q, "query").join(base, "entry").select("query", exact.alias("score"), "ids")
    own = base.join(asked, "entry").select(F.col("entry").alias("query"), F.lit(0.0).alias("score"), "ids")
    near = Window.partitionBy("query").orderBy("score", "vec_id")
    answers = scored.unionByName(own).select("query", "score", F.explode("ids").alias("vec_id"))
    answers = answers.withColumn("n", F.row_number().over(near)).where(F.col("n") <= k + 1).drop("n")
    mine = asking.join(answers, asking["entry"] == answers["query"]).where("query_id <> vec_id").select("query_id", "vec_id", "score")
    order = Window.partitionBy("query_id").orderBy("score", "vec_id")
    return mine.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")


def recall(found: DataFrame, df: DataFrame, key: str = "vec_id", vector: str = "embedding", every: int = 100, k: int = 10, queries: int = 64) -> float:
    """The share of the true k nearest that `found` holds, for the first `queries` queries, by brute force."""
    vectors = usable(df, key, vector)
    rows = vectors.where(F.col("id") % every == 0).orderBy("id").limit(queries).collect()
    ids, v = np.array([r["id"] for r in rows], np.int64), np.array([r["v"] for r in rows])
    if not len(ids):
        return 1.0
    close = vectors.select(F.col("id").alias("entry"), "v").mapInArrow(_probe_best(v, ids, k), "query long, entry long, d double")
    best = Window.partitionBy("query").orderBy("d", "entry")
    true = close.withColumn("n", F.row_number().over(best)).where(F.col("n") <= k)
    hits = true.join(found, (F.col("query") == F.col("query_id")) & (F.col("entry") == F.col("vec_id")), "left")
    return hits.agg(F.avg(F.col("query_id").isNotNull().cast("double"))).first()[0] or 0.0
