"""Mixing sources to target weights by the cube method of balanced sampling.

Targets: sources in code-point order (null last) take weights from a repeating list and share a multiple of
all sizes; a source's target stops at `cap` times its size and the excess is shared again by weight until none
is above. Each document is then taken floor(target / size) times of its source for sure, and once more with
the fraction that is left as its inclusion probability.

Those probabilities are rounded by the cube method: three documents at a time, the probabilities move along
the direction that leaves both totals (documents and words) unchanged, until one of them is 0 or 1; two are
left at most. This flight runs in blocks of bounded size inside a source; what blocks leave flies again, level
by level, until a source is one block. Then the small landing problem remains: the two documents left by the
flight and a dozen kept back for it, of evenly spread sizes, are taken or left so that words and documents come
nearest to what is expected.

Nulls: a null text has size 0; a null source is a source of its own, last in order. Empty tables give empty
results, sources without words get target 0. Repeated rows are documents of their own. All draws are hashes
of ids and a seed, so that reruns agree. Extra columns are left out of the decisions.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import WORD, cut, global_rank, tidy

#: The weights of the sources in order, repeating.
WEIGHTS = (3.0, 1.0, 2.0)
EDGE = 1e-9
#: How many documents of a source are left for the landing beside the two of the flight.
LANDING = 12


def source_targets(sized: DataFrame, weights=WEIGHTS, share: float = 1.5, cap: float = 2.0) -> DataFrame:
    """(source, sid, n_docs, source_size, target) from rows (source, size); a row for each source."""
    sums = sized.groupBy("source").agg(F.count(F.lit(1)).alias("n_docs"), F.sum("size").alias("source_size"))
    ranked = global_rank(sums, [F.col("source").isNull(), F.col("source")], "sid")
    pick = F.element_at(F.array(*[F.lit(float(w)) for w in weights]), (F.col("sid") % len(weights) + 1).cast("int"))
    ranked = cut(ranked.withColumn("weight", pick), "sources")
    total = ranked.agg(F.sum("source_size").alias("s"), F.sum("weight").alias("w")).first()
    goal = share * (total["s"] or 0)
    rate = goal / total["w"] if total["w"] else 0.0
    while True:  # each turn caps one source more at least, or ends
        above = F.col("source_size") * cap <= F.col("weight") * rate
        x = ranked.agg(F.sum(F.when(above, F.col("source_size") * cap)).alias("full"), F.sum(F.when(~above, F.col("weight"))).alias("open")).first()
        if not x["open"]:
            break
        again = (goal - (x["full"] or 0.0)) / x["open"]
        if again <= rate * (1 + 1e-12):
            break
        rate = again
    target = F.least(F.col("source_size") * float(cap), F.col("weight") * float(rate))
    return cut(ranked.select("source", "sid", "n_docs", "source_size", target.alias("target")), "targets")


def _mix64(x: int) -> int:
    x = (x + 0x9E3779B97F4A7C15) & 0xFFFFFFFFFFFFFFFF
    x = ((x ^ (x >> 30)) * 0xBF58476D1CE4E5B9) & 0xFFFFFFFFFFFFFFFF
    x = ((x ^ (x >> 27)) * 0x94D049BB133111EB) & 0xFFFFFFFFFFFFFFFF
    return x ^ (x >> 31)


def _direction(sizes: list[int]) -> list[float]:
    """A vector that changes neither the number nor the size of what three documents (or two of one size) take."""
    if len(sizes) == 2:
        return [1.0, -1.0]
    a, b, c = sizes
    u = [float(b - c), float(c - a), float(a - b)]
    return u if any(u) else [1.0, -1.0, 0.0]


def _move(pi: list[float], at: list[int], u: list[float], draw: float) -> None:
    """One step of the flight: along u or against it, to the first bound met, so that each expectation holds."""
    ahead = min(((1 - pi[i]) / x if x > 0 else -pi[i] / x) for i, x in zip(at, u) if x)
    back = min((pi[i] / x if x > 0 else -(1 - pi[i]) / x) for i, x in zip(at, u) if x)
    step = ahead if draw * (ahead + back) < back else -back
    for i, x in zip(at, u):
        p = pi[i] + step * x
        pi[i] = 0.0 if p < EDGE else 1.0 if p > 1 - EDGE else p


def _land(sizes: list[int], pi: list[float], at: list[int]) -> None:
    """Take or leave a few documents so that words, and then documents, come nearest to their expectation."""
    if not at:
        return
    picks = (np.arange(1 << len(at))[:, None] >> np.arange(len(at))) & 1
    size, p = np.array([sizes[i] for i in at], np.float64), np.array([pi[i] for i in at])
    off_words = np.abs(picks @ size - p @ size)
    off_docs = np.abs(picks.sum(1) - p.sum())
    best = picks[int(np.argmin(off_words + off_docs * (1 + size.mean() / 100)))]
    for i, x in zip(at, best):
        pi[i] = float(x)


def flight(sizes: list[int], pi: list[float], seed: int, land: bool) -> list[float]:
    """Round the probabilities of documents in the order given; without `land`, two at most stay between 0 and 1."""
    pi, open_, state = list(pi), [], _mix64(seed & 0xFFFFFFFFFFFFFFFF)

    def draw() -> float:
        nonlocal state
        state = _mix64(state)
        return (state >> 11) / (1 << 53)

    flying = []
    for i in range(len(pi)):
        if EDGE <= pi[i] <= 1 - EDGE:
            flying.append(i)
        else:
            pi[i] = float(round(pi[i]))
    pool = flying[:: max(1, len(flying) // LANDING)][:LANDING] if land else []
    for i in flying:
        if i in pool:
            continue
        open_.append(i)
        while len(open_) == 3 or (len(open_) == 2 and sizes[open_[0]] == sizes[open_[1]]):
            _move(pi, open_, _direction([sizes[j] for j in open_]), draw())
            open_ = [j for j in open_ if 0.0 < pi[j] < 1.0]
    if land:
        _land(sizes, pi, open_ + pool)
    return pi


def _fly(seed: int):
    def run(t: pa.Table) -> pa.Table:
        sizes, pi, draws = (t.column(c).to_pylist() for c in ("size", "pi", "draw"))
        land = t.column("blocks")[0].as_py() == 1
        order = sorted(range(len(sizes)), key=lambda i: (-sizes[i], draws[i]))
        start = draws[order[0]] ^ _mix64(seed)
        out = [0.0] * len(sizes)
        for i, p in zip(order, flight([sizes[i] for i in order], [pi[i] for i in order], start, land)):
            out[i] = p
        at = t.schema.get_field_index("pi")
        return t.set_column(at, "pi", pa.array(out, pa.float64()))

    return run


def sizes(docs: DataFrame, key: str, text: str, source: str) -> DataFrame:
    """(key, source, size, like: a hash of id, source and text) for each row."""
    size = F.coalesce(F.regexp_count(F.col(text), F.lit(WORD)), F.lit(0)).cast("long")
    return docs.select(F.col(key).alias("key"), F.col(source).alias("source"), size.alias("size"), F.xxhash64(key, source, text).alias("like"))


@tidy
def _mix(docs: DataFrame, key: str, text: str, source: str, weights, share: float, cap: float, seed: int, block: int) -> DataFrame:
    """key, source, like, size, source_size, target, taken, copies for each row of docs."""
    sized = cut(sizes(docs, key, text, source).withColumn("row", F.monotonically_increasing_id()), "sized")
    targets = source_targets(sized.select("source", "size"), weights, share, cap)
    # rows that are alike draw by their places too, so that they are not dealt to one block
    alike = cut(sized.groupBy("like").agg(F.count(F.lit(1)).alias("n")).where("n > 1").select(F.col("like").alias("_like")), "alike")
    sized = sized.join(alike, F.col("like") == F.col("_like"), "left").withColumn("salt", F.when(F.col("_like").isNotNull(), F.col("row")).otherwise(F.lit(0))).drop("_like", "row")
    ratio = F.when(F.col("source_size") > 0, F.col("target") / F.col("source_size")).otherwise(F.lit(0.0))
    whole = F.floor(ratio + EDGE)
    t = targets.withColumnRenamed("source", "_source")
    units = sized.join(t, sized["source"].eqNullSafe(t["_source"])).select(
        "key",
        "source",
        "like",
        "size",
        "sid",
        "source_size",
        "target",
        whole.alias("base"),
        F.greatest(ratio - whole, F.lit(0.0)).alias("pi"),
        F.col("n_docs").alias("left"),
        F.xxhash64("like", "sid", "salt", F.lit(seed)).alias("draw"),
    )
    done, level = [], 0
    while True:
        blocks = F.ceil(F.col("left") / block).cast("long")
        dealt = units.withColumn("blocks", blocks).withColumn("block", F.pmod(F.xxhash64("draw", F.lit(level)), F.col("blocks")))
        flown = cut(dealt.groupBy("sid", "block").applyInArrow(_fly(seed + level), dealt.schema), "flown")
        done.append(flown.where("pi = 0 or pi = 1"))
        # two are left of a block at most
        units = flown.where("pi > 0 and pi < 1").withColumn("left", F.col("blocks") * 2).drop("blocks", "block")
        if units.isEmpty():
            break
        level += 1
    out = done[0]
    for more in done[1:]:
        out = out.unionByName(more)
    copies = (F.col("base") + F.col("pi")).cast("long")
    return out.select("key", "source", "like", "size", "source_size", "target", (F.col("size") * copies).alias("taken"), copies.alias("copies"))


def mix(
    docs: DataFrame, key: str = "doc_id", text: str = "text", source: str = "source", weights=WEIGHTS, share: float = 1.5, cap: float = 2.0, seed: int = 7, block: int = 8192
) -> DataFrame:
    """key, size, source_size, target, taken (words), copies (times taken) for each row of docs."""
    found = _mix(docs.select(key, text, source), key, text, source, weights, share, cap, seed, block)
    return found.select(F.col("key").alias(key), "size", "source_size", "target", "taken", "copies")


def mixed(
    docs: DataFrame, key: str = "doc_id", text: str = "text", source: str = "source", weights=WEIGHTS, share: float = 1.5, cap: float = 2.0, seed: int = 7, block: int = 8192
) -> DataFrame:
    """docs with each row as often as the mix takes it; its columns stay as they are, whatever their names.

    A row is known by a hash of its id, source and text. Rows that agree in all share what was decided for them: each gets
    the same number of copies, and what is left over goes to the first of them.
    """
    decided = _mix(docs.select(key, text, source), key, text, source, weights, share, cap, seed, block)
    per = cut(decided.groupBy("like").agg(F.sum("copies").alias("copies"), F.count(F.lit(1)).alias("n")), "copies")
    rows = docs.select(F.struct(*docs.columns).alias("row"), F.xxhash64(key, source, text).alias("of"))
    # by a merge at every size: rows may be large, and the decisions grow with them
    met = rows.join(per.where("copies > 0").hint("merge"), F.col("of") == F.col("like"))
    single = met.where("n = 1").select("row", F.col("copies").alias("times"))
    place = F.row_number().over(Window.partitionBy("of").orderBy("of"))
    several = met.where("n > 1").withColumn("place", place)
    several = several.select("row", (F.floor(F.col("copies") / F.col("n")) + (F.col("place") <= F.col("copies") % F.col("n")).cast("long")).alias("times")).where("times > 0")
    every = single.unionByName(several)
    return every.withColumn("time", F.explode(F.sequence(F.lit(1).cast("long"), F.col("times")))).select("row.*")


def report(decided: DataFrame) -> DataFrame:
    """(source_size, target, taken) summed by source size and target: how near the mix came."""
    return decided.groupBy("source_size", "target").agg(F.sum("taken").alias("taken"), F.sum("copies").alias("documents"))
