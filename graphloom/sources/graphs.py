"""Graphs from tables: each builder gives the arcs (src, dst), both directions, no loops, no repeats."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


@dataclass
class Graph:
    """Nodes (node_id) and arcs (src, dst); an arc is stored with the node that it ends in."""

    nodes: DataFrame
    arcs: DataFrame

    def degrees(self) -> DataFrame:
        d = self.arcs.groupBy(F.col("dst").alias("node_id")).agg(F.count(F.lit(1)).alias("degree"))
        return self.nodes.join(d, "node_id", "left").select("node_id", F.coalesce("degree", F.lit(0)).cast("long").alias("degree"))


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def canonicalise(pairs: DataFrame) -> DataFrame:
    """Both directions of every pair (src, dst), without loops and repeats."""
    a, b = F.least("src", "dst"), F.greatest("src", "dst")
    one = pairs.where("src <> dst").select(a.alias("src"), b.alias("dst")).distinct()
    return one.select(F.explode(F.array(F.struct("src", "dst"), F.struct(F.col("dst").alias("src"), F.col("src").alias("dst")))).alias("x")).select("x.src", "x.dst")


def touched(arcs: DataFrame) -> DataFrame:
    return arcs.select(F.col("dst").alias("node_id")).distinct()


def dense_ids(arcs: DataFrame) -> DataFrame:
    """arcs with ids 0, 1, ... in the order of the old ones."""
    from ..plans.lineage import dense_rank

    ranked, _ = dense_rank(touched(arcs), "node_id")
    a, b = (ranked.select(F.col("node_id").alias(old), F.col("rank").alias(new)) for old, new in (("src", "a"), ("dst", "b")))
    return arcs.join(a, "src").join(b, "dst").select(F.col("a").alias("src"), F.col("b").alias("dst"))


def _met(rows: DataFrame, group: list[str], member: str, least: int) -> DataFrame:
    """Members that meet in `least` groups or more; groups are small by nature (orders, rare tokens, hours)."""
    rows = rows.select(*group, F.col(member).alias("m")).distinct()
    pairs = rows.withColumnRenamed("m", "src").join(rows.withColumnRenamed("m", "dst"), group).where("src < dst")
    some = pairs.groupBy("src", "dst").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") >= least)
    return canonicalise(some.select("src", "dst"))


def copart(spark, sf_dir, least: int = 1) -> Graph:
    """Parts bought in the same order, `least` times or more."""
    arcs = _met(table(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey"), ["l_orderkey"], "l_partkey", least)
    return Graph(touched(arcs), arcs)


def copart2(spark, sf_dir) -> Graph:
    return copart(spark, sf_dir, 2)


def buy(spark, sf_dir) -> Graph:
    """Customers (2 * key) and the parts (2 * key + 1) that they bought."""
    rows = table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey").join(table(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey"), F.col("o_orderkey") == F.col("l_orderkey"))
    arcs = canonicalise(rows.select((F.col("o_custkey") * 2).alias("src"), (F.col("l_partkey") * 2 + 1).alias("dst")))
    return Graph(touched(arcs), arcs)


def supply(spark, sf_dir) -> Graph:
    """Parts (2 * key) and their suppliers (2 * key + 1): suppliers are hubs."""
    arcs = canonicalise(table(spark, sf_dir, "lineitem").select((F.col("l_partkey") * 2).alias("src"), (F.col("l_suppkey") * 2 + 1).alias("dst")))
    return Graph(touched(arcs), arcs)


def doc_tokens(spark, sf_dir) -> DataFrame:
    """(doc_id, token), once each: lower case, split at white space and . , ; : ! ?, three characters or more."""
    docs = table(spark, sf_dir, "documents").select("doc_id", F.explode(F.split(F.lower("text"), r"[\s.,;:!?]+")).alias("token"))
    return docs.where(F.length("token") >= 3).distinct()


def docsim(spark, sf_dir) -> Graph:
    """Documents that share three rare tokens (in 2 to 10 documents) or more."""
    rows = doc_tokens(spark, sf_dir)
    rare = rows.groupBy("token").agg(F.count(F.lit(1)).alias("n")).where("n between 2 and 10").drop("n")
    arcs = _met(rows.join(rare, "token"), ["token"], "doc_id", 3)
    return Graph(table(spark, sf_dir, "documents").select(F.col("doc_id").alias("node_id")), arcs)


def coactive(spark, sf_dir) -> Graph:
    """Users with the same type of event in the same hour."""
    rows = table(spark, sf_dir, "events").select(F.date_trunc("hour", "ts").alias("hour"), "event_type", "user_id")
    arcs = _met(rows, ["hour", "event_type"], "user_id", 1)
    return Graph(touched(arcs), arcs)


def _met_in_block(width: int):
    """(user, grp, side) of a block of users (side 0) and one of those they may meet (side 1) to (user, met)."""

    def run(t: pa.Table) -> pa.Table:
        user, grp, side = (t.column(c).to_numpy() for c in ("user", "grp", "side"))
        mine, theirs = side == 0, side == 1
        # a row of bits for each group that both sides are in
        shared = np.intersect1d(grp[mine], grp[theirs])
        keep = np.isin(grp, shared)
        mine, theirs, at = mine & keep, theirs & keep, np.searchsorted(shared, grp)
        bits = np.zeros((len(shared), width // 64), np.uint64)
        there, place = at[theirs], user[theirs] % width
        order = np.argsort(there, kind="stable")
        there, place = there[order], place[order]
        for i in range(0, len(shared), 1024):
            a, b = np.searchsorted(there, (i, i + 1024))
            part = np.zeros((min(1024, len(shared) - i), width), bool)
            part[there[a:b] - i, place[a:b]] = True
            bits[i : i + 1024] = np.packbits(part, axis=1).view(np.uint64)
        order = np.argsort(user[mine], kind="stable")
        user, at = user[mine][order], at[mine][order]
        first = np.flatnonzero(np.r_[True, user[1:] != user[:-1]]) if len(user) else np.empty(0, np.int64)
        met, ends, i = np.zeros(len(first), np.int64), np.r_[first, len(user)], 0
        while i < len(first):  # some 8,192 rows at a time, whole users
            j = max(i + 1, int(np.searchsorted(ends, ends[i] + 8192, "right")) - 1)
            joined = np.bitwise_or.reduceat(bits[at[ends[i] : ends[j]]], ends[i:j] - ends[i], axis=0)
            met[i:j] = np.bitwise_count(joined).sum(1)
            i = j
        return pa.table({"user": user[first].astype(np.int64), "met": met})

    return run


def coactive_degrees(spark, sf_dir, width: int = 16384) -> DataFrame:
    """(node_id, degree) of `coactive` without its arcs, which grow with the square of the users in an hour: users are numbered,
    and for each two blocks of `width` users the groups of one are rows of bits, joined for every user of the other."""
    from ..plans.lineage import cut, dense_rank

    rows = table(spark, sf_dir, "events").select(F.date_trunc("hour", "ts").alias("hour"), "event_type", "user_id").dropna()
    rows = cut(rows.distinct(), "met")
    groups = cut(rows.select("hour", "event_type").distinct().withColumn("grp", F.monotonically_increasing_id()), "groups")
    users, n = dense_rank(rows.select("user_id").distinct(), "user_id")
    users = cut(users.withColumnRenamed("rank", "user"), "users")
    numbered = cut(rows.join(groups, ["hour", "event_type"]).join(users, "user_id").select("user", "grp"), "numbered")
    own, every = F.floor(F.col("user") / width).cast("long"), F.explode(F.sequence(F.lit(0).cast("long"), F.lit(max(n - 1, 0) // width)))
    near = numbered.select(own.alias("i"), every.alias("j"), "user", "grp", F.lit(0).alias("side"))
    far = numbered.select(every.alias("i"), own.alias("j"), "user", "grp", F.lit(1).alias("side"))
    met = near.unionByName(far).groupBy("i", "j").applyInArrow(_met_in_block(width), "user long, met long")
    # a user meets itself in its own groups
    degrees = met.groupBy("user").agg((F.sum("met") - 1).alias("degree")).where("degree > 0")
    return degrees.join(users, "user").select(F.col("user_id").alias("node_id"), "degree")


def geo(spark, sf_dir) -> Graph:
    """The tree of customers and suppliers, nations and regions: 4 * key + kind."""
    c, s, n = (table(spark, sf_dir, x) for x in ("customer", "supplier", "nation"))
    long = lambda x: F.col(x).cast("long")
    pairs = c.select((long("c_custkey") * 4).alias("src"), (long("c_nationkey") * 4 + 2).alias("dst"))
    pairs = pairs.unionByName(s.select((long("s_suppkey") * 4 + 1).alias("src"), (long("s_nationkey") * 4 + 2).alias("dst")))
    pairs = pairs.unionByName(n.select((long("n_nationkey") * 4 + 2).alias("src"), (long("n_regionkey") * 4 + 3).alias("dst")))
    arcs = canonicalise(pairs)
    return Graph(touched(arcs), arcs)


def turns(spark, sf_dir) -> Graph:
    """Consecutive turns of a conversation: 1024 * conversation + turn."""
    rows = table(spark, sf_dir, "conversations").select((F.col("conv_id") * 1024 + F.col("turn")).alias("node_id"))
    arcs = canonicalise(rows.join(rows.select((F.col("node_id") - 1).alias("node_id"), F.col("node_id").alias("dst")), "node_id").select(F.col("node_id").alias("src"), "dst"))
    return Graph(rows.distinct(), arcs)


def pages(spark, sf_dir) -> Graph:
    """Pages (2 * id) and their hosts (2 * least page id + 1)."""
    rows = table(spark, sf_dir, "pages").select("page_id", F.regexp_extract("url", r"^[a-z]+://([^/]+)", 1).alias("host"))
    hosts = rows.groupBy("host").agg(F.min("page_id").alias("h"))
    arcs = canonicalise(rows.join(hosts, "host").select((F.col("page_id") * 2).alias("src"), (F.col("h") * 2 + 1).alias("dst")))
    return Graph(touched(arcs), arcs)


BUILDERS = {"copart": copart, "copart2": copart2, "buy": buy, "supply": supply, "docsim": docsim, "coactive": coactive, "geo": geo, "turns": turns, "pages": pages}

#: Degrees of graphs whose arcs are too many to be written down.
DEGREES = {"coactive": coactive_degrees}
