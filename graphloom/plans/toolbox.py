"""Relational operations around the methods, as named queries with SQL text: sets, joins, windows, sketches, functions."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions import vectors as V
from ..functions.portable import mix
from ..operators import messages as M
from ..operators import partition as P
from ..sources import graphs as G
from ..sources.graphs_sql import over
from .workloads import D, ENDS, FEATURES, N, RAND, RANDOM, _rand, query

_LINES = "lineitem"


def _table(spark, sf, name: str, *columns: str) -> DataFrame:
    return spark.read.parquet(f"{sf}/{name}.parquet").select(*columns)


# ---- sets ---------------------------------------------------------------------------------------

_REACHED = "reached AS (SELECT DISTINCT p_dst AS part_id, src AS node_id FROM ends)"


def _reached(g, parts):
    return P.ends(g.arcs, parts).select(F.col("p_dst").alias("part_id"), F.col("src").alias("node_id")).distinct()


@query("op_set_except", over("copart2", "SELECT part_id::INT AS part_id, node_id FROM (SELECT part_id, node_id FROM reached EXCEPT SELECT part_id, node_id FROM parts)", f"{RAND}, {_REACHED}"))
def _(spark, sf):
    """The halo as neighbours without members."""
    g, parts = _rand(spark, sf)
    return _reached(g, parts).exceptAll(parts.select("part_id", "node_id")).select(F.col("part_id").cast("int").alias("part_id"), "node_id")


@query("op_set_intersect", over("copart2", "SELECT part_id::INT AS part_id, node_id FROM (SELECT part_id, node_id FROM reached INTERSECT SELECT part_id, node_id FROM parts)", f"{RAND}, {_REACHED}"))
def _(spark, sf):
    """Members that have a neighbour in their own part."""
    g, parts = _rand(spark, sf)
    return _reached(g, parts).intersect(parts.select("part_id", "node_id"))


@query("op_set_union", over("copart2", "SELECT part_id::INT AS part_id, count(*) AS held FROM (SELECT part_id, node_id FROM reached UNION SELECT part_id, node_id FROM parts) GROUP BY 1", f"{RAND}, {_REACHED}"))
def _(spark, sf):
    """What a part holds in memory: its members and its halo."""
    g, parts = _rand(spark, sf)
    return _reached(g, parts).unionByName(parts.select("part_id", "node_id")).distinct().groupBy("part_id").agg(F.count(F.lit(1)).alias("held"))


# ---- joins --------------------------------------------------------------------------------------


@query("op_join_range", "WITH busy AS (SELECT l_suppkey AS part_id, l_orderkey % 500 AS a, l_orderkey % 500 + l_quantity::BIGINT AS b FROM lineitem), ticks AS (SELECT unnest(range(0, 560, 10)) AS tick) SELECT tick, count(*) AS busy FROM ticks JOIN busy ON a <= tick AND tick < b GROUP BY 1")
def _(spark, sf):
    """Ticks within intervals: both sides fall in slots as wide as the longest interval, so that the join is on equal slots."""
    a = F.pmod(F.col("l_orderkey"), F.lit(500))
    rows = _table(spark, sf, _LINES, a.alias("a"), (a + F.col("l_quantity").cast("long")).alias("b"))
    ticks = spark.range(0, 560, 10).withColumnRenamed("id", "tick")
    return range_join(rows, ticks, "a", "b", "tick", 64).groupBy("tick").agg(F.count(F.lit(1)).alias("busy"))


def range_join(intervals: DataFrame, points: DataFrame, low: str, high: str, at: str, slot: int) -> DataFrame:
    """intervals [low, high) with the points inside them."""
    slots = F.explode(F.sequence(F.floor(F.col(low) / slot), F.floor((F.col(high) - 1) / slot)))
    a = intervals.where(F.col(low) < F.col(high)).withColumn("_slot", slots)
    return a.join(points.withColumn("_slot", F.floor(F.col(at) / slot)), "_slot").where((F.col(low) <= F.col(at)) & (F.col(at) < F.col(high))).drop("_slot")


@query("op_join_salted", over("supply", "SELECT dst AS node_id, count(*) AS n, sum(src)::BIGINT AS total FROM arcs GROUP BY 1"))
def _(spark, sf):
    """Hubs as destinations: a first aggregate by (node, salt of the source), a second by node."""
    arcs = G.supply(spark, sf).arcs
    first = arcs.groupBy("dst", F.pmod(mix(F.col("src")), F.lit(16)).alias("salt")).agg(F.count(F.lit(1)).alias("n"), F.sum("src").alias("total"))
    return first.groupBy(F.col("dst").alias("node_id")).agg(F.sum("n").alias("n"), F.sum("total").alias("total"))


@query("op_join_lateral", over("copart2", "SELECT dst AS node_id, src FROM (SELECT dst, src, row_number() OVER (PARTITION BY dst ORDER BY src) AS n FROM arcs) WHERE n <= 3"))
def _(spark, sf):
    """The first three neighbours of each node."""
    first = Window.partitionBy("dst").orderBy("src")
    return G.copart2(spark, sf).arcs.withColumn("n", F.row_number().over(first)).where("n <= 3").select(F.col("dst").alias("node_id"), "src")


@query("op_join_theta", over("copart2", "SELECT a.part_id::INT AS low, b.part_id::INT AS high, (b.halo - a.halo)::BIGINT AS more FROM f a JOIN f b ON a.halo < b.halo OR (a.halo = b.halo AND a.part_id < b.part_id)", f"{RAND}, f AS (SELECT p_dst AS part_id, count(DISTINCT src) AS halo FROM ends WHERE p_src <> p_dst GROUP BY 1)"))
def _(spark, sf):
    """Pairs of parts by their halos; a row for each part on both sides."""
    g, parts = _rand(spark, sf)
    f = P.cost_factors(g, parts).select("part_id", "halo")
    a, b = (f.select(F.col("part_id").alias(p), F.col("halo").alias(f"h_{p}")) for p in ("low", "high"))
    return a.join(F.broadcast(b), F.expr("h_low < h_high or (h_low = h_high and low < high)")).select("low", "high", (F.col("h_high") - F.col("h_low")).alias("more"))


@query("op_join_semi_anti", over("docsim", "SELECT count_if(touched)::BIGINT AS touched, count_if(NOT touched)::BIGINT AS isolated FROM (SELECT node_id IN (SELECT dst FROM arcs) AS touched FROM nodes)"))
def _(spark, sf):
    g = G.docsim(spark, sf)
    ends = g.arcs.select(F.col("dst").alias("node_id"))
    some = g.nodes.join(ends, "node_id", "left_semi").agg(F.count(F.lit(1)).alias("touched"))
    return some.crossJoin(g.nodes.join(ends, "node_id", "left_anti").agg(F.count(F.lit(1)).alias("isolated")))  # one row each


# ---- aggregates ---------------------------------------------------------------------------------

_DEG = "deg AS (SELECT node_id, count(dst) AS degree FROM nodes LEFT JOIN arcs ON dst = node_id GROUP BY 1)"


@query("op_quantiles", over("docsim", "SELECT quantile_cont(degree, 0.5) AS median, quantile_cont(degree, 0.9) AS p90, max(degree)::BIGINT AS top FROM deg", _DEG))
def _(spark, sf):
    q = lambda p: F.percentile("degree", F.lit(p))
    return G.docsim(spark, sf).degrees().agg(q(0.5).alias("median"), q(0.9).alias("p90"), F.max("degree").alias("top"))


@query("op_statistics", over("docsim", "SELECT round(stddev_samp(degree), 6) AS sd, round(var_pop(degree), 4) AS var, round(corr(degree, node_id % 7), 6) AS corr FROM deg", _DEG))
def _(spark, sf):
    d = G.docsim(spark, sf).degrees()
    return d.agg(F.round(F.stddev_samp("degree"), 6).alias("sd"), F.round(F.var_pop("degree"), 4).alias("var"), F.round(F.corr("degree", F.pmod("node_id", F.lit(7))), 6).alias("corr"))


@query("op_bool", over("copart2", "SELECT p_dst::INT AS part_id, bool_and(p_src = p_dst) AS closed, bool_or(p_src = p_dst) AS has_inner, count_if(p_src <> p_dst)::BIGINT AS crossing FROM ends GROUP BY 1", RAND))
def _(spark, sf):
    g, parts = _rand(spark, sf)
    e = P.ends(g.arcs, parts)
    same = F.col("p_src") == F.col("p_dst")
    return e.groupBy(F.col("p_dst").alias("part_id")).agg(F.bool_and(same).alias("closed"), F.bool_or(same).alias("has_inner"), F.count_if(~same).alias("crossing"))


@query("op_cube", "SELECT l_returnflag, l_linestatus, count(*) AS n, grouping(l_returnflag)::BIGINT AS all_flags FROM lineitem GROUP BY CUBE (l_returnflag, l_linestatus)")
def _(spark, sf):
    rows = _table(spark, sf, _LINES, "l_returnflag", "l_linestatus")
    return rows.cube("l_returnflag", "l_linestatus").agg(F.count(F.lit(1)).alias("n"), F.grouping("l_returnflag").cast("long").alias("all_flags"))


@query("op_geometric_mean", "SELECT l_returnflag AS trainer, round(exp(avg(ln(l_quantity))), 6) AS geometric, round(avg(l_quantity), 6) AS arithmetic FROM lineitem WHERE l_quantity > 0 GROUP BY 1")
def _(spark, sf):
    """Mean speed-ups as reports need them."""
    rows = _table(spark, sf, _LINES, "l_returnflag", "l_quantity").where("l_quantity > 0")
    return rows.groupBy(F.col("l_returnflag").alias("trainer")).agg(F.round(F.exp(F.avg(F.log("l_quantity"))), 6).alias("geometric"), F.round(F.avg("l_quantity"), 6).alias("arithmetic"))


@query("op_pivot_traffic", over("copart2", "SELECT p_src::INT AS p_src, " + ", ".join(f"coalesce(sum(rows) FILTER (p_dst = {j}), 0)::BIGINT AS to_{j}" for j in range(N)) + " FROM (SELECT p_src, p_dst, count(DISTINCT src) AS rows FROM ends WHERE p_src <> p_dst GROUP BY 1, 2) GROUP BY 1", RAND))
def _(spark, sf):
    g, parts = _rand(spark, sf)
    wide = P.traffic(g, parts).groupBy("p_src").pivot("p_dst", list(range(N))).agg(F.sum("rows"))
    return wide.select("p_src", *[F.coalesce(F.col(str(j)), F.lit(0)).cast("long").alias(f"to_{j}") for j in range(N)])


@query("op_halo_bitmap", over("copart2", "SELECT p_dst::INT AS part_id, count(DISTINCT src)::BIGINT AS halo FROM ends WHERE p_src <> p_dst GROUP BY 1", RAND))
def _(spark, sf):
    """Halos as bitmaps, a bucket of ids at a time: merged without distinct rows."""
    g, parts = _rand(spark, sf)
    far = P.ends(g.arcs, parts).where("p_src <> p_dst")
    bits = far.groupBy(F.col("p_dst").alias("part_id"), F.bitmap_bucket_number("src").alias("bucket")).agg(F.bitmap_construct_agg(F.bitmap_bit_position("src")).alias("bits"))
    return bits.groupBy("part_id").agg(F.sum(F.bitmap_count("bits")).alias("halo"))


@query("op_halo_sketch", over("copart2", "SELECT p_dst::INT AS part_id, true AS near FROM ends WHERE p_src <> p_dst GROUP BY 1", RAND))
def _(spark, sf):
    """Whether sketched halos lie within a tenth of the exact ones."""
    g, parts = _rand(spark, sf)
    rough = P.approximate_halo(g, parts).withColumnRenamed("halo", "rough")
    return P.cost_factors(g, parts).join(rough, "part_id").select("part_id", (F.abs(F.col("rough") - F.col("halo")) <= 0.1 * F.col("halo") + 1).alias("near"))


# ---- windows ------------------------------------------------------------------------------------


@query("op_window_rank", over("docsim", "SELECT node_id, rank() OVER w AS rank, dense_rank() OVER w AS dense, round(percent_rank() OVER w, 6) AS share, round(cume_dist() OVER w, 6) AS below, ntile(4) OVER (PARTITION BY node_id % 8 ORDER BY degree, node_id) AS quarter FROM deg WINDOW w AS (PARTITION BY node_id % 8 ORDER BY degree)", _DEG))
def _(spark, sf):
    w = Window.partitionBy(F.pmod("node_id", F.lit(8))).orderBy("degree")
    full = Window.partitionBy(F.pmod("node_id", F.lit(8))).orderBy("degree", "node_id")
    d = G.docsim(spark, sf).degrees()
    return d.select("node_id", F.rank().over(w).cast("long").alias("rank"), F.dense_rank().over(w).cast("long").alias("dense"), F.round(F.percent_rank().over(w), 6).alias("share"), F.round(F.cume_dist().over(w), 6).alias("below"), F.ntile(4).over(full).cast("long").alias("quarter"))


@query("op_window_range", "SELECT user_id, event_id, count(*) OVER (PARTITION BY user_id ORDER BY ts RANGE BETWEEN INTERVAL 5 MINUTE PRECEDING AND CURRENT ROW) AS recent FROM events")
def _(spark, sf):
    """Events of a user in the five minutes up to each, as utilisation is smoothed."""
    w = Window.partitionBy("user_id").orderBy(F.unix_micros(F.col("ts").cast("timestamp"))).rangeBetween(-300_000_000, 0)
    return _table(spark, sf, "events", "user_id", "event_id", "ts").select("user_id", "event_id", F.count(F.lit(1)).over(w).alias("recent"))


@query("op_best_so_far", "SELECT event_type AS trainer, event_id AS epoch, max(value) OVER (PARTITION BY event_type ORDER BY event_id ROWS UNBOUNDED PRECEDING) AS best, value - lag(value) OVER (PARTITION BY event_type ORDER BY event_id) AS step FROM events")
def _(spark, sf):
    w = Window.partitionBy("event_type").orderBy("event_id")
    rows = _table(spark, sf, "events", "event_type", "event_id", "value")
    return rows.select(F.col("event_type").alias("trainer"), F.col("event_id").alias("epoch"), F.max("value").over(w.rowsBetween(Window.unboundedPreceding, 0)).alias("best"), (F.col("value") - F.lag("value").over(w)).alias("step"))


@query("op_top_offset", over("docsim", "SELECT node_id, degree FROM deg ORDER BY degree DESC, node_id LIMIT 20 OFFSET 5", _DEG))
def _(spark, sf):
    """The twenty busiest nodes after the first five: a top-k report."""
    return G.docsim(spark, sf).degrees().orderBy(F.desc("degree"), "node_id").offset(5).limit(20)


# ---- functions ----------------------------------------------------------------------------------


@query("op_json", "SELECT event_id, (props::JSON ->> 'k')::INT AS k FROM events")
def _(spark, sf):
    return _table(spark, sf, "events", "event_id", F.from_json("props", "k int")["k"].alias("k"))


@query("op_cast", "SELECT doc_id, try_cast(regexp_extract(text, '[0-9]+') AS INT) AS first_number FROM documents")
def _(spark, sf):
    found = F.expr("try_cast(regexp_extract(text, '[0-9]+', 0) as int)")
    return _table(spark, sf, "documents", "doc_id", found.alias("first_number"))


@query("op_map_affinity", over("copart2", f"SELECT src AS node_id, {' + '.join(f'count(*) FILTER (p_dst = {j}) * {10 ** j}' for j in range(N))} AS code, count(DISTINCT p_dst)::BIGINT AS parts FROM ends GROUP BY 1", RAND))
def _(spark, sf):
    """Sparse counters of a node as a map from part to arcs."""
    g, parts = _rand(spark, sf)
    maps = P.affinity(g, parts).groupBy("node_id").agg(F.map_from_entries(F.collect_list(F.struct("part_id", "cnt"))).alias("m"))
    code = sum((F.coalesce(F.try_element_at("m", F.lit(j)), F.lit(0)) * 10**j for j in range(N)), F.lit(0).cast("long"))
    return maps.select("node_id", code.alias("code"), F.size("m").cast("long").alias("parts"))


@query("op_vector_functions", over("copart2", "SELECT a.node_id, (" + " + ".join(f"a.h{i} * b.h{i}" for i in range(D)) + ")::BIGINT AS dot, greatest(a.h0 - 50, 0)::BIGINT AS relu FROM h a JOIN h b ON b.node_id = a.node_id", FEATURES))
def _(spark, sf):
    """Functions registered for SQL text."""
    V.register(spark)
    M.integer_features(G.copart2(spark, sf).nodes, D).createOrReplaceTempView("graphloom_features")
    return spark.sql("SELECT node_id, CAST(gl_dot(h, h) AS BIGINT) AS dot, CAST(element_at(gl_relu(transform(h, x -> CAST(x - 50 AS DOUBLE))), 1) AS BIGINT) AS relu FROM graphloom_features")


@query("op_stage_rows", over("copart2", "SELECT part_id::INT AS part_id, stage, (CASE stage WHEN 'load' THEN n ELSE 2 * n END)::BIGINT AS cost FROM (SELECT part_id, count(*) AS n FROM parts GROUP BY 1), (VALUES ('load'), ('compute')) s(stage)", RANDOM))
def _(spark, sf):
    """Wide costs to a row for each stage."""
    g, parts = _rand(spark, sf)
    n = parts.groupBy("part_id").agg(F.count(F.lit(1)).alias("load"))
    return n.withColumn("compute", 2 * F.col("load")).unpivot("part_id", ["load", "compute"], "stage", "cost")


@query("op_clean_edges", "WITH raw AS (SELECT page_id % 50 AS s, page_id % 37 AS d FROM pages), e AS (SELECT DISTINCT s AS src, d AS dst FROM raw WHERE s <> d UNION SELECT DISTINCT d, s FROM raw WHERE s <> d), ids AS (SELECT x, row_number() OVER (ORDER BY x) - 1 AS id FROM (SELECT DISTINCT src AS x FROM e)) SELECT a.id AS src, b.id AS dst FROM e JOIN ids a ON a.x = e.src JOIN ids b ON b.x = e.dst")
def _(spark, sf):
    """Raw pairs to symmetric arcs without loops or repeats, ids made dense."""
    raw = _table(spark, sf, "pages", F.pmod("page_id", F.lit(50)).alias("src"), F.pmod("page_id", F.lit(37)).alias("dst"))
    return G.dense_ids(G.canonicalise(raw))
