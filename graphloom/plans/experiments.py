"""The experiments as queries: scaling, bin sizes, depth, width and baselines that run layers or batches in turn.

Times are simulated from costs of bins (vectors moved, arcs worked on); ratios matter, not their unit.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..operators import order as O
from ..operators import partition as P
from ..operators import schedule as S
from ..sources import graphs as G
from ..sources.graphs_sql import over
from .lineage import cut, settled
from .workloads import ENDS, MODULO, query


def _kept(spark, sf_dir, builder=G.copart2) -> G.Graph:
    g = builder(spark, sf_dir)
    return G.Graph(cut(g.nodes, "nodes"), cut(g.arcs, "arcs"))


def _union(rows: list[DataFrame]) -> DataFrame:
    out = rows[0]
    for r in rows[1:]:
        out = out.unionByName(r)
    return out


def stacked(g: G.Graph, made: list[DataFrame]) -> tuple[G.Graph, DataFrame]:
    """The graph once for each assignment, as one graph and one assignment: a plan for all runs of an experiment."""
    runs = F.explode(F.sequence(F.lit(0), F.lit(len(made) - 1))).alias("run")
    of = lambda c: (F.col(c) * 64 + F.col("run")).alias(c)
    nodes = g.nodes.select("node_id", runs).select(of("node_id"))
    arcs = g.arcs.select("src", "dst", runs).select(of("src"), of("dst"))
    parts = _union([p.select((F.col("node_id") * 64 + r).alias("node_id"), (F.col("part_id") + r * S.RUN).cast("int").alias("part_id")) for r, p in enumerate(made)])
    return G.Graph(cut(nodes, "nodes"), cut(arcs, "arcs")), cut(parts, "parts")


def _listed(g: G.Graph, parts: DataFrame, by: str) -> DataFrame:
    if by == "id":  # needs no neighbours
        pos = F.row_number().over(Window.partitionBy("part_id").orderBy("node_id")) - 1
        return cut(parts.select("part_id", pos.cast("long").alias("pos"), "node_id"), "order")
    return cut(O.priority_list(g, parts, O.breadth_first(g, parts), by), "order")


def traced(g: G.Graph, parts: DataFrame, policy: str, size: int, layers: int = 2, factor=None) -> DataFrame:
    """The trace of a policy: breadth-first order with boundary nodes first for the full one, ids for the others."""
    order = _listed(g, parts, "boundary" if policy == "multi" else "id")
    if policy == "multi":
        return S.simulate_multi(g, parts, order, size, layers, factor)
    bins = cut(O.pack(order, size), "bins")
    costs = S.bin_costs(g, parts, bins)
    if factor is not None:
        costs = costs.withColumn("compute", (F.col("compute") * factor).cast("long"))
    # the other policies have barriers between layers and do not ask which bins feed which
    inputs = cut(S.bin_inputs(g, bins), "inputs") if policy == "inter" else None
    return S.simulate(cut(costs, "costs"), inputs, layers, policy)


def _span(g: G.Graph, parts: DataFrame, policy: str, size: int, layers: int = 2) -> DataFrame:
    return S.makespan(traced(g, parts, policy, size, layers))


def replicated_cost(g: G.Graph, parts: DataFrame, layers: int) -> DataFrame:
    """(makespan) of replicated training: each part works on its closure of every layer, without sharing."""
    degrees = g.degrees()
    work = [P.closure(g, parts, k).join(degrees, "node_id").groupBy("part_id").agg(F.sum(F.col("degree") + 1).alias("work")) for k in range(layers)]
    return _union(work).groupBy("part_id").agg(F.sum("work").alias("work")).agg(F.max("work").alias("makespan"))


@query("experiment_scaling")
def _(spark, sf_dir):
    """(trainer, workers, throughput, speedup, doubling, linear) of shared, barrier and replicated training."""
    g = _kept(spark, sf_dir)
    n, rows = g.nodes.count(), []
    for workers in (2, 4, 8, 16):
        parts = cut(P.random_parts(g.nodes, workers), "parts")
        for name, span in (("shared", _span(g, parts, "multi", 50)), ("barrier", _span(g, parts, "barrier", 50)), ("replicated", replicated_cost(g, parts, 2))):
            rows.append(span.select(F.lit(name).alias("trainer"), F.lit(workers).alias("workers"), (F.lit(float(n)) / F.col("makespan")).alias("throughput")))
    return S.scaling(_union(rows))


@query("experiment_bin_size")
def _(spark, sf_dir):
    """(size, makespan, moved): finer bins overlap more and move more context."""
    g = _kept(spark, sf_dir)
    parts, rows = cut(P.random_parts(g.nodes, 4), "parts"), []
    for size in (25, 100, 400):
        order = parts.select("node_id", F.col("node_id").alias("bfs_pos"))
        bins = cut(O.pack(O.priority_list(g, parts, order), size), "bins")
        costs = cut(S.bin_costs(g, parts, bins), "costs")
        span = S.makespan(S.simulate(costs, cut(S.bin_inputs(g, bins), "inputs"), 2, "multi"))
        moved = costs.agg(F.sum(F.col("load") + F.col("unload")).alias("moved"))
        rows.append(span.crossJoin(moved).select(F.lit(size).alias("size"), "makespan", "moved"))  # one row each
    return _union(rows)


@query("experiment_depth")
def _(spark, sf_dir):
    """(layers, shared, replicated, sampled): work of the largest part by depth; sampled: rows that its batches read."""
    g = _kept(spark, sf_dir)
    parts, rows = cut(P.random_parts(g.nodes, 4), "parts"), []
    own = parts.join(g.degrees(), "node_id").groupBy("part_id").agg(F.sum(F.col("degree") + 1).alias("w")).agg(F.max("w").alias("w"))
    for layers, fanouts in ((2, [25, 10]), (3, [25, 15, 10]), (4, [25, 20, 15, 10])):
        read = S.sample_fetch(S.sample_batches(g, S.batches(parts, 200), fanouts))
        row = own.crossJoin(replicated_cost(g, parts, layers)).crossJoin(read)  # one row each
        rows.append(row.select(F.lit(layers).alias("layers"), (F.col("w") * layers).alias("shared"), F.col("makespan").alias("replicated"), F.col("fetched").alias("sampled")))
    return _union(rows)


@query(
    "experiment_width",
    over("copart2", "SELECT width, (sum(halo) * width * 4)::BIGINT AS bytes FROM (SELECT p_dst, count(DISTINCT src) AS halo FROM ends WHERE p_src <> p_dst GROUP BY 1), (VALUES (16), (32), (64), (128), (256)) w(width) GROUP BY width", f"{MODULO}, {ENDS}"),
)
def _(spark, sf_dir):
    """(width, bytes): what the first layer moves by the width of its input."""
    g = G.copart2(spark, sf_dir)
    halo = P.cost_factors(g, P.modulo_parts(g.nodes, 4)).agg(F.sum("halo").alias("halo"))
    return halo.select(F.explode(F.array(*[F.lit(w) for w in (16, 32, 64, 128, 256)])).alias("width"), "halo").select("width", (F.col("halo") * F.col("width") * 4).alias("bytes"))


@query("baseline_layers_in_turn")
def _(spark, sf_dir):
    """(workers, makespan): layers on different workers, one after the other: more workers change nothing."""
    g = _kept(spark, sf_dir)
    work = g.degrees().agg((F.sum(F.col("degree") + 1) * 2).alias("makespan"))
    return _union([work.select(F.lit(w).alias("workers"), "makespan") for w in (1, 2, 4)])


@query("baseline_batches_in_turn")
def _(spark, sf_dir):
    """(batches, makespan, factor): batches of nodes that rebuild their two-layer neighbourhoods, against one pass."""
    g = _kept(spark, sf_dir)
    rows = []
    for batches in (1, 4, 16):
        parts = P.random_parts(g.nodes, batches)
        work = _union([P.closure(g, parts, k).join(g.degrees(), "node_id").agg(F.sum(F.col("degree") + 1).alias("w")) for k in range(2)])
        rows.append(work.agg(F.sum("w").alias("makespan")).select(F.lit(batches).alias("batches"), "makespan"))
    once = g.degrees().agg((F.sum(F.col("degree") + 1) * 2).alias("once"))
    return _union(rows).crossJoin(once).select("batches", "makespan", F.round(F.col("makespan") / F.col("once"), 6).alias("factor"))  # one row


WORKERS = (2, 4, 8, 16)


def _of_run(values):
    return F.element_at(F.array(*[F.lit(v) for v in values]), (F.col("run") + 1).cast("int"))


def _random(g: G.Graph) -> list[DataFrame]:
    return [P.random_parts(g.nodes, w) for w in WORKERS]


@query("experiment_pipelines")
def _(spark, sf_dir):
    """(graph, policy, workers, makespan, throughput, speedup): each pipeline on two graphs; speedup over the sequential one."""
    every = cut(_union([settled(spark, lambda name=name: _pipelines(spark, sf_dir, name)) for name in ("copart2", "buy")]), "pipelines")
    base = every.where("policy = 'sequential'").select("graph", "workers", F.col("makespan").alias("_base"))
    return every.join(base, ["graph", "workers"]).select("graph", "policy", "workers", "makespan", "throughput", F.round(F.col("_base") / F.col("makespan"), 6).alias("speedup"))


def _pipelines(spark, sf_dir, name: str, most_arcs: int = 20_000_000) -> DataFrame:
    """Each policy and number of workers on a graph; runs are stacked as far as most_arcs arcs go (one at least), and what a
    run leaves goes before the next."""
    kept = _kept(spark, sf_dir, G.BUILDERS[name])
    n, rows = kept.nodes.count(), []
    few = max(1, most_arcs // max(kept.arcs.count(), 1))
    for at in range(0, len(WORKERS), few):
        workers = WORKERS[at : at + few]

        def runs(workers=workers):
            g, parts = stacked(kept, [P.random_parts(kept.nodes, w) for w in workers])
            return _union([settled(spark, lambda policy=policy: S.makespans(traced(g, parts, policy, 25)).select(F.lit(policy).alias("policy"), _of_run(workers).alias("workers"), "makespan")) for policy in ("sequential", "inter", "intra", "multi")])

        rows.append(settled(spark, runs))
    return _union(rows).select(F.lit(name).alias("graph"), "policy", "workers", "makespan", F.round(F.lit(1000.0 * n) / F.col("makespan"), 6).alias("throughput"))


#: Work for each arc and target against one matrix product: two matrices, one, and eight heads with their scores.
COST = {"mean": 2.0, "conv": 1.0, "attention": 4.0}


def sampled_cost(g: G.Graph, parts: DataFrame, size: int, fanouts: list[int], factor) -> DataFrame:
    """(run, makespan) of the sampled trainer: for every batch its input rows are fetched and its blocks worked on."""
    blocks = cut(S.sample_batches(g, S.batches(parts, size), fanouts), "blocks")
    work = blocks.groupBy("part_id").agg(F.count(F.lit(1)).alias("arcs"))
    rows = blocks.select("part_id", "batch", "src").distinct().groupBy("part_id").agg(F.count(F.lit(1)).alias("fetched"))
    total = work.join(rows, "part_id").select("part_id", (F.col("fetched") + F.col("arcs") * factor).alias("total"))
    return total.groupBy(F.floor(F.col("part_id") / S.RUN).cast("long").alias("run")).agg(F.max("total").cast("long").alias("makespan"))


@query("experiment_models")
def _(spark, sf_dir):
    """(graph, model, workers, shared, sampled, speedup): three models against the sampled trainer, 2 to 16 workers."""
    rows, models = [], [m for m in COST for _ in WORKERS]
    factor = F.element_at(F.array(*[F.lit(COST[m]) for m in models]), (F.floor(F.col("part_id") / S.RUN) + 1).cast("int"))
    for name in ("copart2", "docsim"):
        kept = _kept(spark, sf_dir, G.BUILDERS[name])
        g, parts = stacked(kept, _random(kept) * len(COST))
        shared = S.makespans(traced(g, parts, "multi", 100, factor=factor)).withColumnRenamed("makespan", "shared")
        sampled = sampled_cost(g, parts, 100, [25, 10], factor).withColumnRenamed("makespan", "sampled")
        rows.append(shared.join(sampled, "run").select(F.lit(name).alias("graph"), _of_run(models).alias("model"), _of_run(WORKERS * len(COST)).alias("workers"), "shared", "sampled", F.round(F.col("sampled") / F.col("shared"), 6).alias("speedup")))
    return _union(rows)


def _some_runs(g: G.Graph, parts: DataFrame, runs: str) -> tuple[G.Graph, DataFrame]:
    """Of a stacked graph and its assignment the runs that a condition names."""
    return G.Graph(g.nodes.where(f"node_id % 64 {runs}"), g.arcs.where(f"src % 64 {runs}")), parts.where(f"node_id % 64 {runs}")


@query("experiment_full_graph")
def _(spark, sf_dir):
    """(graph, trainer, workers, status, makespan): full-graph trainers on 16 workers, some of which do not fit a device."""
    rows = []
    for name in ("copart2", "buy"):
        kept = _kept(spark, sf_dir, G.BUILDERS[name])
        coarse = P.coarsen(kept, 16)
        made = {"shared": P.multilevel(kept, 16, coarse=coarse), "boundary": P.multilevel(kept, 16, balance_degree=False, coarse=coarse), "chunked": P.chunk_parts(kept.nodes, 16)}
        g, parts = stacked(kept, [cut(p, "parts") for p in made.values()])
        # a device holds a quarter of the graph's rows in all layers; trainers without bins keep their whole part
        factors = cut(P.cost_factors(g, parts), "factors")
        memory = kept.nodes.count() * 4 * 96 // 4 + kept.arcs.count() * 4
        fit = S.fits(factors, [64, 16, 16], memory).groupBy(F.floor(F.col("part_id") / S.RUN).cast("long").alias("run")).agg(F.bool_and(F.col("status") == "ok").alias("ok"))
        first, others = (_some_runs(g, parts, c) for c in ("= 0", "> 0"))
        spans = S.makespans(traced(*first, "multi", 25)).unionByName(S.makespans(traced(*others, "barrier", 1 << 20)))
        status = F.when(F.col("ok") | (F.col("run") == 0), F.lit("ok")).otherwise(F.lit("oom"))
        rows.append(spans.join(fit, "run").select(F.lit(name).alias("graph"), _of_run(list(made)).alias("trainer"), F.lit(16).alias("workers"), status.alias("status"), F.when(status == "ok", F.col("makespan")).alias("makespan")))
    return _union(rows)


@query("experiment_utilisation")
def _(spark, sf_dir):
    """(policy, size, peak, mean, idle): shares of device time on 16 workers, two bin sizes, mean over the workers."""
    kept, rows = _kept(spark, sf_dir), []
    parts = cut(P.random_parts(kept.nodes, 16), "parts")
    for policy in ("sequential", "intra", "multi"):
        for size in (10, 50):
            seen = S.idle(traced(kept, parts, policy, size))
            rows.append(seen.agg(F.round(F.avg("peak"), 4).alias("peak"), F.round(F.avg("mean"), 4).alias("mean"), F.round(F.avg("idle"), 4).alias("idle")).select(F.lit(policy).alias("policy"), F.lit(size).alias("size"), "peak", "mean", "idle"))
    return _union(rows)
