"""Pipelines of bins: costs of their stages, queues in closed form, and the schedules of the policies compared.

A queue of one server needs no loop: with running service P and releases r, the i-th job ends at
P_i + max over j <= i of (r_j - P_(j-1)), which is two window functions.
"""

from __future__ import annotations

import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..plans.lineage import cut
from ..sources.graphs import Graph
from .partition import ends

POLICIES = ("sequential", "inter", "intra", "multi", "barrier")
#: Part ids of several runs in one table: run * RUN + part. Barriers hold inside a run.
RUN = 1024


def queue_finish(jobs: DataFrame, by: list[str], order: str, release: str, service: str, name: str) -> DataFrame:
    """jobs with the time `name` at which each ends on the single server of its group, first come in `order`."""
    w = Window.partitionBy(*by).orderBy(order).rowsBetween(Window.unboundedPreceding, 0)
    return jobs.withColumn("_p", F.sum(service).over(w)).withColumn(name, F.col("_p") + F.max(F.col(release) - F.col("_p") + F.col(service)).over(w)).drop("_p")


def _two_buffers(t: pa.Table) -> pa.Table:
    """Ends of the four stages of a part's bins: each stage is a queue, and a bin is loaded when the one before the last has
    left the device, whose memory holds two."""
    t = t.take(pc.sort_indices(t, [("turn", "ascending"), ("bin_id", "ascending")]))
    cols = {c: t.column(c).to_pylist() for c in ("release", "load", "compute", "unload", "share", "f_load", "f_compute", "f_unload", "f_share")}
    loaded, computed, unloaded, shared = (cols[c][0] if len(t) else 0 for c in ("f_load", "f_compute", "f_unload", "f_share"))
    before, out = unloaded, []
    for release, load, compute, unload, share in zip(*(cols[c] for c in ("release", "load", "compute", "unload", "share"))):
        start = max(release, loaded, before)
        loaded = start + load
        computed = max(loaded, computed) + compute
        before = unloaded
        unloaded = max(computed, unloaded) + unload
        shared = max(unloaded, shared) + share
        out.append((start, loaded, computed, unloaded, shared))
    names = ["start", "loaded", "computed", "unloaded", "shared"]
    return pa.table({"part_id": t.column("part_id"), "bin_id": t.column("bin_id"), **{n: pa.array([r[i] for r in out], pa.int64()) for i, n in enumerate(names)}})


def two_buffers(jobs: DataFrame) -> DataFrame:
    """(part_id, bin_id, start, loaded, computed, unloaded, shared) of jobs with costs, release, turn and f_* (free times)."""
    return jobs.groupBy("part_id").applyInArrow(_two_buffers, "part_id int, bin_id long, start long, loaded long, computed long, unloaded long, shared long")


FREE = ("f_load", "f_compute", "f_unload", "f_share")


def _free(now: DataFrame) -> DataFrame:
    return now.groupBy("part_id").agg(F.max("loaded").alias("f_load"), F.max("computed").alias("f_compute"), F.max("unloaded").alias("f_unload"), F.max("shared").alias("f_share"))


def simulate_multi(graph: Graph, parts: DataFrame, order: DataFrame, limit: int, layers: int, factor=None) -> DataFrame:
    """The trace of the full policy: bins along the priority list (part_id, pos, node_id) at first; in later layers nodes
    enter bins as they become ready (own and inner inputs unloaded, foreign ones shared), `limit` of them a bin, so that
    boundary nodes start the next layer while inner ones still work on this one. factor: a Column of part_id that scales
    the compute cost, for models that do more for each arc."""
    bins = cut(order.select("part_id", F.floor(F.col("pos") / limit).cast("long").alias("bin_id"), "node_id"), "bins")
    release, free, done = bins.select("part_id", "bin_id", F.lit(0).cast("long").alias("release")).distinct(), None, None
    both = cut(ends(graph.arcs, parts).select("src", "dst", (F.col("p_src") != F.col("p_dst")).alias("far")), "ends")
    for k in range(layers):
        costs = bin_costs(graph, parts, bins)
        if factor is not None:
            costs = costs.withColumn("compute", (F.col("compute") * factor).cast("long"))
        jobs = costs.join(release, ["part_id", "bin_id"]).withColumn("turn", F.col("bin_id"))
        jobs = jobs.join(free, "part_id") if free is not None else jobs.select("*", *[F.lit(0).cast("long").alias(c) for c in FREE])
        now = cut(two_buffers(jobs), "stages")
        row = now.select(F.lit(k).alias("layer"), "part_id", "bin_id", "start", "loaded", "computed", "unloaded", "shared")
        done = row if done is None else done.unionByName(row)
        if k == layers - 1:
            return done
        ended = cut(bins.join(now, ["part_id", "bin_id"]).select("node_id", "unloaded", "shared"), "ended")
        come = both.join(ended, F.col("src") == F.col("node_id")).groupBy(F.col("dst").alias("node_id")).agg(F.max(F.when(F.col("far"), F.col("shared")).otherwise(F.col("unloaded"))).alias("come"))
        ready = order.join(ended, "node_id").join(come, "node_id", "left").select("part_id", "node_id", "pos", F.greatest("unloaded", F.coalesce("come", "unloaded")).alias("ready_at"))
        first = Window.partitionBy("part_id").orderBy("ready_at", "pos")
        placed = cut(ready.withColumn("bin_id", F.floor((F.row_number().over(first) - 1) / limit).cast("long")), "bins")
        bins = placed.select("part_id", "bin_id", "node_id")
        release = placed.groupBy("part_id", "bin_id").agg(F.max("ready_at").alias("release"))
        free = _free(now)


def bin_costs(graph: Graph, parts: DataFrame, bins: DataFrame) -> DataFrame:
    """(part_id, bin_id, load, compute, unload, share): in units of a vector moved or an arc worked on."""
    near = bins.join(graph.arcs, F.col("node_id") == F.col("dst"))
    work = near.groupBy("part_id", "bin_id").agg(F.count(F.lit(1)).alias("arcs"), F.countDistinct("src").alias("sources"))
    own = bins.groupBy("part_id", "bin_id").agg(F.count(F.lit(1)).alias("targets"))
    far = ends(graph.arcs, parts).where("p_src <> p_dst").select(F.col("src").alias("node_id"), "p_dst").distinct()
    sent = bins.join(far, "node_id").groupBy("part_id", "bin_id").agg(F.count(F.lit(1)).alias("share"))
    keys = ["part_id", "bin_id"]
    zero = lambda c: F.coalesce(F.col(c), F.lit(0)).cast("long")
    return own.join(work, keys, "left").join(sent, keys, "left").select(*keys, (F.col("targets") + zero("sources")).alias("load"), (F.col("targets") + zero("arcs")).alias("compute"), F.col("targets").alias("unload"), zero("share").alias("share"))


def bin_inputs(graph: Graph, bins: DataFrame) -> DataFrame:
    """(part_id, bin_id, from_part, from_bin): the bins of the layer before whose outputs a bin takes in."""
    a = bins.select(F.col("node_id").alias("src"), F.col("part_id").alias("from_part"), F.col("bin_id").alias("from_bin"))
    near = bins.join(graph.arcs, F.col("node_id") == F.col("dst")).join(a, "src").select("part_id", "bin_id", "from_part", "from_bin")
    own = bins.select("part_id", "bin_id", F.col("part_id").alias("from_part"), F.col("bin_id").alias("from_bin"))
    return near.unionByName(own).distinct()


def simulate(costs: DataFrame, inputs: DataFrame, layers: int, policy: str) -> DataFrame:
    """(layer, part_id, bin_id, start, loaded, computed, unloaded, shared): when each bin ends each stage (simulated)."""
    keys, done, release = ["part_id", "bin_id"], None, costs.select("part_id", "bin_id", F.lit(0).cast("long").alias("release"))
    free = None  # when the part's devices were last busy
    for k in range(layers):
        jobs = costs.join(release, keys)
        if free is not None and policy in ("inter", "multi"):
            jobs = jobs.join(free, "part_id", "left")
        for c in ("f_load", "f_compute", "f_unload", "f_share"):
            if c not in jobs.columns:
                jobs = jobs.withColumn(c, F.lit(0).cast("long"))
        later = lambda a, b: F.greatest(F.col(a), F.col(b))
        if policy in ("sequential", "barrier"):
            whole = F.col("load") + F.col("compute") + F.col("unload") + (F.col("share") if policy == "sequential" else F.lit(0))
            jobs = queue_finish(jobs.withColumn("_s", whole), ["part_id"], "bin_id", "release", "_s", "unloaded")
            jobs = jobs.withColumn("start", F.col("unloaded") - F.col("_s")).withColumn("loaded", F.col("start") + F.col("load")).withColumn("computed", F.col("loaded") + F.col("compute"))
            if policy == "sequential":
                jobs = jobs.withColumn("shared", F.col("unloaded")).withColumn("unloaded", F.col("shared") - F.col("share"))
            else:  # outputs wait for the part's last bin
                last = F.max("unloaded").over(Window.partitionBy("part_id"))
                jobs = queue_finish(jobs.withColumn("_last", last), ["part_id"], "bin_id", "_last", "share", "shared").drop("_last")
            jobs = jobs.drop("_s")
        elif policy == "inter":  # one bin at a time on the device, the network beside it
            jobs = jobs.withColumn("_r", later("release", "f_unload")).withColumn("_s", F.col("load") + F.col("compute") + F.col("unload"))
            jobs = queue_finish(jobs, ["part_id"], "bin_id", "_r", "_s", "unloaded").withColumn("start", F.col("unloaded") - F.col("_s"))
            jobs = jobs.withColumn("loaded", F.col("start") + F.col("load")).withColumn("computed", F.col("loaded") + F.col("compute"))
            jobs = queue_finish(jobs.withColumn("_r", later("unloaded", "f_share")), ["part_id"], "bin_id", "_r", "share", "shared").drop("_r", "_s")
        elif policy == "intra":  # loads, work, unloads and shares each in a queue of their own, two bins on the device
            jobs = two_buffers(jobs.withColumn("turn", F.col("bin_id")))
        else:  # the same without a limit of memory, bins as they are given, layers not apart
            jobs = queue_finish(jobs.withColumn("_r", later("release", "f_load")), ["part_id"], "bin_id", "_r", "load", "loaded").withColumn("start", F.col("loaded") - F.col("load"))
            jobs = queue_finish(jobs.withColumn("_r", later("loaded", "f_compute")), ["part_id"], "bin_id", "_r", "compute", "computed")
            jobs = queue_finish(jobs.withColumn("_r", later("computed", "f_unload")), ["part_id"], "bin_id", "_r", "unload", "unloaded")
            jobs = queue_finish(jobs.withColumn("_r", later("unloaded", "f_share")), ["part_id"], "bin_id", "_r", "share", "shared").drop("_r")
        now = cut(jobs.select(F.lit(k).alias("layer"), *keys, "start", "loaded", "computed", "unloaded", "shared"), "stages")
        done = now if done is None else done.unionByName(now)
        if policy in ("inter", "multi"):
            came = inputs.join(now.select(F.col("part_id").alias("from_part"), F.col("bin_id").alias("from_bin"), "unloaded", "shared"), ["from_part", "from_bin"])
            release = came.groupBy(*keys).agg(F.max(F.when(F.col("from_part") == F.col("part_id"), F.col("unloaded")).otherwise(F.col("shared"))).alias("release"))
            free = _free(now)
        else:  # a row for each run
            end = now.groupBy(F.floor(F.col("part_id") / RUN).alias("_run")).agg(F.max("shared").alias("release"))
            release = costs.select("part_id", "bin_id", F.floor(F.col("part_id") / RUN).alias("_run")).join(F.broadcast(end), "_run").drop("_run")
    return done


def makespans(trace: DataFrame) -> DataFrame:
    """(run, makespan) of a trace of several runs."""
    return trace.groupBy(F.floor(F.col("part_id") / RUN).cast("long").alias("run")).agg(F.max("shared").alias("makespan"))


def makespan(trace: DataFrame) -> DataFrame:
    return trace.agg(F.max("shared").alias("makespan"))


def utilisation(trace: DataFrame, step: int, window: int) -> DataFrame:
    """(tick, busy): how many parts' devices work at every step of the window from 0; intervals meet ticks by arithmetic,
    each interval becoming the ticks it holds."""
    first, last = F.ceil(F.col("loaded") / step), F.ceil(F.col("computed") / step) - 1
    busy = trace.where("computed > loaded").select("part_id", F.greatest(first, F.lit(0)).alias("a"), F.least(last, F.lit(window // step - 1)).alias("b")).where("a <= b")
    ticks = busy.select("part_id", F.explode(F.sequence("a", "b")).alias("tick")).distinct().groupBy("tick").agg(F.count(F.lit(1)).alias("busy"))
    every = trace.sparkSession.range(window // step).withColumnRenamed("id", "tick")
    return every.join(ticks, "tick", "left").select("tick", F.coalesce("busy", F.lit(0)).cast("long").alias("busy"))


def idle(trace: DataFrame) -> DataFrame:
    """(run, part_id, peak, mean, idle): of 100 equal windows of the run, the busiest one's share of compute, the mean share,
    and the share of windows without any, in percent."""
    run = F.floor(F.col("part_id") / RUN).cast("long")
    span = trace.groupBy(run.alias("run")).agg(F.max("shared").alias("span"))  # a row for each run
    # work on a bin begins when it is loaded and the one before is done
    before = F.coalesce(F.lag("computed").over(Window.partitionBy("part_id").orderBy("computed", "loaded")), F.lit(0))
    rows = trace.withColumn("loaded", F.greatest("loaded", before)).where("computed > loaded").withColumn("run", run).join(F.broadcast(span), "run")
    width = F.greatest(F.ceil(F.col("span") / 100), F.lit(1))
    slots = rows.select("run", "part_id", "loaded", "computed", width.alias("width")).withColumn("slot", F.explode(F.sequence(F.floor(F.col("loaded") / F.col("width")), F.floor((F.col("computed") - 1) / F.col("width")))))
    part = F.least(F.col("computed"), (F.col("slot") + 1) * F.col("width")) - F.greatest(F.col("loaded"), F.col("slot") * F.col("width"))
    busy = slots.groupBy("run", "part_id", "slot").agg((F.sum(part) / F.first("width")).alias("share"))
    return busy.groupBy("run", "part_id").agg(F.round(100 * F.max("share"), 4).alias("peak"), F.round(F.sum("share"), 4).alias("mean"), (100 - F.count(F.lit(1))).alias("idle"))


def eager_bins(ready: DataFrame, half: int) -> DataFrame:
    """(part_id, bin_id, node_id) from (part_id, node_id, ready_at, footprint): nodes in the order they become ready, a bin
    for each half memory; the remainder is the last bin."""
    before = F.coalesce(F.sum("footprint").over(Window.partitionBy("part_id").orderBy("ready_at", "node_id").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    return ready.select("part_id", F.floor(before / half).cast("long").alias("bin_id"), "node_id")


def ready_times(graph: Graph, finish: DataFrame, parts: DataFrame, latency: int) -> DataFrame:
    """(part_id, node_id, ready_at): when a node's inputs are all there; remote ones come `latency` later."""
    both = ends(graph.arcs, parts).join(finish.select(F.col("node_id").alias("src"), "finish"), "src")
    come = both.groupBy(F.col("dst").alias("node_id")).agg(F.max(F.col("finish") + F.when(F.col("p_src") != F.col("p_dst"), F.lit(latency)).otherwise(F.lit(0))).alias("near"))
    return parts.join(finish, "node_id").join(come, "node_id", "left").select("part_id", "node_id", F.greatest("finish", F.coalesce("near", "finish")).alias("ready_at"))


# ---- measures -----------------------------------------------------------------------------------


def throughput(rates: DataFrame) -> DataFrame:
    """(run_id, throughput) from (run_id, part_id, nodes, seconds): the sum of the workers' mean rates."""
    return rates.groupBy("run_id", "part_id").agg(F.avg(F.col("nodes") / F.col("seconds")).alias("rate")).groupBy("run_id").agg(F.round(F.sum("rate"), 6).alias("throughput"))


def scaling(runs: DataFrame) -> DataFrame:
    """(trainer, workers, throughput, speedup, doubling, linear) against the fewest workers of each trainer."""
    w = Window.partitionBy("trainer").orderBy("workers")
    first = lambda c: F.first(c).over(w)
    return runs.select("trainer", "workers", "throughput", F.round(F.col("throughput") / first("throughput"), 6).alias("speedup"), F.round(F.col("throughput") / F.lag("throughput").over(w), 6).alias("doubling"), F.round(F.col("workers") / first("workers"), 6).alias("linear"))


def time_to_accuracy(curve: DataFrame, target: float) -> DataFrame:
    """(trainer, seconds, best): the first time at which accuracy reaches the target (null if never), and the best."""
    return curve.groupBy("trainer").agg(F.min(F.when(F.col("accuracy") >= target, F.col("seconds"))).alias("seconds"), F.max("accuracy").alias("best"))


def straggler(rates: DataFrame) -> DataFrame:
    return rates.groupBy("run_id").agg(F.round(F.max("seconds") / F.avg("seconds"), 6).alias("straggler"))


def fits(factors: DataFrame, widths: list[int], memory: int) -> DataFrame:
    """(part_id, bytes, status): whether a whole part with its halo fits a device, all layers kept: ok or oom."""
    size = (F.col("nodes") + F.col("halo")) * F.lit(4 * sum(widths)) + F.col("edges") * 16
    return factors.select("part_id", size.alias("bytes"), F.when(size <= memory, F.lit("ok")).otherwise(F.lit("oom")).alias("status"))


def reconstruction(a: DataFrame, b: DataFrame, d: int) -> DataFrame:
    """The largest difference of two runs' vectors; nodes that one run lacks count as infinity."""
    x, y = a.select("node_id", F.col("h").alias("x")), b.select("node_id", F.col("h").alias("y"))
    apart = F.greatest(*[F.abs(F.element_at("x", i + 1) - F.element_at("y", i + 1)) for i in range(d)]) if d > 1 else F.abs(F.element_at("x", 1) - F.element_at("y", 1))
    return x.join(y, "node_id", "full").agg(F.max(F.when(F.col("x").isNull() | F.col("y").isNull(), F.lit(float("inf"))).otherwise(apart)).alias("max_diff"))


# ---- sampled mini-batches -----------------------------------------------------------------------


def sample_blocks(graph: Graph, seeds: DataFrame, fanouts: list[int], seed: int = 0) -> DataFrame:
    """(hop, dst, src): at most fanouts[k] neighbours of each node of hop k, the least hashes; hop 0 is next to the seeds."""
    from ..functions.portable import mix

    front, out = seeds.select("node_id"), None
    for k, f in enumerate(fanouts):
        rows = graph.arcs.join(front, F.col("dst") == F.col("node_id")).select("src", "dst")
        drawn = Window.partitionBy("dst").orderBy(mix(F.col("src") * 31 + F.col("dst") * 17, seed + k), "src")
        block = rows.withColumn("n", F.row_number().over(drawn)).where(F.col("n") <= f).select(F.lit(k).alias("hop"), "dst", "src")
        out = block if out is None else out.unionByName(block)
        front = front.unionByName(block.select(F.col("src").alias("node_id"))).distinct()
    return out


def batches(parts: DataFrame, size: int) -> DataFrame:
    """(part_id, batch, node_id): every node a seed, in runs of `size` ids of its part."""
    at = F.row_number().over(Window.partitionBy("part_id").orderBy("node_id")) - 1
    return parts.select("part_id", F.floor(at / size).cast("long").alias("batch"), "node_id")


def sample_batches(graph: Graph, seeds: DataFrame, fanouts: list[int], seed: int = 0) -> DataFrame:
    """(part_id, batch, hop, dst, src): the blocks of every batch (part_id, batch, node_id) of seeds."""
    from ..functions.portable import mix

    front, out = seeds.select("part_id", "batch", "node_id"), None
    for k, f in enumerate(fanouts):
        drawn = Window.partitionBy("dst").orderBy(mix(F.col("src") * 31 + F.col("dst") * 17, seed + k), "src")
        picks = graph.arcs.withColumn("n", F.row_number().over(drawn)).where(F.col("n") <= f).select("src", "dst")
        block = front.join(picks, F.col("node_id") == F.col("dst")).select("part_id", "batch", F.lit(k).alias("hop"), "dst", "src")
        out = block if out is None else out.unionByName(block)
        front = front.unionByName(block.select("part_id", "batch", F.col("src").alias("node_id"))).distinct()
    return out


def sample_fetch(blocks: DataFrame) -> DataFrame:
    """(fetched, nodes): rows of input that batches read, each batch anew, against the nodes they touch at all."""
    rows = blocks.select("part_id", "batch", "src").distinct()
    return rows.agg(F.count(F.lit(1)).alias("fetched"), F.countDistinct("src").alias("nodes"))
