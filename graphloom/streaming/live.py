"""Streams: arcs from events, sliding activity, halo counters under moves, and eager readiness."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def read_stream(spark: SparkSession, path: str, schema, files_a_batch: int = 1) -> DataFrame:
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files_a_batch).parquet(path)


def live_arcs(events: DataFrame, late: str = "10 minutes", window: str = "1 hour") -> DataFrame:
    """(start, src, dst): users who meet in a window by the same type of event, once for each window."""
    seen = events.withWatermark("ts", late).groupBy(F.window("ts", window).alias("w"), "event_type").agg(F.sort_array(F.collect_set("user_id")).alias("users"))
    pairs = seen.select(F.col("w.start").alias("start"), F.explode("users").alias("src"), "users")
    return pairs.select("start", "src", F.explode(F.filter("users", lambda x: x > F.col("src"))).alias("dst"))


def sliding_activity(events: DataFrame, late: str = "10 minutes", window: str = "1 hour", slide: str = "15 minutes") -> DataFrame:
    return events.withWatermark("ts", late).groupBy(F.window("ts", window, slide).alias("w"), "user_id").agg(F.count(F.lit(1)).alias("n")).select(F.col("w.start").alias("start"), "user_id", "n")


def sessions(events: DataFrame, gap: str = "30 minutes", late: str = "10 minutes") -> DataFrame:
    return events.withWatermark("ts", late).groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count(F.lit(1)).alias("n")).select(F.col("w.start").alias("start"), F.col("w.end").alias("end"), "user_id", "n")


def _count_halo(key, batches: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
    have = dict(zip(*state.get)) if state.exists else {}
    for b in batches:
        for node, step in zip(b["node_id"], b["step"]):
            have[node] = have.get(node, 0) + step
            if not have[node]:
                del have[node]
    state.update((list(have), list(have.values())))
    yield pd.DataFrame({"part_id": [key[0]], "halo": [len(have)]})


def halo_stream(changes: DataFrame) -> DataFrame:
    """(part_id, halo) after each batch of changes (part_id, node_id, step): step is the change of a foreign neighbour's
    number of arcs into the part. The state of a part is its halo's counters and no more."""
    return changes.groupBy("part_id").applyInPandasWithState(_count_halo, "part_id int, halo long", "nodes array<long>, counts array<long>", "update", "NoTimeout")


def _ready(key, batches: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
    have = state.get[0] if state.exists else 0
    need = state.get[1] if state.exists else -1
    for b in batches:
        have += int(b["arrived"].sum())
        need = max(need, int(b["need"].max()))
    done = need >= 0 and have >= need
    if done:
        state.remove()
        yield pd.DataFrame({"part_id": [key[0]], "node_id": [key[1]]})
    else:
        state.update((have, need))


def ready_stream(messages: DataFrame) -> DataFrame:
    """(part_id, node_id) as soon as `need` inputs of a node have arrived (rows part_id, node_id, arrived, need)."""
    return messages.groupBy("part_id", "node_id").applyInPandasWithState(_ready, "part_id int, node_id long", "have long, need long", "append", "NoTimeout")


def drain(stream: DataFrame, name: str, mode: str, checkpoint: str) -> DataFrame:
    """Run a stream over what is there now, and return its result as a table in memory."""
    q = stream.writeStream.format("memory").queryName(name).outputMode(mode).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
    q.awaitTermination()
    return stream.sparkSession.table(name)
