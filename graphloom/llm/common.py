"""Helpers shared by the training-data operators: words, cut lineage, global ranks."""

from __future__ import annotations

import contextlib
import functools
import os
import tempfile
import threading
import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Fixed pattern of a word: anything but ASCII white space.
WORD = r"[^\x20\x09-\x0D]+"
SPACE = r"[\x20\x09-\x0D]+"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder that every executor sees: spark.checkpoint.dir, or one of our own where it is unset and all runs on this machine."""
    base = spark.conf.get("spark.checkpoint.dir", None)
    if not base:
        if not spark.sparkContext.master.startswith("local"):
            raise RuntimeError("spark.checkpoint.dir must name a folder that all executors share")
        base = "file://" + os.path.join(tempfile.gettempdir(), "checkpoints", "graphloom")
    if spark.sparkContext.getCheckpointDir() is None:
        spark.sparkContext.setCheckpointDir(base)
    return base.rstrip("/")


def fresh_path(spark: SparkSession, what: str) -> str:
    return f"{shared_dir(spark)}/graphloom-{what}-{uuid.uuid4().hex}"


#: Paths written in each call of a `tidy` function that is under way in this thread.
_scopes = threading.local()


CLEANUP = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"


@contextlib.contextmanager
def shuffles_go(spark: SparkSession):
    """What is written inside leaves no shuffle files: they go with the statement, not when the driver collects its garbage,
    which a driver with a large heap may never do. The setting is as before afterwards."""
    before = spark.conf.get(CLEANUP, None)
    spark.conf.set(CLEANUP, "true")
    try:
        yield
    finally:
        if before is None:
            spark.conf.unset(CLEANUP)
        else:
            spark.conf.set(CLEANUP, before)


def cut(df: DataFrame, what: str = "cut") -> DataFrame:
    """Write df in the shared folder and read it again: its lineage ends there, lost executors lose nothing."""
    spark = df.sparkSession
    path = fresh_path(spark, what)
    with shuffles_go(spark):
        df.write.parquet(path)
    if getattr(_scopes, "open", None):
        _scopes.open[-1].append(path)
    out = spark.read.schema(df.schema).parquet(path)
    out.cut_path = path
    return out


def let_go(df: DataFrame) -> None:
    """Delete what cut() wrote for df; nothing may read it any more."""
    drop_path(df.sparkSession, df.cut_path)


def drop_path(spark: SparkSession, path: str) -> None:
    jvm = spark.sparkContext._jvm
    p = jvm.org.apache.hadoop.fs.Path(path)
    p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(p, True)


def tidy(make):
    """For a function of a DataFrame that returns one: the result is written, then all that was written for it goes."""

    @functools.wraps(make)
    def run(df: DataFrame, *args, **options) -> DataFrame:
        if not hasattr(_scopes, "open"):
            _scopes.open = []
        _scopes.open.append([])
        try:
            out = make(df, *args, **options)
        finally:
            mine = _scopes.open.pop()
        out = cut(out, make.__name__)  # belongs to the caller
        for path in mine:
            drop_path(df.sparkSession, path)
        return out

    return run


def partitions(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions"))


def global_rank(df: DataFrame, by: list[Column | str], name: str) -> DataFrame:
    """df with its 0-based rank in the total order `by` as column `name`, without a one-task sort.

    Rows are dealt by ranges and sorted in each; the counts of the ranges (one number for each partition)
    give the offsets.
    """
    spark = df.sparkSession
    ranged = df.repartitionByRange(partitions(spark), *by).sortWithinPartitions(*by)
    placed = cut(
        ranged.withColumn("_part", F.spark_partition_id()).withColumn(
            "_pos", F.monotonically_increasing_id().bitwiseAND(F.lit((1 << 33) - 1))
        ),
        "rank",
    )
    sizes = placed.groupBy("_part").agg(F.count(F.lit(1)).alias("n")).collect()
    offsets, total = [], 0
    for r in sorted(sizes, key=lambda r: r["_part"]):
        offsets.append((r["_part"], total))
        total += r["n"]
    starts = spark.createDataFrame(offsets or [(0, 0)], "_part int, _start long")
    return (
        placed.join(F.broadcast(starts), "_part")  # a row for each partition
        .withColumn(name, F.col("_start") + F.col("_pos"))
        .drop("_part", "_pos", "_start")
    )
