"""Cut lineages and global ranks, on the folder that all executors share."""

from __future__ import annotations

import contextlib
import os
import tempfile
import threading
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def shared_dir(spark: SparkSession) -> str:
    base = spark.conf.get("spark.checkpoint.dir", None)
    return (base or "file://" + os.path.join(tempfile.gettempdir(), "checkpoints", "graphloom")).rstrip("/")


CLEANUP = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"
#: Paths written in each settled() call that is under way in this thread.
_scopes = threading.local()


@contextlib.contextmanager
def shuffles_go(spark: SparkSession):
    """What is written inside leaves no shuffle files; the setting is as before afterwards."""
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
    """Write df as a table and read it again: iterations do not grow plans, and lost executors lose nothing."""
    path = f"{shared_dir(df.sparkSession)}/{what}-{uuid.uuid4().hex}"
    with shuffles_go(df.sparkSession):
        df.write.parquet(path)
    if getattr(_scopes, "open", None):
        _scopes.open[-1].append(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def settled(spark: SparkSession, make, what: str = "settled") -> DataFrame:
    """What make() returns, written; the tables that were cut for it go. Nothing else may read them."""
    if not hasattr(_scopes, "open"):
        _scopes.open = []
    _scopes.open.append([])
    try:
        out = make()
    finally:
        mine = _scopes.open.pop()
    out = cut(out, what)
    for path in mine:
        p = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
        p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(p, True)
    return out


def dense_rank(df: DataFrame, by: str, carry: str | None = None) -> tuple[DataFrame, int]:
    """df with `rank` (rows before it in the order of `by`), and with `before` (the sum of `carry` so far), and their
    total; from ranges, with one number for each range on the driver."""
    from pyspark.sql import Window

    spark = df.sparkSession
    n = int(spark.conf.get("spark.sql.shuffle.partitions"))
    placed = cut(df.repartitionByRange(n, by).withColumn("_part", F.spark_partition_id()), "ranges")
    amount = F.sum(carry) if carry else F.count(F.lit(1))
    sums = sorted((r["_part"], r["a"]) for r in placed.groupBy("_part").agg(amount.alias("a")).collect())
    starts, total = [], 0
    for p, a in sums:
        starts.append((p, total))
        total += int(a)
    ahead = F.broadcast(spark.createDataFrame(starts or [(0, 0)], "_part int, _start long"))
    w = Window.partitionBy("_part").orderBy(by).rowsBetween(Window.unboundedPreceding, -1)
    here = F.coalesce(F.sum(carry).over(w), F.lit(0)) if carry else F.row_number().over(Window.partitionBy("_part").orderBy(by)) - 1
    name = "before" if carry else "rank"
    return placed.join(ahead, "_part").withColumn(name, (F.col("_start") + here).cast("long")).drop("_part", "_start"), total
