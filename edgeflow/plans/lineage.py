"""Cuts of lineage in the cluster's shared folder, and dense numbers and running sums that need them."""

from __future__ import annotations

import atexit
import contextlib
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F


def shared_dir(spark: SparkSession) -> str:
    """The checkpoint folder of the session. A local one is made only for a local master; elsewhere the setting must be there."""
    sc = spark.sparkContext
    found = sc.getCheckpointDir() or spark.conf.get("spark.checkpoint.dir", None)
    if not found:
        if not sc.master.startswith("local"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        found = "file://" + tempfile.mkdtemp(prefix="edgeflow-")
    if not sc.getCheckpointDir():
        sc.setCheckpointDir(found)
    return found.rstrip("/")


def _delete(spark: SparkSession, path: str) -> None:
    where = spark._jvm.org.apache.hadoop.fs.Path(path)
    where.getFileSystem(spark._jsc.hadoopConfiguration()).delete(where, True)


def folder(spark: SparkSession, what: str) -> str:
    """A new folder for layouts, deleted when the process ends."""
    path = f"{shared_dir(spark)}/{what}-{uuid.uuid4().hex}"

    def gone() -> None:
        with contextlib.suppress(Exception):  # the session has ended: nothing can be deleted through it any more
            _delete(spark, path)

    atexit.register(gone)
    return path


def drop(spark: SparkSession, path: str) -> None:
    _delete(spark, path)


#: Bits of an estimated size from which on it says nothing any more.
ESTIMATE_BITS = 62


def cut(df: DataFrame) -> DataFrame:
    """Written to the shared checkpoint folder at once, keeping its partitioning; lost executors don't lose it."""
    shared_dir(df.sparkSession)
    return _unestimated(df.checkpoint(eager=True))


def _unestimated(done: DataFrame) -> DataFrame:
    """A cut without an estimate of its size, where that is beyond all bounds.

    A checkpoint keeps the estimate of the plan it cuts, and that of a join is the product of its sides': over the rounds
    of a loop it would grow to a number of gigabytes.
    """
    plan = done._jdf.queryExecution().analyzed()
    if plan.stats().sizeInBytes().bit_length() <= ESTIMATE_BITS:
        return done
    jvm, session, none = done.sparkSession._jvm, done._jdf.sparkSession(), done.sparkSession._jvm.scala.Option.empty()
    bare = jvm.org.apache.spark.sql.execution.LogicalRDD(plan.output(), plan.rdd(), plan.outputPartitioning(), plan.outputOrdering(), plan.isStreaming(), plan.stream(), session, none, none)
    return DataFrame(getattr(jvm, "org.apache.spark.sql.classic.Dataset").ofRows(session, bare), done.sparkSession)


def free(done: DataFrame) -> None:
    """Deletes the files of a cut that nothing will read any more."""
    with contextlib.suppress(Exception):  # not a cut, or one that Spark has deleted
        file = done._jdf.queryExecution().analyzed().rdd().getCheckpointFile()
        if file.isDefined():
            _delete(done.sparkSession, file.get())


def _ranged(df: DataFrame, order: list[str]) -> DataFrame:
    """Rows by ranges of the order, cut: the bounds come from samples that another run of the plan would draw anew."""
    return cut(df.repartitionByRange(*order).withColumn("_part", F.spark_partition_id()))


def numbered(df: DataFrame, order: list[str], name: str = "number") -> DataFrame:
    """`df` with its rows' places in the order, from 0 on."""
    return summed(df.withColumn("_one", F.lit(1)), order, "_one", name).drop("_one")


def summed(df: DataFrame, order: list[str], value: str, name: str) -> DataFrame:
    """`df` with the sum of `value` over the rows before each in the order.

    Rows are added up within ranges and shifted by what lies before: one row for each range meets in one task.
    """
    parts = _ranged(df, order)
    totals = parts.groupBy("_part").agg(F.sum(value).alias("_n"))
    before = Window.orderBy("_part").rowsBetween(Window.unboundedPreceding, -1)
    shifts = totals.select("_part", F.coalesce(F.sum("_n").over(before), F.lit(0)).alias("_before"))
    inside = Window.partitionBy("_part").orderBy(*order).rowsBetween(Window.unboundedPreceding, -1)
    place = F.coalesce(F.sum(value).over(inside), F.lit(0)) + F.col("_before")
    return parts.join(F.broadcast(shifts), "_part").withColumn(name, place.cast("long")).drop("_part", "_before")


def scanned(df: DataFrame) -> dict[str, int]:
    """What the scans of files in a plan that has run gave: rows, files, bytes and folders, from Spark's own counters."""
    out = {"numOutputRows": 0, "numFiles": 0, "filesSize": 0, "numPartitions": 0}

    def walk(node) -> None:
        kind = node.getClass().getSimpleName()
        if kind == "AdaptiveSparkPlanExec":
            return walk(node.executedPlan())
        if kind.endswith("QueryStageExec"):
            return walk(node.plan())
        if kind == "FileSourceScanExec":
            for name in out:
                found = node.metrics().get(name)
                out[name] += found.get().value() if found.isDefined() else 0
        children = node.children()
        for i in range(children.size()):
            walk(children.apply(i))

    walk(df._jdf.queryExecution().executedPlan())
    return out


def exchanged(df: DataFrame, column: str) -> int:
    """Rows that crossed the exchanges by `column` in a plan that has run."""
    total = 0

    def walk(node) -> None:
        nonlocal total
        kind = node.getClass().getSimpleName()
        if kind == "AdaptiveSparkPlanExec":
            return walk(node.executedPlan())
        if kind.endswith("QueryStageExec"):
            return walk(node.plan())
        if kind == "ShuffleExchangeExec" and column in node.outputPartitioning().toString():
            found = node.metrics().get("shuffleRecordsWritten")
            total += found.get().value() if found.isDefined() else 0
        children = node.children()
        for i in range(children.size()):
            walk(children.apply(i))

    walk(df._jdf.queryExecution().executedPlan())
    return total
