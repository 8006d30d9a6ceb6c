"""Tables written in the cluster's shared folder to cut lineage.

The folder is `spark.checkpoint.dir` (or the checkpoint folder set on the
context). Only where neither is set, as in tests, a local one is chosen.
"""

from __future__ import annotations

import atexit
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


def shared_dir(spark: SparkSession) -> str:
    found = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not found:
        if not spark.sparkContext.master.startswith("local"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        found = "file://" + tempfile.mkdtemp(prefix="edgeflow-")
        spark.sparkContext.setCheckpointDir(found)
    return found.rstrip("/")


def unused(name: str, *frames: DataFrame) -> str:
    """A column name like `name` that none of the frames has, in any case."""
    held = {c.lower() for f in frames for c in f.columns}
    while name.lower() in held:
        name += "_"
    return name


def settle(spark: SparkSession) -> None:
    """Lets every executor collect its garbage and give back the memory that its heap grew to in earlier work.

    A heap never shrinks by young collections alone: after a long row of jobs it is as large as it may be, whatever is
    alive in it, while the Python workers beside it need the memory. A task for each core calls for a full collection.
    """
    cores = spark.sparkContext.defaultParallelism
    spark.range(0, cores, 1, cores).selectExpr("java_method('java.lang.System', 'gc') AS done").write.format("noop").mode("overwrite").save()


class Scratch:
    """Named Parquet tables under one run folder; `drop` frees them early, the end of the process frees the rest."""

    def __init__(self, spark: SparkSession, what: str):
        self.spark, self.root = spark, f"{shared_dir(spark)}/{what}-{uuid.uuid4().hex}"
        atexit.register(self.close)

    def path(self, name: str) -> str:
        return f"{self.root}/{name}"

    def save(self, df: DataFrame, name: str) -> DataFrame:
        df.write.mode("overwrite").parquet(self.path(name))
        return self.spark.read.schema(df.schema).parquet(self.path(name))

    def drop(self, *names: str) -> None:
        for name in names or ("",):
            where = self.spark._jvm.org.apache.hadoop.fs.Path(self.path(name) if name else self.root)
            where.getFileSystem(self.spark._jsc.hadoopConfiguration()).delete(where, True)

    def close(self) -> None:
        try:
            self.drop()
        except Exception:  # the session has ended: nothing can be deleted through it any more
            pass
