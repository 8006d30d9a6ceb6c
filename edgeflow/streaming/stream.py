"""Edges from event streams: windows, sessions, chains per user, interval joins, and components kept up to date."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..plans.lineage import cut, drop, folder
from ..plans.programs import wcc
from ..schema import Graph


def edge_stream(spark: SparkSession, path: str, files_per_trigger: int = 1) -> DataFrame:
    """`events` replayed from its files, with a zoned event time."""
    schema = spark.read.parquet(path).schema
    pattern = path if path.rstrip("/").endswith("*") else path
    stream = spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_trigger)
    folder, _, name = pattern.rpartition("/")
    return stream.option("pathGlobFilter", name).parquet(folder).withColumn("ts", F.col("ts").cast("timestamp"))


def collect(stream: DataFrame, mode: str = "append", checkpoint: str | None = None) -> DataFrame:
    """Runs the stream over all that is there, into Parquet files in the shared folder, and returns these.

    append: all rows; complete or update: those of the last batch. A stream that is started again with its `checkpoint`
    goes on where it stopped and returns what it has written since it began.
    """
    spark = stream.sparkSession
    base = checkpoint or folder(spark, "stream")
    writer = stream.writeStream.outputMode(mode).trigger(availableNow=True).option("checkpointLocation", f"{base}/progress")
    if mode == "append":
        writer.format("parquet").option("path", f"{base}/rows").start().awaitTermination()
        return spark.read.schema(stream.schema).parquet(f"{base}/rows")
    writer.foreachBatch(lambda df, number: df.write.mode("overwrite").parquet(f"{base}/rows/batch={number}")).start().awaitTermination()
    last = _batches(spark, f"{base}/rows")
    return spark.createDataFrame([], stream.schema) if not last else spark.read.schema(stream.schema).parquet(f"{base}/rows/batch={last[-1]}")


def _batches(spark: SparkSession, path: str) -> list[int]:
    """Numbers of the batches that are written whole."""
    jvm = spark._jvm.org.apache.hadoop.fs
    where = jvm.Path(path)
    store = where.getFileSystem(spark._jsc.hadoopConfiguration())
    if not store.exists(where):
        return []
    found = [x.getPath() for x in store.listStatus(where)]
    return sorted(int(f.getName().split("=")[1]) for f in found if f.getName().startswith("batch=") and store.exists(jvm.Path(f, "_SUCCESS")))


def windowed_degrees(events: DataFrame, width: str = "1 day", delay: str = "1 hour") -> DataFrame:
    """window_start, event_type, degree: users' events by type as edges, counted by tumbling window; windows close `delay` after their end."""
    counted = events.withWatermark("ts", delay).groupBy(F.window("ts", width).alias("w"), "event_type").agg(F.count("*").alias("degree"))
    return counted.select(F.col("w.start").cast("timestamp_ntz").alias("window_start"), "event_type", "degree")


def sessions(events: DataFrame, gap: str = "2 hours", delay: str = "1 hour") -> DataFrame:
    """user_id, session_start, events: runs of a user's events with less than `gap` between them."""
    counted = events.withWatermark("ts", delay).groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count("*").alias("events"))
    return counted.select("user_id", F.col("w.start").cast("timestamp_ntz").alias("session_start"), "events")


def _chain(key: tuple, parts: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
    rows = pd.concat(list(parts)).sort_values(["ts", "event_id"])
    ids = rows["event_id"].to_numpy()
    before = list(state.get)[0] if state.exists else None
    state.update((int(ids[-1]),))
    src = ([] if before is None else [before]) + list(ids[:-1])
    yield pd.DataFrame({"src": src, "dst": ids[len(ids) - len(src) :]}, dtype="int64")


def chain_edges(events: DataFrame) -> DataFrame:
    """src, dst: each event and the user's next one. Events of a user have to arrive in order between triggers; within one they are sorted."""
    return events.groupBy("user_id").applyInPandasWithState(_chain, "src long, dst long", "last long", "append", "NoTimeout")


def interval_edges(events: DataFrame, first: str, second: str, within: str = "1 hour", delay: str = "1 hour") -> DataFrame:
    """src, dst: events of type `first` and those of type `second` by the same user at most `within` later."""
    a = events.where(F.col("event_type") == first).select(F.col("event_id").alias("src"), F.col("user_id").alias("u"), F.col("ts").alias("at")).withWatermark("at", delay)
    b = events.where(F.col("event_type") == second).select(F.col("event_id").alias("dst"), F.col("user_id").alias("v"), F.col("ts").alias("then")).withWatermark("then", delay)
    return a.join(b, F.expr(f"u = v and then >= at and then <= at + interval {within}")).select("src", "dst")


def late_split(events: DataFrame, last_seen, delay_seconds: int) -> tuple[DataFrame, DataFrame]:
    """(in time, late): by an explicit cut behind the newest event time seen before."""
    edge = F.lit(last_seen).cast("timestamp") - F.expr(f"interval {delay_seconds} seconds")
    return events.where(F.col("ts") >= edge), events.where(F.col("ts") < edge)


def merge_batch(labels: DataFrame | None, edges: DataFrame) -> DataFrame:
    """Component labels (vid, component) after some more edges, in any order: the batch is contracted to classes, joined there, and relabelled."""
    from ..operators.graphs import symmetrize
    from ..plans.engines import edge_scan

    spark = edges.sparkSession
    ends = edges.select(F.col("src").alias("vid")).union(edges.select("dst")).distinct()
    known = ends.withColumn("component", F.col("vid")) if labels is None else ends.join(labels, "vid", "left").select("vid", F.coalesce("component", "vid").alias("component"))
    known = cut(known)
    a, b = known.toDF("src", "a"), known.toDF("dst", "b")
    moved = edges.join(a, "src").join(b, "dst").where("a <> b").select(F.col("a").alias("src"), F.col("b").alias("dst")).distinct()
    classes = edge_scan.run(symmetrize(Graph.of(moved)), wcc()).state.toDF("component", "to")
    every = known if labels is None else labels.union(known.join(labels.select("vid"), "vid", "left_anti"))
    return cut(every.join(classes, "component", "left").select("vid", F.coalesce("to", "component").alias("component")))


def incremental_wcc(stream: DataFrame, edges_of: Callable[[DataFrame], DataFrame], checkpoint: str | None = None) -> DataFrame:
    """Labels after the stream's batches, each merged once by its number.

    Every batch's labels are written below the checkpoint folder, so a stream that is started again goes on from them;
    those of two batches ago are deleted.
    """
    spark = stream.sparkSession
    base = checkpoint or folder(spark, "incremental")

    def labels(number: int) -> DataFrame:
        return spark.read.schema("vid long, component long").parquet(f"{base}/labels/batch={number}")

    def batch(df: DataFrame, number: int) -> None:
        done = _batches(spark, f"{base}/labels")
        if number in done:
            return
        merge_batch(labels(done[-1]) if done else None, edges_of(df)).write.mode("overwrite").parquet(f"{base}/labels/batch={number}")
        for old in done[:-1]:
            drop(spark, f"{base}/labels/batch={old}")

    stream.writeStream.foreachBatch(batch).option("checkpointLocation", f"{base}/progress").trigger(availableNow=True).start().awaitTermination()
    done = _batches(spark, f"{base}/labels")
    return labels(done[-1]) if done else spark.createDataFrame([], "vid long, component long")
