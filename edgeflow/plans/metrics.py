"""Measures over the metrics relation (step, pid, mode, edges_scanned, edges_useful, updates, active_in, active_out)."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

WASTED = "round(1 - sum(edges_useful) / sum(edges_scanned), 6)"


def supersteps(m: DataFrame) -> DataFrame:
    """Executions of the main loop, and those that changed something."""
    by = m.groupBy("step").agg(F.sum("active_out").alias("out"))
    return by.agg(F.coalesce(F.max("step"), F.lit(0)).alias("supersteps"), F.count_if("out > 0").alias("productive_supersteps"))


def wasted_share(m: DataFrame, by: tuple[str, ...] = ()) -> DataFrame:
    return m.groupBy(*by).agg(F.sum("edges_scanned").alias("edges_scanned"), F.sum("edges_useful").alias("edges_useful"), F.expr(WASTED).alias("wasted"))


def rolled_up(m: DataFrame) -> DataFrame:
    """By step and partition, by step, and in all."""
    return m.rollup("step", "pid").agg(F.sum("edges_scanned").alias("edges_scanned"), F.sum("edges_useful").alias("edges_useful"))


def cubed(m: DataFrame) -> DataFrame:
    return m.cube("step", "pid").agg(F.sum("edges_scanned").alias("edges_scanned"), F.sum("edges_useful").alias("edges_useful"))


def activity(m: DataFrame) -> DataFrame:
    return m.groupBy("step").agg(F.sum("active_in").alias("active_in"), F.sum("active_out").alias("active_out"))


def utilisation(log: DataFrame, width: str, at: str = "ts", amount: str = "bytes") -> DataFrame:
    """(window_start, total): amounts by tumbling window."""
    return log.groupBy(F.window(F.col(at).cast("timestamp"), width).alias("w")).agg(F.sum(amount).alias("total")).select(F.col("w.start").cast("timestamp_ntz").alias("window_start"), "total")


def relative_error(est: DataFrame, exact: DataFrame, key: str, a: str, b: str) -> DataFrame:
    return est.join(exact, key).select(key, (F.abs(F.col(a) - F.col(b)) / F.greatest(F.lit(1), F.col(b))).alias("relative_error"))


def effective_diameter(depths: DataFrame, share: float = 0.9) -> DataFrame:
    """The depth within which `share` of the reached pairs lie."""
    return depths.where("depth > 0").agg(F.percentile("depth", F.lit(share)).alias("effective_diameter"), F.max("depth").alias("diameter"))


def timings(info: dict) -> dict[str, float]:
    """Seconds of a run, apart: preparing, running without sorting again, and sorting again."""
    sort = info.get("resort_seconds", 0.0) + info.get("index_seconds", 0.0)
    return {"preprocess_s": info.get("preprocess_seconds", 0.0), "run_s": info["run_seconds"] - sort, "resort_s": sort}


def speedups(rows: DataFrame, base: str, by: str = "mode", seconds: str = "seconds", keys: tuple[str, ...] = ("graph",)) -> DataFrame:
    """`rows` with `speedup`: how often each is faster than the row of its keys whose `by` is `base`."""
    of = rows.where(F.col(by) == base).select(*keys, F.col(seconds).alias("_base"))
    return rows.join(of, list(keys)).withColumn("speedup", F.col("_base") / F.col(seconds)).drop("_base")


def access_profile(requests: DataFrame, index: DataFrame, edge_bytes: int = 16, block_bytes: int = 4096) -> DataFrame:
    """keyed_requests, distinct_blocks, useful_edges, bytes_per_useful_edge of a request stream (seq, vid, block): what is
    asked for, what has to be read if each block is read once, and what a useful edge costs in bytes."""
    asked = requests.agg(F.count_distinct("seq").alias("keyed_requests"), F.count_distinct("block").alias("distinct_blocks"))
    useful = requests.select("vid").distinct().join(index.withColumnRenamed("src", "vid"), "vid").agg(F.coalesce(F.sum("degree"), F.lit(0)).alias("useful_edges"))
    one = asked.crossJoin(useful)  # one row times one row
    return one.withColumn("bytes_per_useful_edge", F.round(F.col("distinct_blocks") * block_bytes / F.col("useful_edges"), 6))
