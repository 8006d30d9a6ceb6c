"""Streaming partitions: equal numbers of vertices, edges with their source, updates with their target."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..schema import KIND_SPAN, Graph
from .lineage import numbered


def pid_of(vid, K: int, how: str = "modulo"):
    if how == "modulo":
        return F.pmod(F.floor(vid / KIND_SPAN), F.lit(K)).cast("int")
    if how == "hash":
        return F.pmod(F.xxhash64(vid), F.lit(K)).cast("int")
    raise ValueError(f"unknown assignment {how}")


def assign(vertices: DataFrame, K: int, how: str = "modulo") -> DataFrame:
    """(vid, pid). `range` gives partitions of sizes that differ by one at most, numbered in order of vid."""
    if how != "range":
        return vertices.select("vid", pid_of(F.col("vid"), K, how).alias("pid"))
    placed = numbered(vertices.select("vid"), ["vid"])
    total = max(1, placed.count())
    return placed.select("vid", F.floor(F.col("number") * K / total).cast("int").alias("pid"))


def choose_partitions(n: int, state_bytes: int, budget_bytes: int) -> int:
    """The fewest partitions whose vertex state fits the budget."""
    return max(1, -(-n * state_bytes // budget_bytes))


def balance(vertices: DataFrame, K: int, how: str = "modulo") -> DataFrame:
    return assign(vertices, K, how).groupBy("pid").agg(F.count("*").alias("vertices"))


def partition_edges(graph: Graph, K: int, how: str = "modulo") -> DataFrame:
    return graph.edges.groupBy(pid_of(F.col("src"), K, how).alias("pid")).agg(F.count("*").alias("edges"))


def write_stream_layout(graph: Graph, path: str, K: int, how: str = "modulo", task_edges: int = 4_000_000) -> DataFrame:
    """Edges in folders by their source's partition, in any order: one exchange, no sort of edges within partitions.

    A partition of more than `task_edges` edges is dealt over several tasks and files.
    """
    edges = graph.edges.withColumn("pid", pid_of(F.col("src"), K, how))
    parts = max(1, -(-graph.edges.count() // (K * task_edges)))
    dealt = edges.repartition(K * parts, "pid", F.pmod(F.xxhash64("src", "dst"), F.lit(parts))) if parts > 1 else edges.repartition(K, "pid")
    dealt.write.mode("overwrite").partitionBy("pid").parquet(path)
    return graph.spark.read.schema(edges.schema).parquet(path)


def write_bucketed(graph: Graph, name: str, K: int) -> DataFrame:
    """A table bucketed by source: scatter joins with state bucketed alike need no exchange of edges."""
    graph.edges.write.mode("overwrite").bucketBy(K, "src").saveAsTable(name)
    return graph.spark.table(name)
