"""Components in few rounds: hooking to the smallest neighbour, pointer jumping and contraction."""

from __future__ import annotations

import time

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..schema import METRICS, Graph
from .lineage import cut, free
from .loop import RunResult


#: Roots that are sent to all tasks at most, and tasks that a class is dealt over beyond.
BROADCAST_ROOTS, SALTS = 1_000_000, 64


def _settled(roots: DataFrame) -> DataFrame:
    """(component, root) with each pointer followed to where none leads on: they fall strictly, and double their length in every pass."""
    held = cut(roots.withColumn("led", F.lit(True)))
    while not held.where("led").isEmpty():
        tops = held.select("component", "root")
        far = tops.join(tops.toDF("root", "far"), "root", "left")
        new = cut(far.select("component", F.coalesce("far", "root").alias("root"), F.col("far").isNotNull().alias("led")))
        free(held)
        held = new
    return held


def _moved(df: DataFrame, column: str, tops: DataFrame, few: bool) -> DataFrame:
    """`df` with the labels of a column replaced by their roots. A giant class is dealt over SALTS tasks, and its root's row copied to each."""
    roots = tops.select(F.col("component").alias(column), F.col("root").alias("_root"))
    if few:
        met = df.join(F.broadcast(roots), column, "left")
    else:
        salted = roots.withColumn("_s", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))))
        met = df.withColumn("_s", F.pmod(F.xxhash64(*df.columns), F.lit(SALTS)).cast("int")).join(salted, [column, "_s"], "left")
    return met.select(*[F.coalesce("_root", c).alias(c) if c == column else F.col(c) for c in df.columns])


def wcc_jump(graph: Graph, max_rounds: int | None = None) -> RunResult:
    """Same result as the program wcc. Each round hooks every class to its smallest neighbour class, follows these pointers
    to their ends, and keeps the edges between the classes that are left."""
    began, spark = time.monotonic(), graph.spark
    edges = cut(graph.edges.where("src <> dst").select("src", "dst").distinct())
    state = cut(graph.vertices().select("vid", F.col("vid").alias("component")))
    rounds = 0
    while True:
        if rounds == max_rounds:
            raise RuntimeError(f"components are not final after {rounds} rounds")
        rounds += 1
        # a class takes the smallest label next to it; classes that met none need no row
        tops = _settled(edges.groupBy(F.col("dst").alias("component")).agg(F.min("src").alias("root")).where("root < component"))
        n = tops.count()
        if not n:
            free(tops)
            free(edges)
            break
        few, old, crossed = n <= BROADCAST_ROOTS, state, edges
        state = cut(_moved(state, "component", tops, few))
        edges = cut(_moved(_moved(edges, "src", tops, few), "dst", tops, few).where("src <> dst").distinct())
        for done in (tops, old, crossed):
            free(done)
    return RunResult(state, spark.createDataFrame([], METRICS), {"supersteps": rounds, "run_seconds": time.monotonic() - began})
