"""The superstep loop and its lineage cuts."""

from __future__ import annotations

import time
from collections.abc import Callable
from dataclasses import dataclass, field, replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..schema import METRICS, Graph
from .lineage import cut, free, scanned
from .partition import assign, pid_of
from .program import VertexProgram


@dataclass
class RunResult:
    """state: vid and the program's columns; metrics: one row for each superstep and partition; info: times, counts, choices."""

    state: DataFrame
    metrics: DataFrame
    info: dict = field(default_factory=dict)


@dataclass
class Counters:
    """Of one superstep and partition, before it runs. blocks: those that hold edges of active vertices, where edges lie in blocks."""

    pid: int
    active: int
    useful: int
    edges: int
    blocks: list[int] = field(default_factory=list)


def initial_state(graph: Graph, program: VertexProgram, K: int, how: str, ends: DataFrame | None = None) -> DataFrame:
    """Vertices and their out-degrees come from one pass over the ends of edges, or from (vid, out) where those are added up already."""
    if ends is None:
        ends = graph.edges.select(F.col("src").alias("vid"), F.lit(1).alias("out")).union(graph.edges.select("dst", F.lit(0)))
        ends = ends if graph.extra is None else ends.union(graph.extra.select("vid", F.lit(0)))
    v = ends.groupBy("vid").agg(F.sum("out").alias("deg"))
    v = v.join(assign(v, K, how), "vid") if how == "range" else v.withColumn("pid", pid_of(F.col("vid"), K, how))
    v = v.select("vid", "pid", "deg")
    if any("own_sketch" in str(c) for c in program.init.values()):
        own = v.groupBy("vid").agg(F.hll_sketch_agg("vid").alias("own_sketch"))
        v = v.join(own, "vid")
    state = v.select("vid", "pid", "deg", *[c.alias(n) for n, c in program.init.items()]).withColumn("active", F.coalesce(program.active, F.lit(False)))
    return state.repartition(K, "vid")


def with_blocks(state: DataFrame, of: DataFrame) -> DataFrame:
    """The state with the block of each vertex that `of` (vid, block) has; what has one already keeps it."""
    held = state if "block" in state.columns else state.withColumn("block", F.lit(None).cast("long"))
    new = held.join(of.withColumnRenamed("block", "_block"), "vid", "left")
    return new.withColumn("block", F.coalesce("block", "_block")).drop("_block")


def iterate(
    graph: Graph, program: VertexProgram, scatter: Callable[[int, DataFrame, list[Counters]], tuple[DataFrame, dict[int, str], dict[int, int]]], *, K: int, how: str = "modulo", max_steps: int | None = None,
    stop: Callable[[list[tuple]], bool] | None = None, eps: float | None = None, laid: DataFrame | None = None, ends: DataFrame | None = None, blocks: DataFrame | None = None, adjust: Callable[[DataFrame], DataFrame] | None = None, measure: bool = False,
) -> RunResult:
    """Supersteps until no vertex is active (or the program's rounds are done, or the caller's max_steps, or `stop` says so).

    info["finished"]: whether the run was not cut short by the caller's max_steps or `stop`.

    `scatter(step, state, counters)` gives the combined updates, each partition's mode and the edges it reads.
    Useful edges are the out-edges of active vertices, known from the state without touching edges.
    `eps` stops a program that has a `delta` once that has fallen below. `laid` has the graph's edges where an
    engine has put them, so that they aren't derived from their source again, and `ends` vertices with the out-edges of theirs that
    lie in one place, all vertices among them. `blocks` (vid, block) says in which block a
    vertex's edges lie, and `adjust` may add to it between supersteps. With `measure`, info["rows_read"] has the rows
    that each superstep's scans of files really gave. A superstep's state is deleted once the next one is written.
    """
    most, began = min((n for n in (max_steps, program.max_steps) if n is not None), default=None), time.monotonic()
    first = initial_state(graph if laid is None else replace(graph, edges=laid), program, K, how, ends)
    state = cut(first if blocks is None else with_blocks(first, blocks))
    edges_of = {r["pid"]: r["e"] for r in state.groupBy("pid").agg(F.sum("deg").alias("e")).collect()}  # K rows
    rows, seconds, step, changed, read = [], [], 0, [None], []

    def counters(state: DataFrame) -> list[Counters]:
        sums = [F.count_if("active").alias("a"), F.coalesce(F.sum(F.when(F.col("active"), F.col("deg"))), F.lit(0)).alias("u")]
        if "block" in state.columns:
            sums.append(F.array_sort(F.collect_set(F.when(F.col("active") & (F.col("deg") > 0), F.col("block")))).alias("b"))
        if "delta" in state.columns:
            sums.append(F.sum("delta").alias("d"))
        got = state.groupBy("pid").agg(*sums).collect()  # K rows, with a number for each block
        changed[0] = sum(r["d"] or 0 for r in got) if "delta" in state.columns else None
        return sorted((Counters(r["pid"], r["a"], r["u"], edges_of[r["pid"]], list(r["b"]) if "block" in state.columns else []) for r in got), key=lambda c: c.pid)

    now = counters(state)
    while (most is None or step < most) and any(c.active for c in now):
        step, t = step + 1, time.monotonic()
        combined, modes, reads = scatter(step, state, now)
        merged = program.merged(state, combined)
        merged = merged if adjust is None else adjust(merged)
        old, state = state, cut(merged)
        if measure:
            read.append(scanned(merged)["numOutputRows"])
        after = counters(state)
        free(old)
        for c, d in zip(now, after):
            rows.append((step, c.pid, modes[c.pid], reads[c.pid], c.useful, c.useful, c.active, d.active))
        seconds.append(time.monotonic() - t)
        now = after
        if stop and stop(rows) or eps is not None and changed[0] is not None and changed[0] < eps:
            break
    spark = graph.spark
    finished = step == program.max_steps or not any(c.active for c in now) or eps is not None and changed[0] is not None and changed[0] < eps
    info = {"supersteps": step, "finished": finished, "K": K, "edges": sum(edges_of.values()), "step_seconds": seconds, "run_seconds": time.monotonic() - began, "rows_read": read}
    return RunResult(program.result(state), spark.createDataFrame(rows, METRICS), info)
