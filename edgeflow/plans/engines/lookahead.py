"""Sorted and indexed edges on storage, vertex state in memory; only edges of active vertices are read, and what
will be read next is known from the work list."""

from __future__ import annotations

import time
import warnings

import numpy as np
import pyarrow as pa
from pyspark import StorageLevel
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ...schema import Graph
from ..layout import BLOCK_EDGES, Blocks, edge_index, write_blocks
from ..lineage import cut, drop, folder
from ..loop import Counters, RunResult, iterate
from ..prefetch import ahead, enqueue, request_stream, windows
from ..program import VertexProgram

#: Active vertices that are sent to all tasks at most; more are met by a shuffled join.
BROADCAST_FRONTIER = 500_000
#: Windows of a work list that have jobs of their own, at most.
WINDOW_JOBS = 16


def advise(medium: str) -> str | None:
    """What speaks against this engine on a medium."""
    return {"disk": "random reads of a magnetic disk don't gain from outstanding requests; scan instead", "ram": "nothing has to be fetched ahead to memory; preprocessing may not pay"}.get(medium)


def met(edges: DataFrame, state: DataFrame, active: int) -> DataFrame:
    """Edges with the states of their active sources."""
    frontier = state.where("active")
    if active <= BROADCAST_FRONTIER:
        frontier = F.broadcast(frontier)
    return edges.join(frontier.drop("pid", "block"), F.col("src") == F.col("vid"))


def scatter_blocks(blocks: Blocks, wanted: list[int], state: DataFrame, program: VertexProgram, active: int, *, lanes: int | None, cache_blocks: int | None) -> DataFrame:
    """Updates of the edges in some blocks, which alone are read, by `lanes` readers at most, each of which has one request
    outstanding. Work lists of more blocks than the cache has room for are read window by window, the next one ahead.
    Where there would be more than WINDOW_JOBS windows, their jobs would cost more than their edges: then the whole list is
    one job of no more readers than the cache has blocks, each of which streams its share in order, a batch at a time."""
    many = cache_blocks is not None and len(wanted) > WINDOW_JOBS * cache_blocks
    readers = lanes if not many else cache_blocks if lanes is None else min(lanes, cache_blocks)

    def read(part: list[int]) -> DataFrame:
        found = blocks.read(part).select("src", "dst", "weight")
        return found if readers is None else found.coalesce(readers)

    if many or cache_blocks is None or len(wanted) <= cache_blocks:
        return program.updates(met(read(wanted), state, active))
    out = None
    for _, edges in ahead(read, wanted, cache_blocks):
        updates = cut(program.updates(met(edges, state, active)))
        out = updates if out is None else out.unionByName(updates)
    return out


def run(
    graph: Graph, program: VertexProgram, *, K: int = 8, how: str = "modulo", depth: int = 32, cache_pages: int | None = None, fold: str = "superstep", threads: int = 1, edges: str = "storage", prefetch: bool = False,
    medium: str = "ssd", block_edges: int = BLOCK_EDGES, max_steps: int | None = None, stop=None, eps: float | None = None, measure: bool = False,
) -> RunResult:
    """Reads the blocks of active vertices and no others, in order of the work list.

    depth: blocks that are read at once. depth 1 is the baseline with one request outstanding, threads n with depth 1
    the one with n requesters, edges 'memory' the one that holds all edges in memory and reads none. cache_pages: blocks
    that are held at most; longer work lists come in windows, of which the next is read ahead in a job of its own.
    With `prefetch` the stream of 4096-byte requests of every superstep is made and its windows counted (info["requests"]).
    fold 'local' lets updates take effect at once within a partition (monotone label programs only).
    """
    if said := advise(medium):
        warnings.warn(said, stacklevel=2)
    if fold == "local":
        return run_local(graph, K=K, how=how)
    began, spark = time.monotonic(), graph.spark
    where = folder(spark, "lookahead")
    if edges == "memory":
        laid, blocks = graph.edges.repartition(K, "src").persist(StorageLevel.MEMORY_ONLY), None
        laid.count()
    else:
        laid, blocks = None, write_blocks(graph, where, K, how, block_edges=block_edges)
    index = cut(edge_index(graph, K, how)) if prefetch else None
    prepared, requests, asked = time.monotonic() - began, [], []
    lanes = threads if depth == 1 else depth

    def scatter(step: int, state: DataFrame, seen: list[Counters]):
        if index is not None:
            stream = windows(request_stream(enqueue(state.where("active and deg > 0")), index), max(depth, threads), cache_pages)
            n = stream.agg(F.count("*").alias("blocks"), F.count_distinct("window").alias("windows")).first()
            requests.append((step, n["blocks"], n["windows"]))
        active = sum(c.active for c in seen)
        if laid is not None:
            return program.combined(program.updates(met(laid, state, active))), {c.pid: "memory" for c in seen}, {c.pid: c.edges for c in seen}
        wanted = [b for c in seen for b in c.blocks]
        asked.append((step, len(wanted), len(wanted) if cache_pages is None else min(cache_pages, len(wanted))))
        updates = scatter_blocks(blocks, wanted, state, program, active, lanes=lanes, cache_blocks=cache_pages)
        return program.combined(updates), {c.pid: "index" for c in seen}, {c.pid: sum(blocks.sizes[b] for b in c.blocks) for c in seen}

    try:
        out = iterate(graph, program, scatter, K=K, how=how, max_steps=max_steps, stop=stop, eps=eps, laid=laid if blocks is None else blocks.all(), blocks=None if blocks is None else blocks.of, measure=measure)
    finally:
        if laid is not None:
            laid.unpersist()
        drop(spark, where)
    out.info |= {"preprocess_seconds": prepared, "requests": requests, "depth": depth, "threads": threads, "blocks_read": asked, "blocks": 0 if blocks is None else len(blocks.sizes)}
    return out


def _fixpoint(state: DataFrame, edges: DataFrame) -> DataFrame:
    """Labels after each partition has run its own edges to the end, by NumPy over the partition's rows."""

    def local(left, right):
        v, e = left.combine_chunks(), right.combine_chunks()
        vid, label = v.column("vid").to_numpy(), v.column("component").to_numpy().copy()
        order = np.argsort(vid)
        s, d = (order[np.searchsorted(vid[order], e.column(c).to_numpy())] for c in ("src", "dst")) if e.num_rows else (np.zeros(0, int), np.zeros(0, int))
        while True:
            before = label.copy()
            np.minimum.at(label, d, label[s])
            label = np.minimum(label, label)
            if (label == before).all():
                break
        return pa.table({"vid": v.column("vid"), "pid": v.column("pid"), "component": label})

    return state.groupBy("pid").cogroup(edges.groupBy("pid")).applyInArrow(local, "vid long, pid int, component long")


def run_local(graph: Graph, *, K: int = 8, how: str = "modulo", max_rounds: int | None = None) -> RunResult:
    """Smallest labels with immediate visibility inside partitions: local fixpoints, then one exchange over the crossing edges."""
    from ..partition import assign

    began = time.monotonic()
    v = cut(assign(graph.vertices(), K, how))
    a, b = v.toDF("src", "pa"), v.toDF("dst", "pb")
    placed = cut(graph.edges.select("src", "dst").join(a, "src").join(b, "dst"))
    inner = placed.where("pa = pb").select("src", "dst", F.col("pa").alias("pid"))
    crossing = placed.where("pa <> pb").select("src", "dst")
    state, rounds = v.withColumn("component", F.col("vid")), 0
    while True:
        if rounds == max_rounds:
            raise RuntimeError(f"components are not final after {rounds} rounds")
        rounds += 1
        state = cut(_fixpoint(state, inner))
        sent = crossing.join(state.select(F.col("vid").alias("src"), "component"), "src").groupBy(F.col("dst").alias("vid")).agg(F.min("component").alias("u"))
        new = cut(state.join(sent, "vid", "left").select("vid", "pid", F.least("component", "u").alias("component"), (F.coalesce(F.col("u"), F.col("component")) < F.col("component")).alias("active")))
        state = new.select("vid", "pid", "component")
        if new.where("active").isEmpty():
            break
    metrics = graph.spark.createDataFrame([], "step int, pid int, mode string, edges_scanned long, edges_useful long, updates long, active_in long, active_out long")
    return RunResult(state.select("vid", "component"), metrics, {"supersteps": rounds, "run_seconds": time.monotonic() - began})
