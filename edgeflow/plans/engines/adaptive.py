"""Starts by scanning every partition; a partition whose scans waste too much is sorted and read through an index from then on."""

from __future__ import annotations

import time

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ...schema import Graph
from ..layout import BLOCK_EDGES, empty_blocks
from ..lineage import drop, folder
from ..loop import Counters, RunResult, iterate, with_blocks
from ..partition import write_stream_layout
from ..policy import Policy, SkiRental
from ..program import VertexProgram
from .lookahead import scatter_blocks


def run(
    graph: Graph, program: VertexProgram, *, K: int = 8, how: str = "modulo", policy: Policy | None = None, sticky: bool = True, depth: int = 32, cache_pages: int | None = None, block_edges: int = BLOCK_EDGES,
    max_steps: int | None = None, stop=None, eps: float | None = None, measure: bool = False,
) -> RunResult:
    """Edges lie in a folder for each partition. A superstep reads the folders of the partitions that are scanned, and of
    the others the blocks of active vertices, with the look-ahead of its engine (depth, cache_pages). At its first switch
    a partition's folder alone is read, sorted and written in blocks; then the state knows the blocks of its vertices."""
    policy, spark = policy or SkiRental(), graph.spark
    where = folder(spark, "adaptive")
    began = time.monotonic()
    streamed = write_stream_layout(graph, f"{where}/stream", K, how)
    prepared = time.monotonic() - began
    blocks = empty_blocks(graph, f"{where}/blocks")
    modes: dict[int, str] = {}
    indexed: set[int] = set()
    fresh: list[DataFrame] = []
    history, sorting = [], []

    def scatter(step: int, state: DataFrame, seen: list[Counters]):
        for c in seen:
            modes.setdefault(c.pid, "scan")
        now, by = dict(modes), {c.pid: c for c in seen}
        history.append(now)
        scanned = [p for p, m in now.items() if m == "scan"]
        wanted = [b for c in seen if now[c.pid] == "index" for b in c.blocks]
        parts = []
        if scanned:
            senders = state.where(F.col("active") & F.col("pid").isin(scanned)).drop("pid", "block").hint("shuffle_hash")
            parts.append(program.updates(streamed.where(F.col("pid").isin(scanned)).drop("pid").join(senders, F.col("src") == F.col("vid"))))
        if wanted:
            own = state.where(F.col("pid").isin([p for p, m in now.items() if m == "index"]))
            active = sum(c.active for c in seen if now[c.pid] == "index")
            parts.append(scatter_blocks(blocks, wanted, own, program, active, lanes=depth, cache_blocks=cache_pages))
        if not parts:
            parts.append(program.updates(streamed.where("false").drop("pid").join(state.where("false").drop("pid", "block"), F.col("src") == F.col("vid"))))
        updates = parts[0] if len(parts) == 1 else parts[0].unionByName(parts[1])
        modes.update(policy.decide(seen, now, sticky))
        new = sorted(p for p, m in modes.items() if m == "index" and p not in indexed and by[p].edges)
        if new:  # these folders are read once, and no other
            t = time.monotonic()
            before = blocks.of
            blocks.of = None
            blocks.add(streamed.where(F.col("pid").isin(new)), block_edges)
            fresh.append(blocks.of)
            blocks.of = before
            indexed.update(new)
            sorting.append(time.monotonic() - t)
        return program.combined(updates), now, {c.pid: c.edges if now[c.pid] == "scan" else sum(blocks.sizes[b] for b in c.blocks) for c in seen}

    def adjust(state: DataFrame) -> DataFrame:
        for of in fresh:
            if of is not None:
                state = with_blocks(state, of)
        fresh.clear()
        return state

    try:
        out = iterate(graph, program, scatter, K=K, how=how, max_steps=max_steps, stop=stop, eps=eps, laid=streamed, adjust=adjust, measure=measure)
    finally:
        drop(spark, where)
    out.info |= {"modes": history, "preprocess_seconds": prepared, "index_seconds": sum(sorting), "indexed": sorted(indexed)}
    return out
