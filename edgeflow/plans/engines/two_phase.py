"""The reference semantics: updates are put on out-edges of active vertices, then fetched again through the in-edges of the vertices listed."""

from __future__ import annotations

import time

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ...schema import Graph
from ..layout import BLOCK_EDGES, write_blocks
from ..lineage import cut, drop, folder, free
from ..loop import Counters, RunResult, iterate, with_blocks
from ..program import VertexProgram
from .lookahead import met


def run(graph: Graph, program: VertexProgram, *, K: int = 8, how: str = "modulo", block_edges: int = BLOCK_EDGES, max_steps: int | None = None, stop=None, eps: float | None = None, measure: bool = False) -> RunResult:
    """Both accesses are keyed: the blocks by source that hold active vertices' edges, then those by target that hold the
    listed vertices' edges. edges_scanned counts the first, info["gather_rows"] the second, by superstep."""
    spark, began = graph.spark, time.monotonic()
    where = folder(spark, "two-phase")
    out_edges = write_blocks(graph, f"{where}/out", K, how, block_edges=block_edges)
    in_edges = write_blocks(graph, f"{where}/in", K, how, key="dst", block_edges=block_edges)
    prepared, fetched, stored = time.monotonic() - began, [], []

    def scatter(step: int, state: DataFrame, seen: list[Counters]):
        found = met(out_edges.read([b for c in seen for b in c.blocks]).select("src", "dst", "weight"), state, sum(c.active for c in seen))
        payload = found.select("src", "dst", *[c.alias(n) for n, c in program.scatter.items()])
        kept = cut(payload if program.keep_update is None else payload.where(program.keep_update))
        for old in stored:
            free(old)
        stored[:] = [kept]
        listed = kept.select(F.col("dst").alias("vid")).distinct()
        wanted = [r["block"] for r in with_blocks(listed, in_edges.of).select("block").distinct().orderBy("block").collect()]  # a number for each block
        fetched.append((step, sum(in_edges.sizes[b] for b in wanted)))
        # each update lies once for each of parallel edges, so their ends are taken once
        incoming = in_edges.read(wanted).select("src", "dst").join(listed.withColumnRenamed("vid", "dst"), "dst", "left_semi").distinct()
        updates = incoming.join(kept, ["src", "dst"]).drop("src")
        return program.combined(updates), {c.pid: "index" for c in seen}, {c.pid: sum(out_edges.sizes[b] for b in c.blocks) for c in seen}

    try:
        out = iterate(graph, program, scatter, K=K, how=how, max_steps=max_steps, stop=stop, eps=eps, laid=out_edges.all(), blocks=out_edges.of, measure=measure)
    finally:
        drop(spark, where)
    out.info |= {"preprocess_seconds": prepared, "gather_rows": fetched}
    return out
