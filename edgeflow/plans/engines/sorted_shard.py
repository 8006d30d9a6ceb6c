"""The out-of-core baseline: shards by target interval, sorted by source; every gather sorts a shard again by target."""

from __future__ import annotations

import time

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ...schema import Graph
from ..layout import interval_of, intervals, write_shards
from ..lineage import cut, drop, exchanged, folder, free, scanned
from ..loop import Counters, RunResult, iterate
from ..program import VertexProgram


#: Edges that a task sorts, about: a shard of more has several tasks. Its updates are dealt to them by target, in DEALT times as many lots.
TASK_EDGES, DEALT = 2_000_000, 16


def choose_shards(edges: int, edge_bytes: int, budget: int) -> int:
    """The fewest shards whose edges, with an update on each, fit the budget."""
    return max(1, -(-edges * edge_bytes // budget))


def run(graph: Graph, program: VertexProgram, *, K: int = 8, P: int | None = None, how: str = "modulo", edge_budget: int = 1 << 30, max_steps: int | None = None, measure: bool = False, stop=None, eps: float | None = None) -> RunResult:
    """A superstep visits each interval in turn: its vertices' out-edges lie in a range of every shard, so P times P
    ranges are read. Their updates are sorted again by shard and target before they are absorbed.

    info: open_ranges (shards that a superstep's scans opened, each counted by each scan), resort_rows and resort_seconds, taken from Spark's
    counters or by the clock; `measure` also gives rows_read.
    """
    spark, began = graph.spark, time.monotonic()
    where = folder(spark, "shards")
    total = graph.edges.count()
    cuts = intervals(graph, P or max(2, choose_shards(total, 32, edge_budget)))
    parts = max(1, -(-total // (len(cuts) * TASK_EDGES)))
    shards = write_shards(graph, where, cuts, tasks=parts)
    prepared, sorts, rows, opened, read, stored = time.monotonic() - began, [], [], [], [], []

    def scatter(step: int, state: DataFrame, seen: list[Counters]):
        senders, updates = state.where("active"), None
        for lo, hi in cuts:  # P reads of a range in each of P shards
            window = shards.where(F.col("src").between(lo, hi)).drop("shard")
            own = program.updates(window.join(senders.where(F.col("vid").between(lo, hi)).hint("shuffle_hash"), F.col("src") == F.col("vid")))
            updates = own if updates is None else updates.unionByName(own)
        t = time.monotonic()
        again = updates.withColumn("shard", interval_of(F.col("dst"), cuts)).repartition(len(cuts) * parts, "shard", F.pmod(F.xxhash64("dst"), F.lit(DEALT * parts if parts > 1 else 1))).sortWithinPartitions("shard", "dst")
        kept = cut(again)
        sorts.append(time.monotonic() - t)
        for old in stored:
            free(old)
        stored[:] = [kept]
        found = scanned(again)
        opened.append(found["numPartitions"])
        read.append(found["numOutputRows"])
        rows.append(exchanged(again, "shard"))
        return program.combined(kept.drop("shard")), {c.pid: "scan" for c in seen}, {c.pid: c.edges for c in seen}

    try:
        out = iterate(graph, program, scatter, K=K, how=how, max_steps=max_steps, stop=stop, eps=eps, laid=shards)
    finally:
        drop(spark, where)
    out.info |= {"preprocess_seconds": prepared, "resort_seconds": sum(sorts), "P": len(cuts), "open_ranges": max(opened, default=0), "resort_rows": sum(rows), "rows_read": read}
    return out
