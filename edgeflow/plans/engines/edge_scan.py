"""All edges are streamed in every superstep, unsorted; vertex state is the side that is looked up."""

from __future__ import annotations

import time
import uuid
from dataclasses import dataclass

from pyspark import StorageLevel
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ...schema import Graph
from ..cells import Cells
from ..loop import Counters, RunResult, iterate
from ..partition import choose_partitions, write_bucketed
from ..program import VertexProgram
from .lookahead import BROADCAST_FRONTIER

LEVELS = {"memory": StorageLevel.MEMORY_ONLY, "memory_and_disk": StorageLevel.MEMORY_AND_DISK, "disk": StorageLevel.DISK_ONLY}
#: Edges that a task streams, about; a partition of more has several tasks, and so has a source of more.
TASK_EDGES = 4_000_000


@dataclass
class Laid:
    """Edges where they stay. `share`: edges of a source that lie together at most, if such were dealt further (else None)."""

    edges: DataFrame
    share: int | None = None
    table: str | None = None

    def done(self) -> None:
        if self.table:
            self.edges.sparkSession.sql(f"DROP TABLE IF EXISTS {self.table}")
        else:
            self.edges.unpersist()


def tasks_for(edges: int, K: int) -> int:
    """Whole tasks for each of K partitions, none with many more than TASK_EDGES edges on average."""
    return K * max(1, -(-edges // (K * TASK_EDGES)))


def laid_out(graph: Graph, K: int, storage: str = "memory_and_disk", edges: int | None = None) -> Laid:
    """Edges dealt by source once and kept so: no superstep moves or sorts them.

    A source with more edges than a task streams is dealt over several tasks by its targets (`salt`), and meets a copy
    of its state in each. 'source' leaves edges as they are: no preprocessing at all. 'parquet' is a table bucketed by
    source, read anew in every superstep.
    """
    if storage == "source":
        return Laid(graph.edges)
    total = graph.edges.count() if edges is None else edges
    n = tasks_for(total, K)
    if storage == "parquet":
        name = f"edgeflow_{uuid.uuid4().hex}"
        return Laid(write_bucketed(graph, name, n), table=name)
    if total <= TASK_EDGES:
        return Laid(graph.edges.repartition(n, "src").persist(LEVELS[storage]))
    hubs = graph.edges.groupBy("src").agg(F.count("*").alias("_n")).where(F.col("_n") > TASK_EDGES)  # at most total / TASK_EDGES of them
    dealt = graph.edges.join(F.broadcast(hubs), "src", "left").withColumn("salt", F.when(F.col("_n").isNull(), 0).otherwise(F.pmod(F.xxhash64("dst"), F.ceil(F.col("_n") / TASK_EDGES))).cast("int"))
    return Laid(dealt.drop("_n").repartition(n, "src", "salt").persist(LEVELS[storage]), TASK_EDGES)


def scan(laid: Laid, state: DataFrame, program: VertexProgram, active: int | None = None) -> DataFrame:
    """Updates of all edges whose source is active. The hint builds the hash table on the state and streams the edges."""
    senders = state.where("active").drop("block")
    if laid.share is not None:
        copies = F.when(F.col("deg") > laid.share, F.ceil(F.col("deg") / laid.share)).otherwise(1).cast("int")
        senders = senders.withColumn("_salt", F.explode(F.sequence(F.lit(0), copies - 1))).hint("shuffle_hash")
        return program.updates(laid.edges.join(senders, (F.col("src") == F.col("vid")) & (F.col("salt") == F.col("_salt"))))
    hint = F.broadcast if active is not None and active <= BROADCAST_FRONTIER else (lambda s: s.hint("shuffle_hash"))
    return program.updates(laid.edges.join(hint(senders), F.col("src") == F.col("vid")))


def uncombined(program: VertexProgram, updates: DataFrame) -> DataFrame:
    """The combined updates without partial aggregation: each update crosses to its target's partition by itself."""
    moved = updates.repartition("dst")
    return program.combined(moved)


def in_cells(graph: Graph, program: VertexProgram, cells: Cells, K: int, **options) -> RunResult:
    def scatter(step: int, state: DataFrame, seen: list[Counters]):
        return cells.combined(state, program), {c.pid: "scan" for c in seen}, {c.pid: c.edges for c in seen}

    return iterate(graph, program, scatter, K=K, ends=cells.ends(), **options)


def run(
    graph: Graph, program: VertexProgram, *, K: int | None = None, how: str = "modulo", max_steps: int | None = None, storage: str = "memory_and_disk", combine: str = "partial", state_budget: int = 2 << 30,
    stop=None, eps: float | None = None, measure: bool = False, cells: Cells | None = None,
) -> RunResult:
    """K: streaming partitions (default: as few as keep a partition's state in the budget, 8 at least). combine: partial or none.

    storage: memory, memory_and_disk, disk, parquet, or source (see `laid_out`). `cells`: the graph's edges, laid out as arrays
    before, for a program that adds; they are left to the caller.
    """
    if cells is not None:
        if not program.adds:
            raise ValueError(f"{program.name} does more than add what sources send")
        return in_cells(graph, program, cells, K or max(8, choose_partitions(cells.vertices().count(), program.state_bytes, state_budget)), how=how, max_steps=max_steps, stop=stop, eps=eps)
    if K is None:
        K = max(8, choose_partitions(graph.vertices().count(), program.state_bytes, state_budget))
    began = time.monotonic()
    laid = laid_out(graph, K, storage)
    if storage != "source":
        laid.edges.count()  # so that laying out isn't counted as running
    prepared = 0.0 if storage == "source" else time.monotonic() - began

    def scatter(step: int, state: DataFrame, seen: list[Counters]):
        updates = scan(laid, state, program, sum(c.active for c in seen) if storage == "source" else None)
        combined = program.combined(updates) if combine == "partial" else uncombined(program, updates)
        return combined, {c.pid: "scan" for c in seen}, {c.pid: c.edges for c in seen}

    try:
        out = iterate(graph, program, scatter, K=K, how=how, max_steps=max_steps, stop=stop, eps=eps, laid=laid.edges, measure=measure)
    finally:
        laid.done()
    out.info |= {"preprocess_seconds": prepared, "tasks": None if storage == "source" else tasks_for(out.info["edges"], K)}
    return out
