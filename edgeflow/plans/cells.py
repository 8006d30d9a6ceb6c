"""Edges as arrays in cells of a grid, for programs that add one number of their sources along all edges.

A cell holds the edges from one group of sources to one group of targets, sorted by target. In a superstep it gets its
sources' numbers, a few rows of bytes, and gives one sum for each of its targets, so no row is made for an edge.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark import StorageLevel
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..schema import Graph
from .program import VertexProgram

#: Edges of a cell, about; a group of sources has so many times the vertices of a group of targets: sums cost more than copies.
CELL_EDGES, WIDER = 4_000_000, 4
#: Sums that a cell gives at once.
BATCH = 100_000


def _group(column: str, groups: int):
    return F.pmod(F.xxhash64(column), F.lit(groups)).cast("int")


def _keys(spark, n: int) -> list[int]:
    """A number for each of n partitions that `repartition(n, ...)` deals there."""
    found, upto = {}, 0
    while len(found) < n:
        ids = spark.range(upto, upto + 16 * n).select("id", F.pmod(F.hash("id"), F.lit(n)).alias("p"))
        for r in ids.groupBy("p").agg(F.min("id").alias("id")).collect():  # n rows
            found.setdefault(r["p"], r["id"])
        upto += 16 * n
    return [found[p] for p in range(n)]


def _coded(parts: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
    """(the distinct numbers in order, the place there of each number)."""
    found = pa.array(np.concatenate(parts)).dictionary_encode()
    held = found.dictionary.to_numpy()
    order = np.argsort(held)
    place = np.empty(len(held), np.int64)
    place[order] = np.arange(len(held))
    return held[order], place[found.indices.to_numpy()]


@dataclass
class Cells:
    """edges: (key, srcs, dsts, at, who, outs) of each cell, in the partition of its key among `tasks`; keys: those of each group of sources."""

    edges: DataFrame
    keys: list[list[int]]
    tasks: int
    graph: Graph

    def ends(self) -> DataFrame:
        """(vid, out): each cell's vertices and the edges that they have there."""

        def run(batches):
            for batch in batches:
                for srcs, dsts, outs in zip(*(batch.column(i).to_pylist() for i in range(3))):
                    vid = np.concatenate((np.frombuffer(srcs, np.int64), np.frombuffer(dsts, np.int64)))
                    out = np.zeros(len(vid), np.int64)
                    out[: len(srcs) // 8] = np.frombuffer(outs, np.int64)
                    for at in range(0, len(vid), BATCH):
                        yield pa.RecordBatch.from_arrays([pa.array(vid[at : at + BATCH]), pa.array(out[at : at + BATCH])], ["vid", "out"])

        found = self.edges.select("srcs", "dsts", "outs").mapInArrow(run, "vid long, out long")
        return found if self.graph.extra is None else found.union(self.graph.extra.select("vid", F.lit(0)))

    def vertices(self) -> DataFrame:
        """Distinct vid."""
        return self.ends().select("vid").distinct()

    def combined(self, state: DataFrame, program: VertexProgram) -> DataFrame:
        """(vid, the update): what `program.combined` makes of the updates along all edges of active vertices."""
        (sent,), (update,) = program.scatter.values(), program.combine
        keys = self.keys
        senders = state.where("active and deg > 0").select(_group("vid", len(keys)).alias("g"), "vid", sent.cast("double").alias("n"))

        def deal(batches):
            held = [(b.column(0).to_numpy(), b.column(1).to_numpy(), b.column(2).fill_null(0.0).to_numpy()) for b in batches if b.num_rows]
            if not held:
                return
            group, vid, number = (np.concatenate(c) for c in zip(*held))
            order = np.lexsort((vid, group))
            at = np.searchsorted(group[order], np.arange(len(keys) + 1))
            for g, own in enumerate(keys):
                some = order[at[g] : at[g + 1]]
                if len(some):
                    vids, numbers = vid[some].tobytes(), number[some].tobytes()
                    for key in own:
                        yield pa.RecordBatch.from_arrays([pa.array([key], pa.int64()), pa.array([vids], pa.binary()), pa.array([numbers], pa.binary())], ["key", "vids", "numbers"])

        def add(cell: pa.Table, got: pa.Table) -> pa.Table:
            out_vid, out_sum = [np.zeros(0, np.int64)], [np.zeros(0)]
            for srcs, dsts, at, who in zip(*(cell.column(n).to_pylist() for n in ("srcs", "dsts", "at", "who"))):
                srcs, dsts = np.frombuffer(srcs, np.int64), np.frombuffer(dsts, np.int64)
                at, who = np.frombuffer(at, np.int64), np.frombuffer(who, np.int32)
                number, here = np.zeros(len(srcs)), np.zeros(len(srcs), bool)
                for vids, numbers in zip(got.column("vids").to_pylist(), got.column("numbers").to_pylist()):
                    vids = np.frombuffer(vids, np.int64)
                    place = np.minimum(np.searchsorted(srcs, vids), len(srcs) - 1)
                    mine = srcs[place] == vids
                    number[place[mine]], here[place[mine]] = np.frombuffer(numbers, np.float64)[mine], True
                sums = np.add.reduceat(number[who], at)
                if not here.all():  # a target without active sources gets no update
                    some = np.logical_or.reduceat(here[who], at)
                    dsts, sums = dsts[some], sums[some]
                out_vid.append(dsts)
                out_sum.append(sums)
            return pa.table({"vid": pa.array(np.concatenate(out_vid)), "s": pa.array(np.concatenate(out_sum))})

        dealt = senders.mapInArrow(deal, "key long, vids binary, numbers binary")
        dealt = dealt.repartition(self.tasks, "key")  # as the cells are, which then stay where they are
        found = self.edges.select("key", "srcs", "dsts", "at", "who").groupBy("key").cogroup(dealt.groupBy("key")).applyInArrow(add, "vid long, s double")
        return found.groupBy("vid").agg(F.sum("s").alias(update))

    def done(self) -> None:
        self.edges.unpersist()


def laid(graph: Graph) -> Cells:
    """The graph's edges, which are read three times, in cells; one of many more than CELL_EDGES is cut into several."""
    spark = graph.spark
    many = max(1, -(-graph.edges.count() // CELL_EDGES))
    rows = max(1, round((many / WIDER) ** 0.5))
    columns = -(-many // rows)
    placed = graph.edges.select("src", "dst", _group("src", rows).alias("_i"), _group("dst", columns).alias("_j"))
    sizes = {(r["_i"], r["_j"]): r["n"] for r in placed.groupBy("_i", "_j").agg(F.count("*").alias("n")).collect()}  # a row for each cell
    parts = {cell: -(-n // (2 * CELL_EDGES)) for cell, n in sorted(sizes.items())}
    keys, of, own = _keys(spark, max(1, sum(parts.values()))), [], [[] for _ in range(rows)]
    for (i, j), n in parts.items():
        mine, keys = keys[:n], keys[n:]
        of.append((i, j, mine))
        own[i] += mine
    cells = spark.createDataFrame(of, "_i int, _j int, _keys array<long>")
    part = F.pmod(F.xxhash64("src", "dst"), F.size("_keys")).cast("int")
    dealt = placed.join(F.broadcast(cells), ["_i", "_j"]).select(F.element_at("_keys", part + 1).alias("key"), "src", "dst")
    n = max(1, sum(parts.values()))

    def pack(batches):
        held = [(b.column(0).to_numpy(), b.column(1).to_numpy(), b.column(2).to_numpy()) for b in batches if b.num_rows]
        if not held:
            return
        key = held[0][0]  # one cell: each key has a partition of its own
        (srcs, who), (dsts, where) = (_coded([h[i] for h in held]) for i in (1, 2))
        outs = np.bincount(who, minlength=len(srcs))
        edges = where << np.int64(32) | who
        edges.sort()
        who, where = (edges & np.int64(0xFFFFFFFF)).astype(np.int32), edges >> np.int64(32)
        at = np.flatnonzero(np.concatenate((np.ones(1, bool), where[1:] != where[:-1])))
        blobs = (srcs, dsts, at.astype(np.int64), who, outs.astype(np.int64))
        yield pa.RecordBatch.from_arrays([pa.array(key[:1]), *(pa.array([b.tobytes()], pa.binary()) for b in blobs)], ["key", "srcs", "dsts", "at", "who", "outs"])

    schema = "key long, srcs binary, dsts binary, at binary, who binary, outs binary"
    edges = dealt.repartition(n, "key").mapInArrow(pack, schema).repartition(n, "key").persist(StorageLevel.MEMORY_AND_DISK)
    edges.count()
    return Cells(edges, own, n, graph)
