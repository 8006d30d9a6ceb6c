"""Sorted and indexed edges: offsets and extents of each source, blocks that are read by themselves, packed rows, shards by target."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..schema import Graph
from .lineage import cut, summed
from .partition import pid_of

#: Edges of a block on average: what one keyed read gets. And bytes of a row group in sorted files.
BLOCK_EDGES, ROW_GROUP = 1 << 20, 1 << 20
#: Blocks of a partition are numbered from its number times this on.
BLOCK_SPAN = 1 << 32
#: Blocks that have a folder each, at most. More small ones share folders of about FOLDER_EDGES edges, and reads of many
#: runs of blocks name about RUNS of them, with the gaps between; of twice as many and a join the JVM no longer compiles the test of a row.
LONE_BLOCKS, FOLDER_EDGES, RUNS = 256, 1 << 20, 16


def runs_of(blocks: list[int], most: int = RUNS) -> list[tuple[int, int]]:
    """Intervals, first and last included, that hold all blocks: `most` at most, parted at the widest gaps."""
    at = sorted(blocks)
    gaps = sorted((i for i in range(1, len(at)) if at[i] > at[i - 1] + 1), key=lambda i: at[i - 1] - at[i])[: most - 1]
    starts = [0, *sorted(gaps)]
    return [(at[i], at[j - 1]) for i, j in zip(starts, [*starts[1:], len(at)])] if at else []


def edge_index(graph: Graph, K: int, how: str = "modulo") -> DataFrame:
    """(src, pid, start, degree): the extent of each source in the edges sorted by (pid, src, dst)."""
    deg = graph.edges.groupBy("src").agg(F.count("*").alias("degree")).withColumn("pid", pid_of(F.col("src"), K, how))
    return summed(deg, ["pid", "src"], "degree", "start").select("src", "pid", "start", "degree")


def build_csr(graph: Graph, path: str, K: int, row_group_bytes: int = ROW_GROUP, how: str = "modulo") -> tuple[DataFrame, DataFrame]:
    """(sorted edges, index): written by ranges of (pid, src) with small row groups, so that min and max of src prune."""
    edges = graph.edges.withColumn("pid", pid_of(F.col("src"), K, how))
    laid = edges.repartitionByRange(K, "pid", "src").sortWithinPartitions("pid", "src", "dst")
    laid.write.mode("overwrite").option("parquet.block.size", row_group_bytes).partitionBy("pid").parquet(f"{path}/edges")
    edge_index(graph, K, how).write.mode("overwrite").parquet(f"{path}/index")
    return graph.spark.read.schema(edges.schema).parquet(f"{path}/edges"), graph.spark.read.parquet(f"{path}/index")


@dataclass
class Blocks:
    """Edges on storage, sorted by `key` (src or dst) in blocks of consecutive keys, in folders below that of their partition.

    Reads name the blocks they want, and no folder without one is opened. `of` is (vid, block) for every key; `sizes` has
    the edges of each block, one number a block on the driver. A folder has one block, unless there are so many small ones
    that their folders would cost more than their edges: then consecutive blocks share one, sorted, and the files' own
    minima and maxima leave out what lies between the wanted ones (`span`: blocks of a folder, by partition).
    """

    path: str
    key: str
    schema: object
    spark: object
    sizes: dict[int, int] = field(default_factory=dict)
    of: DataFrame | None = None
    span: dict[int, int] = field(default_factory=dict)

    def read(self, blocks: list[int]) -> DataFrame:
        """The edges of some blocks, by their folders; in shared folders also edges of blocks between them may be among what is given."""
        found = self.spark.read.schema(self.schema).parquet(self.path)
        if not blocks:
            return found.where("false")
        folders = sorted({b - b % BLOCK_SPAN % self.span[b // BLOCK_SPAN] for b in blocks})
        found = found.where(F.col("blocks").isin(folders))
        if len(folders) < len(set(blocks)) or any(self.span[f // BLOCK_SPAN] > 1 for f in folders):
            wanted = [F.col("block").between(lo, hi) for lo, hi in runs_of(blocks)]
            while len(wanted) > 1:  # a flat tree
                wanted = [a | b for a, b in zip(wanted[::2], wanted[1::2])] + wanted[len(wanted) & ~1 :]
            found = found.where(wanted[0])
        return found

    def all(self) -> DataFrame | None:
        """All edges that have been added; None where none have."""
        return self.spark.read.schema(self.schema).parquet(self.path) if self.sizes else None

    def add(self, edges: DataFrame, block_edges: int = BLOCK_EDGES, row_group_bytes: int = ROW_GROUP) -> Blocks:
        """Sorts edges (with pid) of partitions that are not there yet and writes them; what is there stays as it is.

        A key with more edges than a block has is a block of its own, written by several tasks.
        """
        deg = edges.groupBy("pid", F.col(self.key).alias("vid")).agg(F.count("*").alias("degree"))
        index = summed(deg, ["pid", "vid"], "degree", "start")
        firsts = index.groupBy("pid").agg(F.min("start").alias("first"))
        index = index.join(F.broadcast(firsts), "pid")  # a row for each partition
        block = F.col("pid") * F.lit(BLOCK_SPAN) + F.floor((F.col("start") - F.col("first")) / block_edges)
        index = cut(index.select("vid", "pid", "degree", block.cast("long").alias("block")))
        sizes = {r["block"]: r["n"] for r in index.groupBy("block").agg(F.sum("degree").alias("n")).collect()}  # a row for each block
        if not sizes:
            return self
        span = 1 if len(self.sizes) + len(sizes) <= LONE_BLOCKS else max(1, FOLDER_EDGES // block_edges)
        self.span |= {b // BLOCK_SPAN: span for b in sizes}
        own = edges.join(index.select(F.col("vid").alias(self.key), "block", "degree"), self.key)
        own = own.withColumn("part", F.pmod(F.xxhash64("src", "dst"), F.ceil(F.col("degree") / (span * block_edges))).cast("int"))
        own = own.withColumn("blocks", F.col("block") - F.pmod(F.pmod(F.col("block"), F.lit(BLOCK_SPAN)), F.lit(span)))
        folders = len({b - b % BLOCK_SPAN % span for b in sizes})
        tasks = max(1, min(folders, 4 * self.spark.sparkContext.defaultParallelism) if sum(sizes.values()) < 1 << 26 else folders)
        laid = own.repartition(tasks, "blocks", "part").sortWithinPartitions("blocks", "block", self.key).select("src", "dst", "weight", "pid", "block", "blocks")
        laid.write.mode("append").option("parquet.block.size", row_group_bytes).partitionBy("pid", "blocks").parquet(self.path)
        of = index.select("vid", "block")
        self.sizes |= sizes
        self.of = of if self.of is None else self.of.unionByName(of)
        return self


def empty_blocks(graph: Graph, path: str, key: str = "src") -> Blocks:
    return Blocks(path, key, graph.edges.limit(0).selectExpr("src", "dst", "weight", "cast(0 as bigint) as block", "cast(0 as int) as pid", "cast(0 as bigint) as blocks").schema, graph.spark)


def write_blocks(graph: Graph, path: str, K: int, how: str = "modulo", *, key: str = "src", block_edges: int = BLOCK_EDGES) -> Blocks:
    """All edges in blocks; the partition is that of the key."""
    return empty_blocks(graph, path, key).add(graph.edges.withColumn("pid", pid_of(F.col(key), K, how)), block_edges)


def pack_adjacency(graph: Graph, max_degree: int = 100_000) -> DataFrame:
    """(src, part, degree, nbrs): one row for each source, hubs split into rows of about max_degree by a hash of the target."""
    hubs = graph.edges.groupBy("src").agg(F.count("*").alias("n"))
    split = graph.edges.join(hubs, "src").withColumn("part", F.pmod(F.xxhash64("dst"), F.ceil(F.col("n") / max_degree)).cast("int"))
    return split.groupBy("src", "part").agg(F.count("*").alias("degree"), F.array_sort(F.collect_list(F.struct("dst", "weight"))).alias("nbrs"))


def index_partition(stream: DataFrame, path: str, pid: int, row_group_bytes: int = ROW_GROUP) -> DataFrame:
    """Sorts and writes the edges of one partition of a streaming layout; no other partition is read."""
    own = stream.where(F.col("pid") == pid)
    own.drop("pid").repartitionByRange("src").sortWithinPartitions("src", "dst").write.mode("overwrite").option("parquet.block.size", row_group_bytes).parquet(f"{path}/pid={pid}")
    return own.sparkSession.read.schema(own.drop("pid").schema).parquet(f"{path}/pid={pid}").withColumn("pid", F.lit(pid))


def shard_of(dst, P: int):
    """Shards by a hash of targets, for sizes alone; `write_shards` deals intervals."""
    return pid_of(dst, P)


def intervals(graph: Graph, P: int) -> list[tuple[int, int]]:
    """P intervals of vertex ids, first and last included, with about equal numbers of edges by target; fewer where few targets have most."""
    at = graph.edges.agg(F.percentile_approx("dst", [i / P for i in range(1, P)] or [0.5], 10_000)).first()[0] or []
    bounds = sorted(set(at[: P - 1]))
    lows, highs = [-(2**63), *(b + 1 for b in bounds)], [*bounds, 2**63 - 1]
    return [(lo, hi) for lo, hi in zip(lows, highs) if lo <= hi]


def interval_of(vid, cuts: list[tuple[int, int]]):
    out = F.lit(len(cuts) - 1)
    for i, (_, hi) in reversed(list(enumerate(cuts[:-1]))):
        out = F.when(vid <= hi, i).otherwise(out)
    return out


def write_shards(graph: Graph, path: str, cuts: list[tuple[int, int]], row_group_bytes: int = ROW_GROUP, tasks: int = 1) -> DataFrame:
    """Edges split by their target's interval, a folder each, and sorted by source within, in small row groups.

    A shard has `tasks` tasks or so; each file is sorted and has an interval of sources."""
    edges = graph.edges.withColumn("shard", interval_of(F.col("dst"), cuts))
    dealt = edges.repartition(len(cuts), "shard") if tasks == 1 else edges.repartitionByRange(len(cuts) * tasks, "shard", "src")
    laid = dealt.sortWithinPartitions("shard", "src")
    laid.write.mode("overwrite").option("parquet.block.size", row_group_bytes).partitionBy("shard").parquet(path)
    return graph.spark.read.schema(edges.schema).parquet(path)
