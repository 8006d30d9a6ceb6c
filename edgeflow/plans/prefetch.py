"""Look-ahead over a work list: which blocks of the sorted edges will be needed, in windows of bounded depth."""

from __future__ import annotations

from collections.abc import Callable, Iterator
from concurrent.futures import Future, ThreadPoolExecutor

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .lineage import numbered


def enqueue(frontier: DataFrame, order: list[str] | None = None) -> DataFrame:
    """(seq, vid): the FIFO positions of a frontier, by default in order of vid."""
    order = order or ["vid"]
    placed = numbered(frontier.select(*dict.fromkeys([*order, "vid"])), order, "seq")
    return placed.select((F.col("seq") + 1).alias("seq"), "vid")


def request_stream(queue: DataFrame, index: DataFrame, block_bytes: int = 4096, edge_bytes: int = 16) -> DataFrame:
    """(seq, vid, block): the blocks that hold each queued vertex's edges."""
    met = queue.join(index.withColumnRenamed("src", "vid"), "vid")
    first = F.floor(F.col("start") * edge_bytes / block_bytes)
    last = F.floor(((F.col("start") + F.col("degree")) * edge_bytes - 1) / block_bytes)
    return met.select("seq", "vid", F.explode(F.sequence(first, last)).alias("block"))


def windows(requests: DataFrame, depth: int = 32, cache_pages: int | None = None, dedupe: bool = True) -> DataFrame:
    """(window, seq, vid, block): at most `depth` vertices in flight, and no more blocks than the cache has pages.

    With dedupe a block wanted twice in a window is read once, by its first vertex.
    """
    out = requests.withColumn("window", F.floor((F.col("seq") - 1) / depth))
    if dedupe:
        first = Window.partitionBy("window", "block").orderBy("seq")
        out = out.withColumn("_n", F.row_number().over(first)).where("_n = 1").drop("_n")
    if cache_pages is not None:  # split a window whose blocks exceed the cache
        running = F.row_number().over(Window.partitionBy("window").orderBy("seq", "block")) - 1
        out = out.withColumn("part", F.floor(running / cache_pages))
    return out


_pool = ThreadPoolExecutor(2, thread_name_prefix="prefetch")


def prefetch_async(edges: DataFrame) -> tuple[DataFrame, Future]:
    """Starts reading some edges in a job of its own: (edges that will be at hand, future of their number)."""
    wanted = edges.persist()
    return wanted, _pool.submit(wanted.count)


def ahead(read: Callable[[list[int]], DataFrame], blocks: list[int], most: int | None) -> Iterator[tuple[list[int], DataFrame]]:
    """(blocks, edges) of the windows of a work list, at most `most` blocks in each, the next window being read while
    one is worked on. One window is read by whoever works on it, without a job for itself."""
    if most is None or len(blocks) <= most:
        if blocks:
            yield blocks, read(blocks)
        return
    parts = [blocks[i : i + most] for i in range(0, len(blocks), most)]
    coming = prefetch_async(read(parts[0]))
    for i, part in enumerate(parts):
        edges, done = coming
        if i + 1 < len(parts):
            coming = prefetch_async(read(parts[i + 1]))
        done.result()
        try:
            yield part, edges
        finally:
            edges.unpersist()
