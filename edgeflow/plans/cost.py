"""The cost model: media, random bandwidth by outstanding requests, break-even shares, modelled times."""

from __future__ import annotations

import math
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


@dataclass(frozen=True)
class MediumProfile:
    name: str
    read_random: float  # MB/s with one outstanding request
    read_sequential: float
    write_random: float
    write_sequential: float
    block_bytes: int
    read_peak: float  # random, with many requests outstanding
    peak_depth: int


#: Fixed values, in MB/s; the last of each random read is that of 32 outstanding requests where it differs.
MEDIA = {
    "ram": MediumProfile("ram", 567, 2605, 1057, 2248, 64, 567, 1),
    "ssd": MediumProfile("ssd", 22.64, 355, 49.16, 298, 4096, 177, 32),
    "disk": MediumProfile("disk", 0.61, 174, 1.27, 170, 4096, 0.61, 1),
}


def media(spark: SparkSession) -> DataFrame:
    return spark.createDataFrame([(m.name, float(m.read_random), float(m.read_sequential), float(m.write_random), float(m.write_sequential), m.block_bytes) for m in MEDIA.values()], "medium string, read_random double, read_sequential double, write_random double, write_sequential double, block_bytes int")


def random_bandwidth(medium: str, q: int = 1) -> float:
    """MB/s of random reads with q requests outstanding: between the two known points of a medium it grows by a constant factor for each doubling."""
    m = MEDIA[medium]
    if q < 1:
        raise ValueError("at least one request is outstanding")
    if m.peak_depth == 1:
        return m.read_random
    return m.read_random * (m.read_peak / m.read_random) ** (min(math.log2(q), math.log2(m.peak_depth)) / math.log2(m.peak_depth))


def break_even(medium: str, q: int = 1) -> float:
    """The useful share of edges below which random reads of the useful bytes beat a scan of all."""
    return random_bandwidth(medium, q) / MEDIA[medium].read_sequential


def scan_seconds(edges, edge_bytes: int, medium: str):
    return edges * edge_bytes / 1e6 / MEDIA[medium].read_sequential


def index_seconds(blocks, medium: str, q: int):
    return blocks * MEDIA[medium].block_bytes / 1e6 / random_bandwidth(medium, q)


def sort_seconds(edges, edge_bytes: int, medium: str, passes: int = 2):
    m = MEDIA[medium]
    return passes * edges * edge_bytes / 1e6 * (1 / m.read_sequential + 1 / m.write_sequential)


def modelled_seconds(metrics: DataFrame, *, q: int = 32, edge_bytes: int = 16, update_bytes: int = 16) -> DataFrame:
    """(medium, scan_s, index_s, update_s): modelled times of a run's supersteps, a block for each active vertex of index mode."""
    spark = metrics.sparkSession
    sums = metrics.agg(
        F.coalesce(F.sum(F.when(F.col("mode") == "scan", F.col("edges_scanned"))), F.lit(0)).alias("scanned"),
        F.coalesce(F.sum(F.when(F.col("mode") == "index", F.col("active_in"))), F.lit(0)).alias("requests"),
        F.coalesce(F.sum("updates"), F.lit(0)).alias("updates"),
    )
    depth = spark.createDataFrame([(m, float(random_bandwidth(m, q))) for m in MEDIA], "medium string, random_q double")
    rows = media(spark).join(depth, "medium").crossJoin(sums)  # three media times one row
    return rows.select(
        "medium",
        (F.col("scanned") * edge_bytes / 1e6 / F.col("read_sequential")).alias("scan_s"),
        (F.col("requests") * F.col("block_bytes") / 1e6 / F.col("random_q")).alias("index_s"),
        (F.col("updates") * update_bytes / 1e6 * (1 / F.col("read_sequential") + 1 / F.col("write_sequential"))).alias("update_s"),
    )


def pick_medium(size: int, capacities: dict[str, int]) -> str | None:
    """The fastest medium that holds so many bytes."""
    return next((m for m in MEDIA if m in capacities and size <= capacities[m]), None)


def footprint(vertices: int, edges: int, state_bytes: int = 24, index_bytes: int = 8, edge_bytes: int = 8) -> dict[str, float]:
    """Bytes in memory (state and index of every vertex) and on storage (edges)."""
    memory, storage = vertices * (state_bytes + index_bytes), edges * edge_bytes
    return {"memory_bytes": memory, "storage_bytes": storage, "memory_share": memory / max(1, memory + storage)}
