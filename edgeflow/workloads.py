"""The experiment workloads: each returns one row for each configuration it ran."""

from __future__ import annotations

import time
from collections.abc import Iterable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .operators.graphs import symmetrize
from .plans import cost, engines, metrics, programs
from .plans.engines import edge_scan, lookahead, sorted_shard
from .plans.layout import edge_index
from .plans.lineage import drop, folder, scanned
from .plans.policy import AlwaysIndex, AlwaysScan, Fixed, Media, SkiRental, hindsight, replay
from .plans.prefetch import enqueue, request_stream, windows
from .schema import Graph
from .sources import synth, tables


def _graphs(spark: SparkSession, sf_dir: str, names: Iterable[str]) -> dict[str, Graph]:
    made = {"uniform": lambda: synth.uniform(spark, 1024, 16384), "scale_free": lambda: synth.scale_free(spark, 12), "scale_free_small": lambda: synth.scale_free(spark, 10), "grid": lambda: synth.grid(spark, 16), "path": lambda: synth.path(spark, 64), "star": lambda: synth.star(spark, 500)}
    return {n: symmetrize(made[n]() if n in made else tables.from_tables(spark, sf_dir, n)) for n in names}


def media_speed(spark: SparkSession, sf_dir: str, keys: int = 64) -> DataFrame:
    """Rows a second of a full column scan against keyed reads of small ranges of a layout sorted by key with small row
    groups; `read` has the rows that the scans really gave."""
    where = folder(spark, "media")
    lines = spark.read.parquet(f"{sf_dir}/lineitem.parquet").select("l_orderkey", "l_partkey")
    lines.repartitionByRange(8, "l_orderkey").sortWithinPartitions("l_orderkey").write.option("parquet.block.size", 1 << 14).option("parquet.page.row.count.limit", 500).parquet(where)
    laid = spark.read.parquet(where)
    top = laid.agg(F.max("l_orderkey"), F.count("*")).first()
    rows = []
    any_key = F.lit(False)
    for i in range(keys):
        at = int(i * top[0] / keys)
        any_key = any_key | F.col("l_orderkey").between(at, at + 3)
    for access, df in (("scan", laid), ("keyed", laid.where(any_key))):
        t = time.monotonic()
        whole = df.agg(F.count("*").alias("n"), F.sum("l_partkey"))
        n = whole.collect()[0]["n"]
        took = time.monotonic() - t
        rows.append((access, n, scanned(whole)["numOutputRows"], took, n / took))
    drop(spark, where)
    return spark.createDataFrame(rows, "access string, rows long, read long, seconds double, rows_s double")


def footprint_split(spark: SparkSession, sf_dir: str, graphs: Iterable[str] = ("order_part", "uniform", "scale_free")) -> DataFrame:
    rows = []
    for name, g in _graphs(spark, sf_dir, graphs).items():
        v, e = g.vertices().count(), g.edges.count()
        rows.append((name, v, e, *map(float, cost.footprint(v, e).values())))
    return spark.createDataFrame(rows, "graph string, v long, e long, memory_bytes double, storage_bytes double, memory_share double")


def depth_sweep(spark: SparkSession, sf_dir: str, depths: tuple[int, ...] = (1, 2, 4, 8, 16, 32, 64), graph: str = "order_part") -> DataFrame:
    """Modelled seconds, windows and distinct blocks of the first superstep's requests at each depth."""
    g = _graphs(spark, sf_dir, [graph])[graph]
    asked = request_stream(enqueue(g.vertices()), edge_index(g, 8)).persist()
    rows = []
    for q in depths:
        n = windows(asked, q).agg(F.count("*"), F.count_distinct("window")).first()
        rows.append((q, n[0], n[1], float(cost.index_seconds(n[0], "ssd", q))))
    asked.unpersist()
    return spark.createDataFrame(rows, "depth int, blocks long, windows long, modelled_s double")


def wcc_access_modes(spark: SparkSession, sf_dir: str, graphs: Iterable[str] = ("order_part", "uniform", "scale_free_small", "scale_free"), block_edges: int = 4096) -> DataFrame:
    """WCC with one reader, eight readers, look-ahead of 32 blocks, and in memory: wall seconds and speed-up over one
    reader, blocks read, and modelled seconds on the solid-state medium with as many requests outstanding."""
    rows = []
    for name, g in _graphs(spark, sf_dir, graphs).items():
        for mode, options, q, medium in (("base", {"depth": 1}, 1, "ssd"), ("threads8", {"depth": 1, "threads": 8}, 8, "ssd"), ("lookahead", {"depth": 32}, 32, "ssd"), ("memory", {"edges": "memory"}, 1, "ram")):
            out = lookahead.run(g, programs.wcc(), prefetch=True, block_edges=block_edges, **options)
            asked = sum(b for _, b, _ in out.info["requests"])
            rows.append((name, mode, out.info["supersteps"], out.info["run_seconds"], out.info["preprocess_seconds"], sum(n for _, n, _ in out.info["blocks_read"]), float(cost.index_seconds(asked, medium, q))))
    found = spark.createDataFrame(rows, "graph string, mode string, supersteps int, seconds double, preprocess_s double, blocks long, modelled_s double")
    modelled = metrics.speedups(found, "base", seconds="modelled_s").withColumnRenamed("speedup", "modelled_speedup")
    return metrics.speedups(modelled, "base")


def preprocess_cost(spark: SparkSession, sf_dir: str, graphs: Iterable[str] = ("order_part",)) -> DataFrame:
    """Seconds of sorting and indexing the edges."""
    rows = []
    for name in graphs:
        g = tables.from_tables(spark, sf_dir, name)
        n = g.edges.count()
        t = time.monotonic()
        g.edges.repartitionByRange(8, "src").sortWithinPartitions("src", "dst").write.format("noop").mode("overwrite").save()
        edge_index(g, 8).write.format("noop").mode("overwrite").save()
        took = time.monotonic() - t
        rows.append((name, n, took, took / max(1, n)))
    return spark.createDataFrame(rows, "graph string, edges long, seconds double, seconds_per_edge double")


def medium_growth(spark: SparkSession, sf_dir: str, scales: tuple[int, ...] = (8, 10, 12), capacities: dict[str, int] | None = None) -> DataFrame:
    """The medium chosen as the graph outgrows the faster ones, and modelled seconds of WCC there."""
    capacities = capacities or {"ram": 1 << 17, "ssd": 1 << 20, "disk": 1 << 40}
    rows = []
    for s in scales:
        out = edge_scan.run(symmetrize(synth.scale_free(spark, s)), programs.wcc())
        size = 2 * (16 << s) * 16
        medium = cost.pick_medium(size, capacities)
        rows.append((s, size, medium, float(cost.scan_seconds(out.info["supersteps"] * out.info["edges"], 16, medium)), out.info["run_seconds"]))
    return spark.createDataFrame(rows, "scale int, bytes long, medium string, modelled_s double, seconds double")


def _against_shards(spark: SparkSession, name: str, g: Graph, program) -> list[tuple]:
    """Partitions, seconds apart, and rows sorted again, of what ran: edge scans with and without laying edges out, and shards."""
    rows = []
    for engine, out in (("edge_scan", edge_scan.run(g, program)), ("edge_scan, edges as they are", edge_scan.run(g, program, storage="source")), ("sorted_shard", sorted_shard.run(g, program, P=8))):
        t = metrics.timings(out.info)
        rows.append((name, engine, int(out.info.get("P", out.info["K"])), t["preprocess_s"], t["run_s"], t["resort_s"], out.info.get("resort_rows", 0), out.info.get("open_ranges", 0)))
    return rows


SHARDS = "graph string, engine string, partitions int, preprocess_s double, run_s double, resort_s double, resort_rows long, open_ranges long"


def pagerank_vs_shards(spark: SparkSession, sf_dir: str, rounds: int = 5, graphs: Iterable[str] = ("order_part", "scale_free")) -> DataFrame:
    rows = []
    for name, g in _graphs(spark, sf_dir, graphs).items():
        rows += _against_shards(spark, name, g, programs.pagerank(rounds, g.vertices().count()))
    return spark.createDataFrame(rows, SHARDS)


def wcc_vs_shards(spark: SparkSession, sf_dir: str, scale: int = 12) -> DataFrame:
    return spark.createDataFrame(_against_shards(spark, f"scale_free_{scale}", symmetrize(synth.scale_free(spark, scale)), programs.wcc()), SHARDS)


def wcc_vs_sort(spark: SparkSession, sf_dir: str, scales: tuple[int, ...] = (8, 10, 12)) -> DataFrame:
    """Seconds of sorting the edge list against those of WCC on it. Run it on one core to compare single threads."""
    rows = []
    for s in scales:
        g = synth.scale_free(spark, s)
        t = time.monotonic()
        g.edges.orderBy("src", "dst").write.format("noop").mode("overwrite").save()
        sort = time.monotonic() - t
        wcc = edge_scan.run(symmetrize(g), programs.wcc()).info["run_seconds"]
        rows.append((s, sort, wcc, wcc / sort))
    return spark.createDataFrame(rows, "scale int, sort_s double, wcc_s double, ratio double")


def io_snapshot(spark: SparkSession, sf_dir: str, bucket: str = "10 seconds", edge_bytes: int = 16, graph: str = "order_part") -> DataFrame:
    """Bytes of edges that scans of storage gave in each time bucket of a PageRank run, by engine: rows from Spark's counters."""
    g = _graphs(spark, sf_dir, [graph])[graph]
    rows = []
    for engine, options in (("edge_scan", {"storage": "parquet", "measure": True}), ("sorted_shard", {"P": 8})):
        out, at = engines.run(g, programs.pagerank(5, g.vertices().count()), engine, **options), 0.0
        for s, n in zip(out.info["step_seconds"], out.info["rows_read"]):
            rows.append((engine, at, n * edge_bytes))
            at += s
    log = spark.createDataFrame(rows, "engine string, at double, bytes long").withColumn("ts", F.timestamp_seconds("at"))
    return log.groupBy("engine", F.window("ts", bucket)["start"].alias("window_start")).agg(F.sum("bytes").alias("bytes"))


#: The graphs of the given tables and the synthetic ones.
GRAPHS = ("order_part", "part_supplier", "customer_order", "thin", "user_events", "user_type_events", "turns", "geography", "co_purchase", "shared_lines", "links", "hosts", "uniform", "scale_free", "grid", "path", "star")


def graph_spread(spark: SparkSession, sf_dir: str, graphs: Iterable[str] = GRAPHS) -> DataFrame:
    """Supersteps and wasted share of WCC by full scans over the run to quiescence."""
    rows = []
    for name, g in _graphs(spark, sf_dir, graphs).items():
        out = edge_scan.run(g, programs.wcc())
        w = metrics.wasted_share(out.metrics).first()
        rows.append((name, out.info["supersteps"], w["edges_scanned"], w["edges_useful"], float(w["wasted"])))
    return spark.createDataFrame(rows, "graph string, supersteps int, edges_scanned long, edges_useful long, wasted double")


def high_diameter(spark: SparkSession, sf_dir: str) -> DataFrame:
    return graph_spread(spark, sf_dir, ("thin", "user_events", "user_type_events", "grid"))


def adaptive_regret(spark: SparkSession, sf_dir: str, graphs: Iterable[str] = ("order_part", "part_supplier", "thin", "user_type_events", "grid"), sort_cost: float = 4.0, index_cost: float = 2.0) -> DataFrame:
    """Edge reads of each policy on one trace for each graph, and the best cost in hindsight."""
    rows = []
    for name, g in _graphs(spark, sf_dir, graphs).items():
        m = edge_scan.run(g, programs.wcc(), K=8).metrics
        trace = [(r["step"], r["pid"], r["edges_scanned"], r["edges_useful"]) for r in m.collect()]  # steps times K rows
        best = sum(c for _, c in hindsight(trace, sort_cost, index_cost).values())
        for label, policy in (("always_scan", AlwaysScan()), ("always_index", AlwaysIndex()), ("fixed_501", Fixed(0.501)), ("fixed_782", Fixed(0.782)), ("media_ssd", Media("ssd", unit="edge")), ("media_disk", Media("disk")), ("ski_rental", SkiRental(sort_cost, index_cost))):
            out = replay(trace, policy)
            rows.append((name, label, out["reads"], len(out["switched"]), min(out["switched"].values(), default=None), best))
    return spark.createDataFrame(rows, "graph string, policy string, edge_reads long, switched int, first_switch int, hindsight_cost double")


def growth_diameter(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .queries import QUERIES

    return QUERIES["growth_diameter_whole"](spark, sf_dir)


def bfs_horizon(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .queries import QUERIES

    return QUERIES["bfs_horizon"](spark, sf_dir)


def ablations(spark: SparkSession, sf_dir: str) -> DataFrame:
    """WCC on the thin graph over partition counts, combiner, sticky switching and fold."""
    g = _graphs(spark, sf_dir, ["thin"])["thin"]
    rows = []
    for label, engine, options in (
        *((f"K={k}", "edge_scan", {"K": k}) for k in (1, 4, 16)), ("no combiner", "edge_scan", {"combine": "none"}), ("sticky", "adaptive", {"policy": Fixed(0.5)}),
        ("revisable", "adaptive", {"policy": Fixed(0.5), "sticky": False}), ("fold superstep", "lookahead", {}), ("fold local", "lookahead", {"fold": "local"}),
        *((f"blocks of {b}", "lookahead", {"block_edges": b}) for b in (256, 4096)), ("window of 2 blocks", "lookahead", {"block_edges": 4096, "cache_pages": 2}), ("edges as they are", "edge_scan", {"storage": "source"}),
    ):
        out = engines.run(g, programs.wcc(), engine, **options)
        reads = out.metrics.agg(F.sum("edges_scanned")).first()[0]
        rows.append((label, engine, out.info["supersteps"], reads, out.info["run_seconds"]))
    return spark.createDataFrame(rows, "option string, engine string, supersteps int, edge_reads long, seconds double")


WORKLOADS = {f.__name__: f for f in (media_speed, footprint_split, depth_sweep, wcc_access_modes, preprocess_cost, medium_growth, pagerank_vs_shards, wcc_vs_shards, wcc_vs_sort, io_snapshot, graph_spread, high_diameter, adaptive_regret, growth_diameter, bfs_horizon, ablations)}
