"""A graph as SQL: temporary views and bounded neighbourhoods by recursive queries."""

from __future__ import annotations

from pyspark.sql import DataFrame

from .schema import Graph


def register(graph: Graph, prefix: str = "") -> None:
    """Views edges(src, dst, weight) and vertices(vid)."""
    graph.edges.createOrReplaceTempView(f"{prefix}edges")
    graph.vertices().createOrReplaceTempView(f"{prefix}vertices")


def khop_sql(source: int, k: int, edges: str = "edges") -> str:
    """SQL for (vid, hop) within k hops. The recursion keeps all walks, so it suits small k."""
    return f"""WITH RECURSIVE walk(vid, hop) MAX RECURSION LEVEL {k + 2} AS (
      SELECT CAST({source} AS BIGINT), 0
      UNION ALL
      SELECT e.dst, w.hop + 1 FROM walk w JOIN {edges} e ON e.src = w.vid WHERE w.hop < {k})
    SELECT vid, min(hop) AS hop FROM walk GROUP BY vid"""


def khop(graph: Graph, source: int, k: int) -> DataFrame:
    register(graph)
    return graph.spark.sql(khop_sql(source, k))
