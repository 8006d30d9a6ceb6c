"""Operators on graphs: each gives a graph or a relation, lazily."""

from __future__ import annotations

from dataclasses import replace
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..plans.lineage import cut, free, numbered
from ..schema import Graph


def symmetrize(g: Graph) -> Graph:
    return replace(g, edges=g.edges.union(g.edges.select("dst", "src", "weight")))


def reverse(g: Graph) -> Graph:
    return replace(g, edges=g.edges.select(F.col("dst").alias("src"), F.col("src").alias("dst"), "weight"))


def dedupe(g: Graph, how: str = "min") -> Graph:
    """One edge for each (src, dst); its weight is the min, max or sum."""
    return replace(g, edges=g.edges.groupBy("src", "dst").agg(F.expr(f"{how}(weight)").cast("double").alias("weight")))


def drop_loops(g: Graph) -> Graph:
    return replace(g, edges=g.edges.where("src <> dst"))


def where_edges(g: Graph, condition: str | Column) -> Graph:
    return replace(g, edges=g.edges.where(condition))


def induced(g: Graph, vertices: DataFrame) -> Graph:
    """The edges with both ends among `vertices` (vid)."""
    v = vertices.select("vid").distinct()
    kept = g.edges.join(v.withColumnRenamed("vid", "src"), "src", "left_semi").join(v.withColumnRenamed("vid", "dst"), "dst", "left_semi")
    return Graph(kept.select("src", "dst", "weight"), v, g.meta)


#: Vertices of a level that are sent to all tasks at most, and levels whose vertices are kept apart.
BROADCAST_LEVEL, APART = 500_000, 16


def reached(g: Graph, sources: list[int]) -> DataFrame:
    """(vid) of the sources and all that edges lead to from them, level by level; only what is reached is held."""
    level = cut(g.spark.createDataFrame([(v,) for v in sources], "vid long").distinct())
    levels = [level]
    while n := level.count():
        last = F.broadcast(level) if n <= BROADCAST_LEVEL else level
        ends = g.edges.join(last, F.col("src") == F.col("vid"), "left_semi").select(F.col("dst").alias("vid")).distinct()
        level = cut(ends.join(reduce(DataFrame.union, levels), "vid", "left_anti"))
        levels.append(level)
        if len(levels) > APART:
            held, levels = levels, [cut(reduce(DataFrame.union, levels))]
            for old in held[:-1]:
                free(old)
    return reduce(DataFrame.union, levels)


def contract(g: Graph, labels: DataFrame, label: str = "component") -> Graph:
    """Edges between the classes of their ends, parallel ones added up, loops dropped."""
    a, b = labels.select(F.col("vid").alias("src"), F.col(label).alias("a")), labels.select(F.col("vid").alias("dst"), F.col(label).alias("b"))
    moved = g.edges.join(a, "src").join(b, "dst").where("a <> b").select(F.col("a").alias("src"), F.col("b").alias("dst"), "weight")
    return dedupe(Graph(moved, labels.select(F.col(label).alias("vid")).distinct(), g.meta), "sum")


def relabel_dense(g: Graph) -> tuple[Graph, DataFrame]:
    """Vertices numbered from 0 in order of vid, and the map (vid, number)."""
    names = numbered(g.vertices(), ["vid"])
    a, b = names.toDF("src", "a"), names.toDF("dst", "b")
    return Graph(g.edges.join(a, "src").join(b, "dst").select(F.col("a").alias("src"), F.col("b").alias("dst"), "weight"), None, g.meta), names


def degrees(g: Graph) -> DataFrame:
    """vid, outdeg, indeg."""
    ends = g.edges.select(F.col("src").alias("vid"), F.lit(1).alias("o"), F.lit(0).alias("i")).union(g.edges.select("dst", F.lit(0), F.lit(1)))
    ends = ends if g.extra is None else ends.union(g.extra.select("vid", F.lit(0), F.lit(0)))
    return ends.groupBy("vid").agg(F.sum("o").alias("outdeg"), F.sum("i").alias("indeg"))


def sample_edges(g: Graph, percent: int) -> Graph:
    """About percent % of the edges, the same ones in every run: an arithmetic hash of the ends decides."""
    h = F.pmod(F.col("src") * 48271 + F.col("dst") * 69621, F.lit(2147483647))
    return replace(g, edges=g.edges.where(F.pmod(h, F.lit(100)) < percent))


def triplets(g: Graph, state: DataFrame) -> DataFrame:
    """Edges with the states of both ends, as structs."""
    cols = F.struct(*[F.col(c) for c in state.columns])
    return g.edges.join(state.select(F.col("vid").alias("src"), cols.alias("src_state")), "src").join(state.select(F.col("vid").alias("dst"), cols.alias("dst_state")), "dst")


def project_bipartite(g: Graph) -> Graph:
    """Sources that share a target, once for each pair; the weight counts the targets."""
    e = g.edges.select("src", "dst").distinct()
    pairs = e.alias("a").join(e.alias("b"), "dst").where("a.src < b.src").groupBy(F.col("a.src").alias("src"), F.col("b.src").alias("dst"))
    return Graph(pairs.agg(F.count("*").cast("double").alias("weight")), None, g.meta)


def union(g: Graph, h: Graph) -> Graph:
    return Graph(g.edges.unionByName(h.edges), None, {})


def difference(g: Graph, h: Graph) -> Graph:
    """Distinct (src, dst) of g that h hasn't."""
    return Graph.of(g.edges.select("src", "dst").distinct().join(h.edges.select("src", "dst"), ["src", "dst"], "left_anti"))


def intersect(g: Graph, h: Graph) -> Graph:
    return Graph.of(g.edges.select("src", "dst").intersect(h.edges.select("src", "dst")))
