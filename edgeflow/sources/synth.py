"""Deterministic synthetic graphs, made in parallel from row numbers: those of a range, or (id) the keys of a given table."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..schema import KIND_SPAN, Graph

#: Fixed values of the generator's hash: modulus, multipliers and shift.
PRIME, FIRST, STRIDE, SECOND, SHIFT, THIRD = 2147483647, 48271, 1013904223, 69621, 12345, 39373


def scramble(x: Column, seed: int) -> Column:
    p = F.lit(PRIME).cast("long")
    h = ((x.cast("long") % p) * FIRST + F.lit(seed * STRIDE).cast("long")) % p
    h = (h.bitwiseXOR(F.shiftright(h, 13)) * SECOND + SHIFT) % p
    return (h.bitwiseXOR(F.shiftright(h, 11)) * THIRD + seed) % p


def _graph(df, src: Column, dst: Column, **meta) -> Graph:
    return Graph.of(df.select((src * KIND_SPAN).alias("src"), (dst * KIND_SPAN).alias("dst"), F.lit(1.0).alias("weight")), **meta)


def uniform(spark: SparkSession, n: int, m: int) -> Graph:
    return uniform_over(spark.range(m), n)


def uniform_over(rows: DataFrame, n: int) -> Graph:
    """An edge for each row, between two of n vertices."""
    i = F.col("id")
    return _graph(rows, scramble(i, 1) % n, scramble(i, 2) % n, name="uniform")


def scale_free(spark: SparkSession, scale: int, factor: int = 16, shares: tuple[int, int, int, int] = (57, 19, 19, 5)) -> Graph:
    """2^scale vertices and factor times as many edges; each level of bits picks a quadrant by its share."""
    return scale_free_over(spark.range(factor << scale), scale, shares)


def scale_free_over(rows: DataFrame, scale: int, shares: tuple[int, int, int, int] = (57, 19, 19, 5)) -> Graph:
    """An edge for each row, between two of 2^scale vertices."""
    a, b, c, _ = shares
    # each hash in steps of their own columns, so that no expression holds another one twice
    p, seeds, made = PRIME, {f"h{i}": i + 11 for i in range(scale)}, rows
    made = made.select("id", *[(((F.col("id") % p) * FIRST + F.lit(s * STRIDE).cast("long")) % p).alias(h) for h, s in seeds.items()])
    made = made.select("id", *[((F.col(h).bitwiseXOR(F.shiftright(h, 13)) * SECOND + SHIFT) % p).alias(h) for h in seeds])
    made = made.select("id", *[((F.col(h).bitwiseXOR(F.shiftright(h, 11)) * THIRD + s) % p % 100).alias(h) for h, s in seeds.items()])
    src = dst = F.lit(0).cast("long")
    for level, h in enumerate(seeds):
        r, bit = F.col(h), F.lit(1 << (scale - 1 - level)).cast("long")
        src = src + F.when(r >= a + b, bit).otherwise(0)
        dst = dst + F.when(((r >= a) & (r < a + b)) | (r >= a + b + c), bit).otherwise(0)
    made = made.select(src.alias("s"), dst.alias("d"))
    return _graph(made, F.col("s"), F.col("d"), name="scale_free")


def grid(spark: SparkSession, k: int) -> Graph:
    cell = spark.range(k * k).select("id", F.explode(F.array(F.lit(1), F.lit(k))).alias("by"))
    cell = cell.where(((F.col("by") == 1) & (F.col("id") % k < k - 1)) | ((F.col("by") == k) & (F.col("id") < k * (k - 1)) & (F.lit(k) > 1)))
    return _graph(cell.distinct(), F.col("id"), F.col("id") + F.col("by"), name="grid")


def path(spark: SparkSession, n: int) -> Graph:
    return _graph(spark.range(max(0, n - 1)), F.col("id"), F.col("id") + 1, name="path")


def steps_over(rows: DataFrame, steps: tuple[tuple[int, int | None], ...], name: str) -> Graph:
    """From each id an edge to the id `by` further on, if that is there, for each (by, width) of the steps; one that would
    leave a row of `width` cells is left out."""
    out = None
    for by, width in steps:
        held = rows if width is None else rows.where(F.pmod("id", F.lit(width)) < width - 1)
        own = held.join(rows.select((F.col("id") - by).alias("id")), "id", "left_semi").select("id", F.lit(by).alias("by"))
        out = own if out is None else out.union(own)
    return _graph(out, F.col("id"), F.col("id") + F.col("by"), name=name)


def grid_over(rows: DataFrame, k: int) -> Graph:
    """Rows of k cells each, by id, as far as there are ids."""
    return steps_over(rows, ((1, k), (k, None)), "grid")


def path_over(rows: DataFrame) -> Graph:
    """Edges between ids that follow each other."""
    return steps_over(rows, ((1, None),), "path")


def star(spark: SparkSession, n: int) -> Graph:
    return _graph(spark.range(1, n), F.lit(0).cast("long"), F.col("id"), name="star")


def clique(spark: SparkSession, n: int, first: int = 0) -> Graph:
    a = spark.range(n).select("id", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(n - 1).cast("long"))).alias("j")).where("id < j")
    return _graph(a, F.col("id") + first, F.col("j") + first, name="clique")


def barbell(spark: SparkSession, n: int) -> Graph:
    """Two cliques of n vertices joined by one edge."""
    bridge = _graph(spark.range(1), F.lit(n - 1).cast("long"), F.lit(n).cast("long"))
    return Graph.of(clique(spark, n).edges.union(clique(spark, n, n).edges).union(bridge.edges), name="barbell")
