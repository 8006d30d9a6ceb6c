"""Exact top-k search by inner product: tiles of queries times candidates, partial selection, merged lists."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .scratch import Scratch

#: Bytes of a block of queries and of a shard of candidates, and candidates of a tile.
BLOCK_BYTES, SHARD_BYTES, TILE_ROWS = 32_000_000, 64_000_000, 4096
#: Score of an empty place in a list.
NONE = -(2**62)


def quantised(vectors: DataFrame, scale: int) -> DataFrame:
    """(vec_id, v): components floor(scale * x) as integers; vectors that are null or hold null or non-finite parts go."""
    whole = vectors.select("vec_id", F.col("embedding").cast("array<double>").alias("x")).where("vec_id is not null and x is not null")
    whole = whole.where(~F.exists("x", lambda e: e.isNull() | F.isnan(e) | (F.abs(e) == float("inf"))))
    return whole.select("vec_id", F.transform("x", lambda e: F.floor(e * scale)).alias("v"))


def _matrix(column: pa.Array, width: int) -> np.ndarray:
    """Rows padded with 0 to the width; parts beyond it meet only zeros of the other side and are dropped."""
    offsets, flat = column.offsets.to_numpy(), column.flatten().to_numpy(zero_copy_only=False)
    offsets = offsets - offsets[0]
    if len(column) and (np.diff(offsets) == width).all():
        return flat.reshape(len(column), width)
    out = np.zeros((len(column), width), np.int64)
    for i in range(len(column)):
        part = flat[offsets[i] : offsets[i + 1]][:width]
        out[i, : len(part)] = part
    return out


def _scores(queries: np.ndarray, rows: np.ndarray) -> np.ndarray:
    """Exact integer products: in floating point where every partial sum stays below 2^53."""
    top = lambda m: int(np.abs(m).max(initial=0))
    if top(queries) * top(rows) * max(1, queries.shape[1]) < 2**53:
        return (queries.astype(np.float64) @ rows.astype(np.float64).T).astype(np.int64)
    return queries @ rows.T


def select(scores: np.ndarray, ids: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray]:
    """The k best (score, then smaller id) of each row of scores; ids: per row, or one row for all."""
    ids = np.broadcast_to(ids, scores.shape)
    if scores.shape[1] > k:
        least = np.partition(scores, scores.shape[1] - k, axis=1)[:, scores.shape[1] - k, None]
        size = (scores >= least).sum(axis=1).max()
        order = np.argsort(-scores, axis=1, kind="stable")[:, :size] if size > 4 * k else np.argpartition(-scores, min(size, scores.shape[1] - 1), axis=1)[:, :size]
        scores, ids = np.take_along_axis(scores, order, 1), np.take_along_axis(ids, order, 1)
    order = np.lexsort((ids, -scores), axis=1)[:, :k]
    return np.take_along_axis(scores, order, 1), np.take_along_axis(ids, order, 1)


#: Score of an empty place in a list.
NONE = -(2**62)


def _tile(queries: pa.Table, rows: pa.Table, k: int, width: int, schema: pa.Schema) -> pa.Table:
    """The k best rows of each query, of one block of queries and one shard."""
    ids, matrix = queries.column("vec_id").to_numpy(), _matrix(queries.column("v").combine_chunks(), width) if queries.num_rows else None
    if not queries.num_rows or not rows.num_rows:
        return schema.empty_table()
    best = np.full((len(ids), k), NONE), np.full((len(ids), k), np.iinfo(np.int64).max)
    for batch in rows.to_batches(max_chunksize=TILE_ROWS):
        own, part = batch.column("vec_id").to_numpy(), _matrix(batch.column("v"), width)
        for q in range(0, len(ids), TILE_ROWS // 4):
            stop = q + TILE_ROWS // 4
            scores = _scores(matrix[q:stop], part)
            scores[ids[q:stop, None] == own[None, :]] = NONE
            s, i = select(scores, own, k)
            best[0][q:stop], best[1][q:stop] = select(np.concatenate((best[0][q:stop], s), 1), np.concatenate((best[1][q:stop], i), 1), k)
    held = best[0] > NONE
    shard = rows.column("shard")[0].as_py()
    columns = (np.broadcast_to(ids[:, None], held.shape)[held], best[1][held], best[0][held])
    return pa.Table.from_arrays([*map(pa.array, columns), pa.array(np.full(held.sum(), shard, np.int32))], schema=schema)


def _merged(lists: DataFrame, k: int, *more: str) -> DataFrame:
    by = Window.partitionBy("query_id", *more).orderBy(F.desc("score"), "vec_id")
    return lists.withColumn("rank", F.row_number().over(by)).where(F.col("rank") <= k)


def top_k(queries: DataFrame, candidates: DataFrame, *, k: int = 20, scale: int = 64, fan: int = 32, block_bytes: int = BLOCK_BYTES, shard_bytes: int = SHARD_BYTES) -> DataFrame:
    """query_id, rank (from 1), vec_id, score: the k best candidates of each query, itself (by vec_id) left out.

    Queries are dealt to blocks and candidates to shards; a task multiplies one block by one shard, so neither side is
    ever whole in one place. Ties go to the smaller vec_id; fewer candidates give shorter lists. Vectors of another
    length than the longest query count as padded with 0. Repeated query ids are searched once, with the first of their
    vectors in order; repeated candidate ids are rows of their own. Null vec_ids, and vectors that are null or hold
    null or non-finite parts, take no part; other columns are not read; empty tables give an empty result.
    """
    spark = candidates.sparkSession
    scratch = Scratch(spark, "topk")
    asked = scratch.save(quantised(queries, scale).groupBy("vec_id").agg(F.min("v").alias("v")), "queries")
    rows = scratch.save(quantised(candidates, scale), "rows")
    width, total = asked.agg(F.coalesce(F.max(F.size("v")), F.lit(0)), F.count("*")).first()
    count = rows.count()
    if not total or not count:
        return spark.createDataFrame([], "query_id long, rank int, vec_id long, score long")
    blocks, shards = (-(-n * max(1, width) * 8 // most) for n, most in ((total, block_bytes), (count, shard_bytes)))
    shards = max(shards, min(spark.sparkContext.defaultParallelism, -(-count // TILE_ROWS)))
    # a row's place, not its vector or id, says where it goes: no repeated row makes a shard larger
    row = F.xxhash64(F.monotonically_increasing_id())
    deal = lambda n: F.pmod(row, F.lit(n)).cast("int")
    each = lambda n: F.explode(F.sequence(F.lit(0), F.lit(n - 1)))
    left = asked.withColumn("block", deal(blocks)).withColumn("shard", each(shards))
    right = rows.withColumn("shard", deal(shards)).withColumn("block", each(blocks))
    schema = pa.schema([("query_id", pa.int64()), ("vec_id", pa.int64()), ("score", pa.int64()), ("shard", pa.int32())])
    lists = left.groupBy("block", "shard").cogroup(right.groupBy("block", "shard")).applyInArrow(lambda q, r: _tile(q, r, k, width, schema), "query_id long, vec_id long, score long, shard int")
    # merged as a tree: `fan` lists of a query at a time, as often as there are more
    while shards > fan:
        lists = _merged(lists.withColumn("shard", F.expr(f"shard div {fan}").cast("int")), k, "shard").drop("rank")
        shards = -(-shards // fan)
    return _merged(lists, k).select("query_id", F.col("rank").cast("int"), "vec_id", "score")
