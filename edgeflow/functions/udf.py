"""Functions for SQL users: request expansion as a table function, and payload arithmetic in Arrow batches."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..plans.cost import MEDIA, random_bandwidth


class ExpandRequests:
    """Rows (block) for the blocks that hold `degree` edges from place `start` on."""

    def eval(self, start: int, degree: int, block_bytes: int, edge_bytes: int):
        if start is None or degree is None or degree <= 0:
            return
        for block in range(start * edge_bytes // block_bytes, ((start + degree) * edge_bytes - 1) // block_bytes + 1):
            yield (block,)


class GridEdges:
    """Rows (src, dst) of a k x k grid."""

    def eval(self, k: int):
        for i in range(k * k):
            if i % k < k - 1:
                yield (16 * i, 16 * (i + 1))
            if i + k < k * k:
                yield (16 * i, 16 * (i + k))


def _bandwidth(depth: pd.Series) -> pd.Series:
    return depth.map(lambda q: random_bandwidth("ssd", max(1, int(q))))


def _geometric(values: pd.Series) -> float:
    """Geometric mean of positive numbers; 0 if one of them isn't positive."""
    import numpy as np

    return float(np.exp(np.log(values).mean())) if len(values) and (values > 0).all() else 0.0


def register_all(spark: SparkSession) -> list[str]:
    """Registers expand_requests, grid_edges (table functions), ssd_bandwidth (scalar), geometric_mean (aggregate), is_medium."""
    spark.udtf.register("expand_requests", F.udtf(ExpandRequests, returnType="block: bigint"))
    spark.udtf.register("grid_edges", F.udtf(GridEdges, returnType="src: bigint, dst: bigint"))
    spark.udf.register("ssd_bandwidth", F.pandas_udf(_bandwidth, T.DoubleType()))
    geometric = lambda values: _geometric(values)
    geometric.__annotations__ = {"values": pd.Series, "return": float}
    spark.udf.register("geometric_mean", F.pandas_udf(geometric, "double"))
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION is_medium(name STRING) RETURNS BOOLEAN RETURN name IN ({', '.join(repr(m) for m in MEDIA)})")
    return ["expand_requests", "grid_edges", "ssd_bandwidth", "geometric_mean", "is_medium"]
