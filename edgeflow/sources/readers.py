"""Edge lists in files: Parquet, ORC, JSON lines, delimited text with comment lines."""

from __future__ import annotations

from pyspark.sql import SparkSession

from ..schema import Graph


def read_edges(spark: SparkSession, path: str, fmt: str = "parquet", *, src: str = "src", dst: str = "dst", weight: str | None = None, sep: str = "\t", comment: str = "#", on_null: str = "drop") -> Graph:
    """Text has the columns src, dst and, if `weight` is given, weight, without a header."""
    if fmt in ("csv", "tsv", "text"):
        schema = "src long, dst long" + ", weight double" * (weight is not None)
        df = spark.read.csv(path, schema=schema, sep="," if fmt == "csv" else sep, comment=comment, ignoreLeadingWhiteSpace=True)
    elif fmt in ("parquet", "orc"):
        df = spark.read.format(fmt).load(path).selectExpr(f"`{src}` as src", f"`{dst}` as dst", *([f"`{weight}` as weight"] if weight else []))
    elif fmt == "json":
        df = spark.read.schema(f"`{src}` long, `{dst}` long" + (f", `{weight}` double" if weight else "")).json(path)
        df = df.selectExpr(f"`{src}` as src", f"`{dst}` as dst", *([f"`{weight}` as weight"] if weight else []))
    else:
        raise ValueError(f"unknown format {fmt}")
    return Graph.of(df, on_null=on_null)
