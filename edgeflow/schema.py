"""Relations of the graph engine and their checks."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

EDGE = T.StructType([T.StructField("src", T.LongType()), T.StructField("dst", T.LongType()), T.StructField("weight", T.DoubleType())])
METRICS = "step int, pid int, mode string, edges_scanned long, edges_useful long, updates long, active_in long, active_out long"

#: Kinds of vertices; a vertex id is key * KIND_SPAN + kind.
KIND_SPAN = 16
KINDS = ("region", "nation", "customer", "supplier", "part", "order", "event", "user", "document", "vector", "page", "turn", "host", "target", "synthetic")


class SchemaError(ValueError):
    pass


def require(df: DataFrame, schema: T.StructType, on_null: str = "drop") -> DataFrame:
    """The columns of the schema, cast; rows with a null end are dropped, or kept for `error` to fail at run time."""
    missing = [f.name for f in schema.fields if f.name not in df.columns and f.name != "weight"]
    if missing:
        raise SchemaError(f"missing columns: {', '.join(missing)}")
    if on_null not in ("drop", "error"):
        raise SchemaError(f"on_null is drop or error, not {on_null}")
    cols = [(F.col(f.name) if f.name in df.columns else F.lit(1.0)).cast(f.dataType).alias(f.name) for f in schema.fields]
    out, ends = df.select(*cols), [f.name for f in schema.fields if f.name in ("src", "dst")]
    if on_null == "error":
        return out.withColumns({c: F.coalesce(F.col(c), F.raise_error(F.lit(f"null {c}")).cast("long")) for c in ends})
    return out.dropna(subset=ends) if ends else out


def encode(key, kind: str):
    return key.cast("long") * KIND_SPAN + KINDS.index(kind)


def decode(vid):
    """(key, kind number) of a vertex id."""
    return F.floor(vid / KIND_SPAN).cast("long"), F.pmod(vid, F.lit(KIND_SPAN)).cast("int")


@dataclass(frozen=True)
class Graph:
    """Directed edges (src, dst, weight), an unordered multiset, and optionally vertices beyond their ends."""

    edges: DataFrame
    extra: DataFrame | None = None
    meta: dict = field(default_factory=dict)

    @classmethod
    def of(cls, edges: DataFrame, extra: DataFrame | None = None, on_null: str = "drop", **meta) -> "Graph":
        return cls(require(edges, EDGE, on_null), extra, meta)

    @property
    def spark(self):
        return self.edges.sparkSession

    def vertices(self) -> DataFrame:
        """Distinct vid."""
        ends = self.edges.select(F.col("src").alias("vid")).union(self.edges.select("dst"))
        return (ends if self.extra is None else ends.union(self.extra.select("vid"))).distinct()
