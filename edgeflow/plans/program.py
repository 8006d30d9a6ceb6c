"""Vertex programs: declarations in column expressions, the same for every engine.

A state row has vid, pid, deg (out-edges), active and the program's columns.
Scatter sees a state row's columns with src, dst and weight; gather sees the
state row and the combined update's columns (null where none came).
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


class StateTooLarge(ValueError):
    pass


@dataclass(frozen=True)
class VertexProgram:
    name: str
    init: dict[str, Column]
    active: Column
    scatter: dict[str, Column]
    combine: dict[str, Column]
    gather: dict[str, Column]
    again: Column
    keep_update: Column | None = None
    aggregate: Callable[[DataFrame], DataFrame] | None = None
    monotone: bool = False
    #: Rounds of a program that has so many; None runs until no vertex is active.
    max_steps: int | None = None
    state_bytes: int = 24
    #: How much a vertex changed in a superstep, of old and new columns, for stopping by its sum; None where nothing asks.
    delta: Column | None = None
    #: For gathers that no aggregate can say: (function on a vertex's updates as a pandas frame, schema of its columns).
    gather_udf: tuple[Callable, str] | None = None
    output: dict[str, Column] = field(default_factory=dict)
    #: Whether scatter sends one double that comes from the source's state alone, and combine adds them up (a null adds nothing).
    adds: bool = False

    def check_state_size(self, vertices: int) -> None:
        """The model holds a fixed record for each vertex; state in proportion to all vertices doesn't fit it."""
        if self.state_bytes >= 8 * max(vertices, 1024):
            raise StateTooLarge(f"{self.name}: {self.state_bytes} bytes for each of {vertices} vertices; the model holds records of fixed size")

    def updates(self, met: DataFrame) -> DataFrame:
        """(dst, payload) of edges joined with the states of their active sources."""
        out = met.select("dst", *[c.alias(n) for n, c in self.scatter.items()])
        return out if self.keep_update is None else out.where(self.keep_update)

    def combined(self, updates: DataFrame) -> DataFrame:
        """(vid, update columns): partial aggregates before the exchange, final ones after."""
        if self.aggregate is not None:
            return self.aggregate(updates)
        if self.gather_udf is not None:
            function, schema = self.gather_udf

            def whole(key, frame):
                import pandas as pd

                return pd.DataFrame([{"vid": key[0], **function(frame.drop(columns="dst"))}])

            return updates.groupBy("dst").applyInPandas(whole, f"vid long, {schema}")
        return updates.groupBy(F.col("dst").alias("vid")).agg(*[c.alias(n) for n, c in self.combine.items()])

    def merged(self, state: DataFrame, combined: DataFrame) -> DataFrame:
        """The next state. New values are computed next to the old ones, so activation may compare both."""
        both = state.join(combined, "vid", "left")
        new = {f"new_{n}": c for n, c in self.gather.items()}
        both = both.withColumns(new).withColumn("active", F.coalesce(self.again, F.lit(False)))
        kept = [*(n for n in self.init if n not in self.gather), *(["block"] if "block" in state.columns else [])]
        more = [] if self.delta is None else [F.coalesce(self.delta, F.lit(0)).alias("delta")]
        return both.select("vid", "pid", "deg", *kept, *[F.col(f"new_{n}").alias(n) for n in self.gather], "active", *more)

    def result(self, state: DataFrame) -> DataFrame:
        return state.select("vid", *[c.alias(n) for n, c in (self.output or {n: F.col(n) for n in self.init}).items()])
