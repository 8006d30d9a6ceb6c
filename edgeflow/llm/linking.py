"""Connected classes of documents by label propagation with pointer jumping; nothing is collected."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .scratch import Scratch


#: Classes whose labels are sent to all tasks at most. Beyond, a class that very many touch is dealt over SALTS tasks.
BROADCAST_CLASSES, SALTS = 1_000_000, 32


def _looked_up(rows: DataFrame, table: DataFrame, key: str, few: bool, how: str = "inner") -> DataFrame:
    """`rows` joined with a table of one row a key, though one key may have a large part of the rows."""
    if few:
        return rows.join(F.broadcast(table), key, how)
    copies = table.withColumn("_salt", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))))
    salt = F.pmod(F.xxhash64(*rows.columns), F.lit(SALTS)).cast("int")
    return rows.withColumn("_salt", salt).join(copies, [key, "_salt"], how).drop("_salt")


def merge_labels(labels: DataFrame, links: DataFrame, scratch: Scratch, name: str) -> DataFrame:
    """labels (id, label) after joining the classes of every link (a, b); a class is named by its smallest label.

    Works on the classes that some link touches, so each pass moves as many
    rows as there are such classes; the other labels stay as they are.
    """
    tag = lambda side: labels.select(F.col("id").alias(side), F.col("label").alias(f"l{side}"))
    edges = links.join(tag("a"), "a").join(tag("b"), "b").where("la <> lb").select(F.col("la").alias("u"), F.col("lb").alias("v"))
    edges = scratch.save(edges.union(edges.select("v", "u")).distinct(), f"{name}-edges")
    state = scratch.save(edges.groupBy("u").agg(F.least("u", F.min("v")).alias("to")), f"{name}-0")
    step, moved = 0, not edges.isEmpty()
    few = state.count() <= BROADCAST_CLASSES
    while moved:
        step += 1
        near = _looked_up(edges, state.select(F.col("u").alias("v"), "to"), "v", few).groupBy("u").agg(F.min("to").alias("near"))
        hooked = state.join(near, "u").select("u", F.least("to", "near").alias("to"), F.col("to").alias("was"))
        target = hooked.select(F.col("u").alias("to"), F.col("to").alias("far"))
        jumped = _looked_up(hooked, target, "to", few, "left").select("u", F.least("to", F.coalesce("far", "to")).alias("to"), "was")
        jumped = scratch.save(jumped, f"{name}-{step}")
        moved = not jumped.where("to <> was").isEmpty()
        scratch.drop(f"{name}-{step - 1}")
        state = jumped.select("u", "to")
    return _looked_up(labels, state.withColumnRenamed("u", "label"), "label", few, "left").select("id", F.coalesce("to", "label").alias("label"))
