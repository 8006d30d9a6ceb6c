"""Reply trees as training conversations, in DataFrame operations only.

Messages are (tree_id, node, parent, role, text, score). Root-to-leaf paths
are found by self-joins that double the number of levels known. Paths are ranked by score
within their tree and each chosen one is formatted as one conversation.

Template: each turn is `<|role|>text<|end|>`. In roles and texts `&`, `<`, `[`
and `|` are written as character references, so no control string, of this or
another template, survives in a text, and reading back is exact.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .scratch import Scratch

OPEN, SHUT, END = "<|", "|>", "<|end|>"
#: Fixed, and undone in the reverse order.
ESCAPES = (("&", "&amp;"), ("<", "&lt;"), ("[", "&lsqb;"), ("|", "&vert;"))
TURN = r"<\|([^<|]*)\|>([^<]*)<\|end\|>"


def escape(text: Column) -> Column:
    for plain, safe in ESCAPES:
        text = F.replace(text, F.lit(plain), F.lit(safe))
    return text


def unescape(text: Column) -> Column:
    for plain, safe in reversed(ESCAPES):
        text = F.replace(text, F.lit(safe), F.lit(plain))
    return text


def root_paths(messages: DataFrame, scratch: Scratch) -> DataFrame:
    """(tree_id, leaf, node, place): the nodes of every root-to-leaf path, place 0 at the root.

    A node whose parent is null or missing is a root; paths that run into a
    cycle have no root and are left out. `above` leads from each node to its
    ancestor 2^k levels up; joined with itself it leads twice as far, and
    joined with the paths it doubles the levels they hold. So the rows
    made are those returned, and a tree of depth d takes log2(d) rounds.
    """
    nodes = scratch.save(messages.select("tree_id", "node", "parent"), "nodes")
    here = nodes.select("tree_id", F.col("node").alias("parent"), F.lit(True).alias("known"))
    above = nodes.join(here, ["tree_id", "parent"]).select("tree_id", "node", F.col("parent").alias("up"))
    above = scratch.save(above, "above-0")
    parents = above.select("tree_id", F.col("up").alias("node")).distinct()
    held = nodes.join(parents, ["tree_id", "node"], "left_anti").select("tree_id", F.col("node").alias("leaf"), "node", F.lit(0).cast("long").alias("back"))
    most = nodes.groupBy("tree_id").count().agg(F.max("count")).first()[0] or 0
    first, far, step = above, 1, 0
    while far < most and not above.isEmpty():
        step += 1
        more = held.join(above, ["tree_id", "node"]).select("tree_id", "leaf", F.col("up").alias("node"), (F.col("back") + far).alias("back"))
        held = scratch.save(held.unionByName(more), f"held-{step}")
        twice = above.select("tree_id", F.col("node").alias("up"), F.col("up").alias("top"))
        above = scratch.save(above.join(twice, ["tree_id", "up"]).select("tree_id", "node", F.col("top").alias("up")), f"above-{step}")
        far *= 2
        if step > 1:
            scratch.drop(f"held-{step - 1}", *[f"above-{step - 1}"] * (step > 1))
    roots = nodes.join(first.select("tree_id", "node"), ["tree_id", "node"], "left_anti")
    ends = held.join(roots.select("tree_id", "node"), ["tree_id", "node"]).select("tree_id", "leaf", F.col("back").alias("depth"))
    return held.join(ends, ["tree_id", "leaf"]).select("tree_id", "leaf", "node", (F.col("depth") - F.col("back")).alias("place"))


def conversations(messages: DataFrame, *, keep: int | None = 1, scratch: Scratch | None = None) -> DataFrame:
    """tree_id, leaf, rank, path_score, formatted, loss_mask: the `keep` best paths of each tree (all, if None).

    A path scores the sum of its messages' scores (null: 0); ties go to the
    smaller leaf. loss_mask lists (start, length) in code points of the
    formatted text for each assistant text. Null roles and texts are empty.
    Rows with a null tree_id or node take no part; (tree_id, node) has to be
    unique. Other columns are not read, whatever their names; no messages
    give no conversations.
    """
    messages = messages.where("tree_id is not null and node is not null").select("tree_id", "node", "parent", "role", "text", "score")
    paths = root_paths(messages, scratch or Scratch(messages.sparkSession, "chat"))
    turns = paths.join(messages, ["tree_id", "node"])
    role, text = escape(F.coalesce("role", F.lit(""))), escape(F.coalesce("text", F.lit("")))
    turns = turns.select("tree_id", "leaf", "place", "role", F.coalesce("score", F.lit(0.0)).alias("score"), F.concat(F.lit(OPEN), role, F.lit(SHUT)).alias("head"), text.alias("body"))
    # where each turn starts: the characters of the turns before it on its path
    before = Window.partitionBy("tree_id", "leaf").orderBy("place").rowsBetween(Window.unboundedPreceding, -1)
    whole = F.length("head") + F.length("body") + len(END)
    turns = turns.withColumn("start", F.coalesce(F.sum(whole).over(before), F.lit(0)) + F.length("head"))
    parts = turns.groupBy("tree_id", "leaf").agg(
        F.sum("score").alias("path_score"),
        F.array_sort(F.collect_list(F.struct("place", F.concat("head", "body", F.lit(END)).alias("turn"), F.struct("start", F.length("body").cast("long").alias("length")).alias("span"), (F.col("role") == "assistant").alias("learn")))).alias("turns"),
    )
    best = Window.partitionBy("tree_id").orderBy(F.desc("path_score"), "leaf")
    ranked = parts.withColumn("rank", F.row_number().over(best))
    ranked = ranked if keep is None else ranked.where(F.col("rank") <= keep)
    return ranked.select(
        "tree_id", "leaf", "rank", "path_score",
        F.array_join(F.transform("turns", lambda t: t["turn"]), "").alias("formatted"),
        F.transform(F.filter("turns", lambda t: F.coalesce(t["learn"], F.lit(False))), lambda t: t["span"]).alias("loss_mask"),
    )


def read_back(formatted: DataFrame) -> DataFrame:
    """Adds `turns` (role, text) and `loss_text`, both parsed from the formatted text alone (and its mask)."""
    roles, bodies = (F.regexp_extract_all("formatted", F.lit(TURN), F.lit(i)) for i in (1, 2))
    masked = F.array_join(F.transform("loss_mask", lambda s: F.substring(F.col("formatted"), s["start"].cast("int") + 1, s["length"].cast("int"))), "")
    return formatted.withColumns({"roles": roles, "bodies": bodies, "loss_text": unescape(masked)}).withColumn("turns", F.zip_with("roles", "bodies", lambda r, b: F.struct(unescape(r).alias("role"), unescape(b).alias("text")))).drop("roles", "bodies")


def chains(rows: DataFrame) -> DataFrame:
    """Conversations (conv_id, turn, role, text) as reply trees: each turn answers the one before.

    Turns with equal numbers follow each other by role and text; a null turn
    comes first. Rows with a null conv_id are left out.
    """
    order = Window.partitionBy("conv_id").orderBy(F.col("turn").asc_nulls_first(), "role", "text")
    rows = rows.where("conv_id is not null").select("conv_id", "turn", "role", "text").withColumn("node", F.row_number().over(order).cast("long"))
    return rows.select(F.col("conv_id").alias("tree_id"), "node", F.when(F.col("node") > 1, F.col("node") - 1).alias("parent"), "role", "text", F.lit(0.0).alias("score"))


def digest(formatted: DataFrame) -> DataFrame:
    read = read_back(formatted)
    told = F.array_join(F.transform("turns", lambda t: F.concat(t["role"], F.lit("\n"), t["text"], F.lit("\n"))), "")
    return read.select(
        F.col("tree_id").alias("conv_id"), F.size("turns").cast("long").alias("n_turns"), F.sha2(told.cast("binary"), 256).alias("turns_sha256"),
        F.length("loss_text").cast("long").alias("loss_chars"), F.sha2(F.col("loss_text").cast("binary"), 256).alias("loss_sha256"), F.length("formatted").cast("long").alias("formatted_chars"),
    )
