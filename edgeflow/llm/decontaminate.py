"""Benchmark decontamination by winnowing, in DataFrame operations only.

A window is `window` consecutive words of a benchmark item (the whole item, if
it has fewer). Of every `w = window - k + 1` consecutive k-gram hashes the
smallest is a fingerprint, so a text that holds a window has one of that
window's own fingerprints. Documents' fingerprints are joined with those of
the windows; each hit is extended to the windows that can hold it there, which
are compared word by word.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .scratch import unused

#: Fixed: what separates words, after A-Z have been lower-cased and before.
APART = r"[\x00-\x2F\x3A-\x60\x7B-\x7F]+"
APART_ANY_CASE = r"[\x00-\x2F\x3A-\x40\x5B-\x60\x7B-\x7F]+"
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
GRAM = 5
#: Windows of a benchmark that is sent to all tasks at most; a larger one is joined by shuffles.
BROADCAST_WINDOWS = 2_000_000


def words_of(text: Column) -> Column:
    return F.array_remove(F.split(F.translate(F.coalesce(text, F.lit("")), UPPER, LOWER), APART), "")


def _fingerprints(df: DataFrame, sizes: list[int]) -> DataFrame:
    """Adds `marks`: of each size, the fingerprints of `words` for windows of so many words, as (size, hash * 2^32 + position of the gram)."""
    grams_of = sorted({min(GRAM, s) for s in sizes})
    df = df.withColumn("hashes", F.transform("words", lambda x: F.xxhash64(x)))

    def grams(k: int) -> Column:
        packed = lambda i: F.shiftleft(F.xxhash64(*[F.get("hashes", i + j) for j in range(k)]).bitwiseAND(F.lit(0x7FFFFFFF)), 32).bitwiseOR(i.cast("long"))
        return F.when(F.size("words") >= k, F.transform(F.sequence(F.lit(0), F.size("words") - k), packed))

    df = df.withColumns({f"grams{k}": grams(k) for k in grams_of})

    def marks(size: int) -> Column:
        k = min(GRAM, size)
        w, own = size - k + 1, f"grams{k}"
        least = lambda i: F.least(*[F.get(own, i + j) for j in range(w)]) if w > 1 else F.get(own, i)
        found = F.array_distinct(F.transform(F.sequence(F.lit(0), F.size(own) - w), least))
        named = F.transform(found, lambda m: F.struct(F.lit(size).alias("size"), m.alias("m")))
        return F.coalesce(F.when(F.size("words") >= size, named), F.array().cast("array<struct<size:int,m:bigint>>"))

    return df.withColumn("marks", F.concat(*map(marks, sizes))).drop("hashes", *(f"grams{k}" for k in grams_of))


def _marked(df: DataFrame, sizes: list[int], *columns: str) -> DataFrame:
    """The given columns, size, mark, and the position `at` of its gram."""
    # explode_outer: for explode, Spark would put a filter on the array's size below, and evaluate the hashes there once more for each use
    found = _fingerprints(df, sizes).select(*columns, F.explode_outer("marks").alias("s"))
    return found.select(*columns, "s.size", F.shiftright("s.m", 32).alias("mark"), F.col("s.m").bitwiseAND(F.lit(0xFFFFFFFF)).cast("int").alias("at"))


def benchmark_windows(items: DataFrame, window: int) -> DataFrame:
    """window_text, size, items (sorted distinct ids): every distinct window of the benchmark."""
    split = items.select("item_id", words_of(F.col("text")).alias("words")).where(F.size("words") > 0)
    split = split.withColumn("size", F.least(F.size("words"), F.lit(window)))
    starts = split.withColumn("start", F.explode(F.sequence(F.lit(1), F.size("words") - F.col("size") + 1)))
    text = F.array_join(F.slice("words", F.col("start"), F.col("size")), " ")
    return starts.select("item_id", "size", text.alias("window_text")).groupBy("window_text", "size").agg(F.sort_array(F.collect_set("item_id")).alias("items"))


def hits(docs: DataFrame, windows: DataFrame, window: int) -> DataFrame | None:
    """(doc_id, row_key, start, size, items): each occurrence of a benchmark window in a document, out of one scan of the documents."""
    sizes = sorted(r["size"] for r in windows.select("size").distinct().collect())  # at most `window` numbers
    if not sizes:
        return None
    split = docs.select("doc_id", F.xxhash64("text").alias("row_key"), words_of(F.col("text")).alias("words"))
    own = windows.withColumn("words", F.split("window_text", " "))
    marks = None
    for size in sizes:  # a window has the fingerprints of its own size alone
        found = _marked(own.where(F.col("size") == size).select("words"), [size]).select("size", "mark")
        marks = found if marks is None else marks.unionByName(found)
    marks = marks.where("mark is not null").distinct()
    # the windows that hold a gram, as far as the text goes
    first = F.greatest(F.col("at") - F.col("size") + F.least(F.lit(GRAM), F.col("size")), F.lit(0))
    if windows.count() <= BROADCAST_WINDOWS:
        found = _marked(split, sizes, "doc_id", "row_key", "words").join(F.broadcast(marks), ["size", "mark"])
        starts = F.explode(F.sequence(first, F.least(F.col("at"), F.size("words") - F.col("size"))))
        spot = found.select("doc_id", "row_key", "words", "size", starts.alias("start"))
        near = F.broadcast
    else:  # words stay where they are until it is known where to look
        found = _marked(split.withColumn("n", F.size("words")), sizes, "doc_id", "row_key", "n").join(marks, ["size", "mark"])
        starts = F.explode(F.sequence(first, F.least(F.col("at"), F.col("n") - F.col("size"))))
        places = found.select("doc_id", "row_key", "size", starts.alias("start")).groupBy("doc_id", "row_key").agg(F.collect_set(F.struct("size", "start")).alias("places"))
        s, p = split.alias("s"), places.alias("p")
        spot = s.join(p, F.expr("s.doc_id <=> p.doc_id and s.row_key = p.row_key")).select("s.doc_id", "s.row_key", "s.words", F.explode("p.places").alias("x")).select("doc_id", "row_key", "words", "x.size", "x.start")
        near = lambda df: df
    spot = spot.select("doc_id", "row_key", "start", F.array_join(F.expr("slice(words, start + 1, size)"), " ").alias("window_text"))
    return spot.join(near(windows.select("window_text", "size", "items")), "window_text").select("doc_id", "row_key", "start", "size", "items")


def contamination(docs: DataFrame, items: DataFrame, *, window: int = 13, parts: int = 20, with_key: bool = False) -> DataFrame:
    """doc_id, n_words, n_hit, n_items, items_sha256, contaminated, item_ids: one row per row of `docs` (doc_id, text).

    A word inside an occurrence of a window is hit. A document is contaminated
    if parts * n_hit >= n_words and some word is hit. Null texts have no
    words; items without words have no windows; an item with a null id hits
    but isn't listed. Repeated rows are judged each; an item of any length and
    other columns of any name are allowed; no documents give no rows.
    """
    docs = docs.select("doc_id", F.col("text").cast("string"))
    windows = benchmark_windows(items.select("item_id", F.col("text").cast("string")), window)
    counted = docs.select("doc_id", F.xxhash64("text").alias("row_key"), F.size(F.array_remove(F.split(F.coalesce("text", F.lit("")), APART_ANY_CASE), "")).cast("long").alias("n_words"))
    met = hits(docs, windows, window)
    none = F.array().cast("array<string>")
    if met is None:  # the benchmark is empty
        judged = counted.withColumns({"n_hit": F.lit(0).cast("long"), "item_ids": none})
    else:
        # a word counts once however many windows hold it: each span adds what lies beyond those that began before
        spans = met.groupBy("doc_id", "row_key", "start").agg(F.max(F.col("start") + F.col("size")).alias("end"), F.collect_set("items").alias("items"))
        before = Window.partitionBy("doc_id", "row_key").orderBy("start").rowsBetween(Window.unboundedPreceding, -1)
        fresh = F.greatest(F.lit(0), F.col("end") - F.greatest(F.col("start"), F.coalesce(F.max("end").over(before), F.lit(0))))
        by_row = spans.withColumn("fresh", fresh).groupBy("doc_id", "row_key").agg(F.sum("fresh").cast("long").alias("n_hit"), F.array_sort(F.transform(F.array_distinct(F.flatten(F.array_distinct(F.flatten(F.collect_set("items"))))), lambda x: x.cast("string"))).alias("item_ids"))
        c, h = counted.alias("c"), by_row.alias("h")
        judged = c.join(h, F.expr("c.doc_id <=> h.doc_id and c.row_key = h.row_key"), "left").select("c.doc_id", "c.row_key", "c.n_words", F.coalesce("h.n_hit", F.lit(0)).cast("long").alias("n_hit"), F.coalesce("h.item_ids", none).alias("item_ids"))
    return judged.select(
        "doc_id", "n_words", "n_hit", F.size("item_ids").cast("long").alias("n_items"),
        F.sha2(F.array_join("item_ids", ",").cast("binary"), 256).alias("items_sha256"),
        ((F.col("n_hit") > 0) & (parts * F.col("n_hit") >= F.col("n_words"))).alias("contaminated"), "item_ids", *["row_key"] * with_key,
    )


def clean(docs: DataFrame, items: DataFrame, **options) -> DataFrame:
    """The rows of `docs`, all columns, whose texts are not contaminated: null and empty texts stay, repeated rows go or
    stay together, and no name of an extra column matters."""
    own, key = unused("_bad_id", docs), unused("_bad_key", docs)
    judged = contamination(docs, items, with_key=True, **options).where("contaminated").select(F.col("doc_id").alias(own), F.col("row_key").alias(key)).distinct()
    same = docs["doc_id"].eqNullSafe(judged[own]) & (F.xxhash64(docs["text"].cast("string")) == judged[key])
    return docs.join(judged, same, "left_anti")
