"""Size-aware heavy-light Jaccard join of documents on word shingles.

Light sets (few shingles) are joined by enumerating fixed-size subsets: two
sets that overlap in c shingles share a c-subset, so each writes the hashes of
its c-subsets for every overlap c that some partner size asks for. Heavy sets
are joined by scanning inverted lists over their rarest shingles (no link can
avoid them). The boundary size is that of the smallest cost: subsets written
against entries of lists and the sets met there, as counted in one scan of all
sets. Both kinds only propose pairs; every link is counted exactly.

Equal sets are one class from the start, and classes that are linked already
are not compared again, so a group of m copies costs about m pairs, not m * m.
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import combinations
from math import comb

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .linking import merge_labels
from .scratch import Scratch, unused
from .words import U64, batched, list_column, longs, mix, shingles, texts_of_words

#: Documents whose sets a task holds at once, and cells of its counts of shingles.
BATCH_ROWS, CELLS = 1000, 1 << 22
#: Documents whose ids, and common shingles whose numbers, are sent to all tasks at most.
BROADCAST_IDS, BROADCAST_TOKENS = 1_000_000, 1_000_000
#: Sets of a list that meet in one task: longer lists are cut, and their parts meet in pairs.
LIST_SETS = 2000


def sketch_bits(percent: int) -> int:
    """Bits of the parity sketch, in proportion to the distance that links allow; the distance of two sketches never exceeds that of the sets."""
    return 1024 << max(0, (100 - percent - 1) // 10).bit_length()


def sketch_names(percent: int) -> list[str]:
    return [f"s{i}" for i in range(sketch_bits(percent) // 64)]


def least_overlap(s: int, t: int, percent: int) -> int:
    """Smallest intersection of sets of s and t elements that links them: 100 * i >= percent * (s + t - i)."""
    return -(-percent * (s + t) // (100 + percent))


def partner_sizes(s: int, percent: int) -> range:
    return range(-(-percent * s // 100), 100 * s // percent + 1)


def subset_sizes(s: int, percent: int) -> list[tuple[int, int]]:
    """(overlap c, partner size) pairs a light set of s elements enumerates for."""
    return sorted({(least_overlap(s, t, percent), t) for t in partner_sizes(s, percent) if least_overlap(s, t, percent) <= min(s, t)})


def subset_rows(s: int, percent: int) -> int:
    """Rows that a light set of s elements writes."""
    return sum(comb(s, c) for c, _ in subset_sizes(s, percent))


def prefix_length(s: int, percent: int) -> int:
    """Entries of a heavy set of s elements: no link can avoid all of them."""
    return s - -(-percent * s // 100) + 1


def light_boundary(costs: dict[int, tuple[int, int]], percent: int) -> int:
    """The size up to which enumerating subsets costs less than scanning lists.

    costs: for each size the sets that have it, and how many sets they meet in the lists of their entries. A light set
    writes its subsets, a heavy one its entries, and is compared with what it meets.
    """
    best, least, cost = 0, 0, 0
    for s in sorted(costs):
        sets, met = costs[s]
        cost += sets * subset_rows(s, percent) - sets * prefix_length(s, percent) - met
        if cost < least:
            best, least = s, cost
    return best


def largest_size(percent: int, most: int = 1 << 16) -> int:
    """The largest size whose subsets anyone could want: beyond, a single set writes more than `most` rows, which no list
    of its few entries is likely to be worth. Costs are counted up to it."""
    s = 1
    while subset_rows(s + 1, percent) <= most:
        s += 1
    return s


def _sets(batches, words: int, column: str = "text") -> Iterator[tuple[pa.RecordBatch, list[np.ndarray]]]:
    for batch in (whole.slice(at, BATCH_ROWS) for whole in batches for at in range(0, whole.num_rows, BATCH_ROWS)):
        sets = [np.zeros(0, U64)] * batch.num_rows
        for row, hashes in texts_of_words(batch.column(batch.schema.get_field_index(column)), lower=True):
            sets[row] = np.unique(shingles(hashes, words))
        yield batch, sets


def _sketch(elements: np.ndarray, bits: int) -> np.ndarray:
    """Parities of the elements' numbers in `bits` cells; its halves, combined by xor, are the sketch of half the bits."""
    parity = np.bincount((elements >> U64(7)).astype(np.int64) & (bits - 1), minlength=bits) & 1
    return np.packbits(parity.astype(np.uint8)).view(np.int64)


def _wide_bits(n: int) -> int:
    """Cells for a set of n elements: a few times the largest distance of a link."""
    return 1 << (n // 2).bit_length()


def profiles(docs: DataFrame, words: int, percent: int, local: int = 4) -> DataFrame:
    """Two kinds of rows from one scan.

    Of each document: doc_id, n, h1 and h2 (fingerprint of the set), sketch
    columns, and for large sets a sketch in proportion to n. Of each task:
    (token, df), every shingle in `local` of its documents or more (and some
    that share a cell with others), with its documents counted over the task
    or a little above. So every shingle in at least `local` documents per task
    on average is found. The counts only order the prefixes: any order is
    right, this one keeps common shingles out of them. And (size, sets, met):
    how many sets of a size the task has, and how many earlier ones of the task
    they meet in the lists of their rarest shingles (or a little more).
    """
    bits, names = sketch_bits(percent), sketch_names(percent)
    fields = ["doc_id", "n", "h1", "h2", *names, "wide", "token", "df", "size", "sets", "met"]
    largest = largest_size(percent)

    def table(size: int, columns: dict) -> pa.RecordBatch:
        none = {f: pa.nulls(size, pa.list_(pa.int64()) if f == "wide" else pa.int64()) for f in fields}
        return pa.RecordBatch.from_arrays([(none | columns)[f] for f in fields], fields)

    def run(batches):
        cells, often, costs = np.zeros(CELLS, np.uint8), [], np.zeros((largest + 1, 2), np.int64)
        for batch, sets in _sets(batches, words):
            n, h1, h2 = fingerprints(sets)
            sketch = np.stack([_sketch(x, bits) for x in sets]) if sets else np.zeros((0, len(names)), np.int64)
            wide = pa.array([_sketch(x, own).tolist() if (own := _wide_bits(len(x))) > bits else None for x in sets], pa.list_(pa.int64()))
            columns = {"doc_id": batch.column(0), "n": pa.array(n), "h1": pa.array(longs(h1)), "h2": pa.array(longs(h2)), "wide": wide}
            yield table(batch.num_rows, columns | {s: pa.array(np.ascontiguousarray(sketch[:, i])) for i, s in enumerate(names)})
            for x in sets:  # a shingle's cell counts its documents at least
                at = (x >> U64(20)).astype(np.int64) & (CELLS - 1)
                before = cells[at]
                cells[at] = before + (before < 255)
                if 0 < len(x) <= largest:
                    costs[len(x)] += (1, int(np.sort(before)[: prefix_length(len(x), percent)].sum(dtype=np.int64)))
                if len(hot := x[before >= local - 1]):
                    often.append(hot)
        tokens, times = np.unique(np.concatenate(often) if often else np.zeros(0, U64), return_counts=True)
        for at in range(0, len(tokens), 100_000):
            part = slice(at, at + 100_000)
            yield table(len(tokens[part]), {"token": pa.array(longs(tokens[part])), "df": pa.array(times[part] + (local - 1))})
        if len(found := np.flatnonzero(costs[:, 0])):
            yield table(len(found), {"size": pa.array(found), "sets": pa.array(costs[found, 0]), "met": pa.array(costs[found, 1])})

    kinds = [f"{f} array<long>" if f == "wide" else f"{f} long" for f in fields]
    return docs.transform(batched, run, ", ".join(kinds))


def postings(docs: DataFrame, words: int, percent: int, boundary: int, common) -> DataFrame:
    """(token, h1, n): subset hashes of light sets, rarest-first prefixes of the others.

    Light sets that a heavy partner can reach also write their prefix.
    """

    def run(batches):
        tokens, df = common.value
        wide = [U64(0x9E3779B97F4A7C15 * (2 * i + 3) & (2**64 - 1)) for i in range(64)]
        for _, sets in _sets(batches, words):
            out, who, size = [], [], []
            for x in sets:
                n = len(x)
                if not n:
                    continue
                new = []
                if n <= boundary:
                    for c, t in subset_sizes(n, percent):
                        if t <= boundary:
                            picked = np.array(list(combinations(range(n), c)))
                            tag = U64(min(n, t) << 16 | max(n, t))
                            new.append(mix(np.add.reduce(mix(x[picked] ^ wide[c % 64]), axis=1) + tag))
                if n > boundary or partner_sizes(n, percent)[-1] > boundary:
                    keep = n - -(-percent * n // 100) + 1
                    rank = mix(x)
                    if len(tokens):
                        at = np.minimum(np.searchsorted(tokens, x), len(tokens) - 1)
                        often = np.where(tokens[at] == x, df[at], 0)
                        new.append(x[np.lexsort((rank, often))[:keep]])
                    else:
                        new.append(x[np.argpartition(rank, keep - 1)[:keep]] if keep < n else x)
                new = np.unique(np.concatenate(new)) if new else np.zeros(0, U64)
                h1 = np.bitwise_xor.reduce(mix(x))
                out.append(new)
                who.append(np.full(len(new), h1, U64))
                size.append(np.full(len(new), n, np.int64))
            if out:
                yield pa.RecordBatch.from_arrays([pa.array(longs(np.concatenate(out))), pa.array(longs(np.concatenate(who))), pa.array(np.concatenate(size))], ["token", "h1", "n"])

    return docs.transform(batched, run, "token long, h1 long, n long")


def _common(scanned: DataFrame, least: int):
    """Shingles in `least` documents or more, the most common ones if they are too many to send to all tasks; the others
    count as rare, which orders prefixes less well and is as exact."""
    held = scanned.where("token is not null").groupBy("token").agg(F.sum("df").alias("df")).where(F.col("df") >= least)
    counts = sorted(((r["b"], r["c"]) for r in held.groupBy(F.floor(F.log2("df")).alias("b")).agg(F.count("*").alias("c")).collect()), reverse=True)  # 63 rows at most
    room, low = BROADCAST_TOKENS, None
    for b, c in counts:
        if (room := room - c) < 0:
            break
        low = b
    return held.where(F.lit(False) if low is None else F.col("df") >= F.pow(F.lit(2.0), F.lit(float(low)))).toPandas()


def fingerprints(sets: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """n, h1 and h2 of each set."""
    n = np.array([len(x) for x in sets], np.int64)
    h1 = np.array([np.bitwise_xor.reduce(mix(x)) if len(x) else 0 for x in sets], U64)
    h2 = np.array([np.add.reduce(mix(x ^ U64(0x5851F42D4C957F2D))) if len(x) else 0 for x in sets], U64)
    return n, h1, h2


def shingle_sets(docs: DataFrame, words: int) -> DataFrame:
    def run(batches):
        for batch, sets in _sets(batches, words):
            n, h1, h2 = fingerprints(sets)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(n), pa.array(longs(h1)), pa.array(longs(h2)), list_column([longs(x) for x in sets], pa.int64())], ["id", "n", "h1", "h2", "elements"])

    return docs.transform(batched, run, "id long, n long, h1 long, h2 long, elements array<long>")


def _fits(percent: int, a: str, b: str):
    """Whether the sizes alone allow a link."""
    return f"100 * least({a}, {b}) >= {percent} * greatest({a}, {b})"


def _apart(percent: int) -> str:
    return " + ".join(f"bit_count(x.{s} ^ y.{s})" for s in sketch_names(percent))


def _near(percent: int):
    """Whether the sketches allow a link: their distance bounds the sets' distance from below."""
    return f"({_apart(percent)}) * {100 + percent} <= {100 - percent} * (x.n + y.n)"


def _closer(pairs: DataFrame, sketches: DataFrame, percent: int) -> DataFrame:
    """The pairs that the large sets' wide sketches allow as well."""
    wide = sketches.where("wide is not null")
    one = wide.select(F.col("id").alias("a"), F.col("n").alias("na"), F.col("wide").alias("wa"))
    two = wide.select(F.col("id").alias("b"), F.col("n").alias("nb"), F.col("wide").alias("wb"))
    both = pairs.join(one, "a", "left").join(two, "b", "left").withColumn("cells", F.least(F.size("wa"), F.size("wb")))

    def folded(w: str):  # partners' sizes differ by less than two, so their sketches by one halving at most
        half = F.transform(F.slice(w, F.lit(1), F.col("cells")), lambda x, i: x.bitwiseXOR(F.element_at(w, i + F.col("cells") + 1)))
        return F.when(F.size(w) > F.col("cells"), half).otherwise(F.col(w))

    apart = F.aggregate(F.zip_with(folded("wa"), folded("wb"), lambda x, y: F.bit_count(x.bitwiseXOR(y))), F.lit(0), lambda t, x: t + x)
    far = F.col("wa").isNotNull() & F.col("wb").isNotNull() & (apart * (100 + percent) > (100 - percent) * (F.col("na") + F.col("nb")))
    return both.where(~F.coalesce(far, F.lit(False))).select("a", "b")


def verified(pairs: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """The pairs (a, b) that link, by the exact size of their intersection."""
    one = sets.select(F.col("id").alias("a"), F.col("elements").alias("ea"))
    two = sets.select(F.col("id").alias("b"), F.col("elements").alias("eb"))
    both = pairs.join(one, "a").join(two, "b").withColumn("i", F.size(F.array_intersect("ea", "eb")))
    return both.where(f"100 * i >= {percent} * (size(ea) + size(eb) - i)").select("a", "b")


def similar_documents(docs: DataFrame, *, words: int = 5, percent: int = 80, scratch: Scratch | None = None) -> DataFrame:
    """doc_id, n_shingles, component_id: one row per row of `docs` (doc_id, text).

    Null or blank texts have the empty set and are linked with nothing: their
    component is their own doc_id. Rows with a null doc_id come back with a
    null component. Repeated doc_ids are separate texts of one member: the
    row's set is its own, the class that of all its texts.
    """
    spark = docs.sparkSession
    scratch = scratch or Scratch(spark, "jaccard")
    docs = docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string"))
    parts, local = docs.rdd.getNumPartitions(), 4
    scanned = scratch.save(profiles(docs, words, percent, local), "profiles")
    sigs = scanned.where("n is not null")
    some = sigs.where("n > 0 and doc_id is not null")
    # several texts of one doc_id: a set's own fingerprint is its id, otherwise the smallest doc_id that has it
    several = not some.groupBy("doc_id").count().where("count > 1").isEmpty()
    own_id = F.xxhash64("n", "h1", "h2") if several else F.col("first")
    classes = some.groupBy("n", "h1", "h2").agg(F.min("doc_id").alias("first"), *(F.first(s).alias(s) for s in (*sketch_names(percent), "wide")))
    reps = scratch.save(classes.withColumn("id", own_id), "classes")
    # what a task's sets meet there, they meet in every task; few sizes have rows
    costs = {r["size"]: (r["sets"], r["met"] * max(1, parts)) for r in scanned.where("size is not null").groupBy("size").agg(F.sum("sets").alias("sets"), F.sum("met").alias("met")).collect()}
    boundary = light_boundary(costs, percent)
    top = _common(scanned, local * max(1, parts))
    order = np.argsort(top["token"].to_numpy(np.int64).view(U64))
    common = spark.sparkContext.broadcast((top["token"].to_numpy(np.int64).view(U64)[order], top["df"].to_numpy(np.int64)[order]))

    # one exchange of the postings: the copies of a set fold in it, and lists of a single set go
    listed = postings(docs, words, percent, boundary, common).repartition("token").dropDuplicates(["token", "h1", "n"])
    listed = listed.withColumn("c", F.count("*").over(Window.partitionBy("token"))).where("c > 1").drop("c")
    lists = scratch.save(listed.join(reps.select("h1", "n", "id"), ["h1", "n"]).select("token", "id", "n"), "lists")
    wanted = scratch.save(lists.select("id").distinct(), "wanted")
    labels = scratch.save(wanted.select("id", F.col("id").alias("label")), "labels-0")
    if not wanted.isEmpty():
        sketches = scratch.save(reps.join(wanted, "id", "left_semi").select("id", "n", *sketch_names(percent), "wide"), "sketches")

        def sets_of(ids: DataFrame, name: str) -> DataFrame:
            """The whole sets of some representatives, made again from their texts."""
            if several:
                ids = ids.join(reps, "id").select("id", F.col("first").alias("doc_id"))
            else:
                ids = ids.select("id", F.col("id").alias("doc_id"))
            ids = scratch.save(ids, f"{name}-ids")
            ids = F.broadcast(ids) if ids.count() <= BROADCAST_IDS else ids
            sets = shingle_sets(docs.join(ids, "doc_id", "left_semi"), words)
            if several:  # of a doc_id's sets those that were asked for
                sets = sets.withColumn("id", F.xxhash64("n", "h1", "h2")).join(ids, "id", "left_semi")
            return scratch.save(sets.select("id", "elements").dropDuplicates(["id"]), f"{name}-sets")

        labels = _rounds(lists, labels, sets_of, sketches, percent, scratch)
    member = some.select("doc_id", "n", "h1", "h2").join(reps.select("n", "h1", "h2", "id"), ["n", "h1", "h2"]).join(labels, "id", "left").select("doc_id", F.coalesce("label", "id").alias("label"))
    if not several:
        named = member
    else:  # several texts of one doc_id tie their classes together
        ties = member.groupBy("doc_id").agg(F.min("label").alias("a")).join(member, "doc_id").where("a <> label").select("a", F.col("label").alias("b")).distinct()
        base = member.select(F.col("label").alias("id"), "label").distinct()
        tied = merge_labels(base, ties, scratch, "ties").withColumnRenamed("label", "to")
        named = scratch.save(member.join(tied.withColumnRenamed("id", "label"), "label").select("doc_id", F.col("to").alias("label")).distinct(), "named")
        smallest = named.groupBy("label").agg(F.min("doc_id").alias("smallest"))
        named = named.join(smallest, "label").select("doc_id", F.col("smallest").alias("label"))
    # a class is named by its smallest member: labels are smallest representatives, and those smallest copies
    return sigs.select("doc_id", F.col("n").alias("n_shingles")).join(named, "doc_id", "left").select("doc_id", "n_shingles", F.coalesce("label", "doc_id").alias("component_id"))


def _rounds(lists: DataFrame, labels: DataFrame, sets_of, sketches: DataFrame, percent: int, scratch: Scratch) -> DataFrame:
    """Labels after all links: two rounds of pairs with one leader per list, then every pair still between classes."""
    tested = None
    for step in ("low", "high", "all"):
        held = lists.join(labels, "id")
        open_lists = held.groupBy("token").agg(F.min("label").alias("lo"), F.max("label").alias("hi"), F.min(F.struct("label", "id", "n")).alias("first"), F.max(F.struct("label", "id", "n")).alias("last")).where("lo <> hi")
        if step == "all":
            rest = scratch.save(held.join(open_lists.select("token"), "token", "left_semi"), f"{step}-rest")
            if rest.isEmpty():
                break
            full = rest.join(sketches.drop("n", "wide"), "id")
            near = f"x.label <> y.label and x.id < y.id and {_fits(percent, 'x.n', 'y.n')} and {_near(percent)}"
            ends = F.col("x.id").alias("a"), F.col("y.id").alias("b")
            # long lists are cut, and each part meets each part in a task of its own
            long = scratch.save(rest.groupBy("token").agg(F.ceil(F.count("*") / LIST_SETS).cast("int").alias("parts")).where("parts > 1"), f"{step}-long")
            if long.isEmpty():
                met = full.alias("x").join(full.alias("y"), "token").where(near).select(*ends)
            else:
                short = full.join(long, "token", "left_anti")
                met = short.alias("x").join(short.alias("y"), "token").where(near).select(*ends)
                cut = full.join(long, "token").withColumn("part", F.pmod(F.xxhash64("id"), F.col("parts")).cast("int"))
                every = F.explode(F.sequence(F.lit(0), F.col("parts") - 1))
                x, y = cut.withColumns({"i": F.col("part"), "j": every}), cut.withColumns({"j": F.col("part"), "i": every})
                met = met.unionByName(x.alias("x").join(y.alias("y"), ["token", "i", "j"]).where(near).select(*ends))
            pairs = met.distinct()
        else:  # each set meets the nearest one of its lists' leaders, so a round counts as many intersections as there are sets
            one = "first" if step == "low" else "last"
            led = held.join(open_lists.select("token", F.col(f"{one}.label").alias("ll"), F.col(f"{one}.id").alias("li"), F.col(f"{one}.n").alias("ln")), "token")
            led = led.where(f"label <> ll and {_fits(percent, 'n', 'ln')}").select("id", "li").distinct()
            x, y = sketches.drop("wide").alias("x"), sketches.drop("wide").alias("y")
            near = led.join(x, F.col("x.id") == led["id"]).join(y, F.col("li") == F.col("y.id")).where(_near(percent))
            near = near.groupBy(led["id"]).agg(F.min(F.struct(F.expr(_apart(percent)).alias("apart"), "li")).alias("near"))
            pairs = near.select(F.least("id", "near.li").alias("a"), F.greatest("id", "near.li").alias("b")).distinct()
        if tested is not None:
            pairs = pairs.join(tested, ["a", "b"], "left_anti")
        pairs = scratch.save(_closer(pairs, sketches, percent), f"{step}-pairs")
        sets = sets_of(pairs.select(F.col("a").alias("id")).union(pairs.select("b")).distinct(), step)
        links = scratch.save(verified(pairs, sets, percent), f"{step}-links")
        scratch.drop(f"{step}-sets")
        tested = pairs if tested is None else tested.union(pairs)
        if not links.isEmpty():
            labels = scratch.save(merge_labels(labels, links, scratch, f"{step}-merge"), f"{step}-labels")
    return labels


def one_of_each(docs: DataFrame, **options) -> DataFrame:
    """The rows of `docs`, all columns, that stand for their class: those of its smallest doc_id, one row for each doc_id.

    Rows with a null doc_id stay, and so do null and blank texts, each under its own doc_id. Of repeated doc_ids the row
    with the smallest text stays (null first). No name of an extra column matters; no rows give no rows.
    """
    classes = similar_documents(docs, **options).where("doc_id is not null")
    gone = classes.groupBy("doc_id").agg(F.min("component_id").alias("to"), F.count("*").alias("c"))
    scratch = Scratch(docs.sparkSession, "classes")
    gone = scratch.save(gone.where("to < doc_id or c > 1"), "gone")
    own, place = unused("_id", docs), unused("_place", docs)
    drop = gone.where("to < doc_id").select(F.col("doc_id").alias(own))
    drop = F.broadcast(drop) if drop.count() <= BROADCAST_IDS else drop
    left = docs.join(drop, docs["doc_id"].cast("long") == drop[own], "left_anti")
    if gone.where("to >= doc_id").isEmpty():
        return left
    first = Window.partitionBy("doc_id").orderBy("text")
    numbered = left.withColumn(place, F.when(F.col("doc_id").isNull(), 1).otherwise(F.row_number().over(first)))
    return numbered.where(F.col(place) == 1).drop(place)
