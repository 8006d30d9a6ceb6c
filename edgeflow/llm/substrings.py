"""Removal of long passages that an earlier document has, by sharded full-text indexes.

A window is `window` consecutive words. Its anchor is the smallest hash among
its k-word grams, so equal windows have equal anchors. Only windows whose
anchor occurs in two different texts can repeat; the runs of such windows
(fragments) go to the shards of their anchor. Copies of whole texts and of
fragments are settled before, by their fingerprints, so a passage in m
documents costs m small rows.

Each shard has an FM-index of the fragments dealt to it. An anchor with very
many different fragments has several shards, and all its fragments are streamed
through the index of each: matching statistics give the longest match at each
word, and what reaches the length of a window in an earlier document goes.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .fm import FMIndex
from .scratch import Scratch
from .words import U64, batched, list_column, longs, mix, shingles, texts_of_words

#: Words of a shard on average, and of one index at most (fragments of one anchor in one shard excepted).
SHARD_WORDS, INDEX_WORDS = 2_000_000, 4_000_000
#: Different fragments of one anchor that are indexed in one shard.
ANCHOR_FRAGMENTS = 2000
#: Anchors or ids sent to all tasks at most; beyond, joins are shuffled.
BROADCAST_ROWS = 1_000_000
LAST = np.iinfo(np.int64).max


def _identity(words: np.ndarray) -> tuple[np.uint64, np.uint64]:
    if not len(words):
        return U64(0), U64(0)
    place = np.arange(len(words), dtype=U64)
    return np.bitwise_xor.reduce(mix(words + place * U64(0x9E3779B97F4A7C15))), np.add.reduce(mix(words ^ mix(place + U64(77))))


def _anchors(words: np.ndarray, window: int, gram: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(anchor, first and last window start) for the maximal runs of windows with one anchor at one place."""
    if len(words) < window:
        return np.zeros(0, U64), np.zeros(0, np.int64), np.zeros(0, np.int64)
    value, width = shingles(words, gram), window - gram + 1
    least, span = value, 1
    while span * 2 <= width:  # minima of spans that double
        least = np.minimum(least[: len(least) - span], least[span:])
        span *= 2
    least = np.minimum(least[: len(words) - window + 1], least[width - span : width - span + len(words) - window + 1])
    first = np.flatnonzero(np.concatenate(([True], least[1:] != least[:-1])))
    last = np.concatenate((first[1:] - 1, [len(least) - 1]))
    # a run is cut where the same gram comes again, so that no fragment exceeds twice a window
    pieces = (last - first) // width + 1
    start = np.repeat(first, pieces) + (np.arange(int(pieces.sum())) - np.repeat(np.cumsum(pieces) - pieces, pieces)) * width
    return least[start], start, np.minimum(start + width - 1, np.repeat(last, pieces))


def texts(docs: DataFrame) -> DataFrame:
    """doc_id, n_words, h1, h2 (identity of the word sequence), whole_sha256 (of all words)."""

    def run(batches):
        for batch in batches:
            n, ids = np.zeros(batch.num_rows, np.int64), np.zeros((2, batch.num_rows), U64)
            for row, words in texts_of_words(batch.column(1), lower=False):
                n[row], (ids[0, row], ids[1, row]) = len(words), _identity(words)
            sha = [hashlib.sha256(b" ".join((t or "").encode().split())).hexdigest() for t in batch.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(n), pa.array(longs(ids[0])), pa.array(longs(ids[1])), pa.array(sha)], ["doc_id", "n_words", "h1", "h2", "whole_sha256"])

    return docs.transform(batched, run, "doc_id long, n_words long, h1 long, h2 long, whole_sha256 string")


def anchors(docs: DataFrame, window: int, gram: int) -> DataFrame:
    """(token, h1): anchors of every text, once each."""

    def run(batches):
        for batch in batches:
            tokens, who = [], []
            for _, words in texts_of_words(batch.column(1), lower=False):
                token = np.unique(_anchors(words, window, gram)[0])
                if len(token):
                    tokens.append(token)
                    who.append(np.full(len(token), _identity(words)[0], U64))
            if tokens:
                yield pa.RecordBatch.from_arrays([pa.array(longs(np.concatenate(x))) for x in (tokens, who)], ["token", "h1"])

    return docs.transform(batched, run, "token long, h1 long")


def fragments(docs: DataFrame, window: int, gram: int, shared=None) -> DataFrame:
    """(token, doc_id, h1, start, content, words): runs of windows with one anchor; content names their words."""

    def run(batches):
        keep = None if shared is None else shared.value
        for batch in batches:
            ids, rows = batch.column(0).to_pylist(), []
            for row, words in texts_of_words(batch.column(1), lower=False):
                token, first, last = _anchors(words, window, gram)
                if keep is not None and len(token) and len(keep):
                    at = np.minimum(np.searchsorted(keep, token), len(keep) - 1)
                    held = keep[at] == token
                    token, first, last = token[held], first[held], last[held]
                elif keep is not None:
                    continue
                h1 = _identity(words)[0] if len(token) else 0
                for t, a, b in zip(token, first, last):
                    part = words[a : b + window]
                    rows.append((t, ids[row], h1, a, _identity(part)[0], part))
            for i in range(0, len(rows), 20_000):
                t, d, h, a, c, w = zip(*rows[i : i + 20_000])
                yield pa.RecordBatch.from_arrays([pa.array(longs(np.array(t, U64))), pa.array(d, pa.int64()), pa.array(longs(np.array(h, U64))), pa.array(np.array(a, np.int64)), pa.array(longs(np.array(c, U64))), list_column([longs(x) for x in w], pa.int64())], ["token", "doc_id", "h1", "start", "content", "words"])

    return docs.transform(batched, run, "token long, doc_id long, h1 long, start long, content long, words array<long>")


def repeated_windows(indexed: list[np.ndarray], owner: np.ndarray, streamed: list[np.ndarray], reader: np.ndarray, window: int) -> tuple[np.ndarray, np.ndarray]:
    """(streamed fragment, place in it) of the windows that an indexed fragment of an owner before the reader has as well."""
    if not indexed or not streamed:
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    known = np.unique(np.concatenate(indexed))

    def joined(parts: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        sizes = np.array([len(p) for p in parts], np.int64)
        ends = np.cumsum(sizes + 1) - 1
        text = np.zeros(int((sizes + 1).sum()), np.int64)
        inside = np.ones(len(text), bool)
        inside[ends] = False
        words = np.concatenate(parts)
        number = np.minimum(np.searchsorted(known, words), len(known) - 1)
        text[inside] = np.where(known[number] == words, number + 1, -1)  # words that the index doesn't have
        return text, ends - sizes, ends, np.repeat(np.arange(len(parts)), sizes + 1)

    text, _, _, at = joined(indexed)
    index = FMIndex(text, window, owner[at])
    text, starts, ends, at = joined(streamed)
    length, earliest = index.statistics(starts, ends, text)
    found = np.flatnonzero((length >= window) & (earliest < reader[at]))
    return at[found], found - starts[at[found]]


def _shard(window: int):
    """Work of a shard's task: rows (token, sub, place, h1, start, words, own); those with `own` are indexed, all are streamed."""

    def settle(rows: list, out: list) -> None:
        own = [r for r in rows if r[6]]
        which, place = repeated_windows([r[5] for r in own], np.array([r[2] for r in own], np.int64), [r[5] for r in rows], np.array([r[2] for r in rows], np.int64), window)
        if not len(which):
            return
        cut = np.flatnonzero(np.concatenate(([True], (which[1:] != which[:-1]) | (place[1:] != place[:-1] + 1))))
        stop = np.concatenate((cut[1:], [len(which)])) - 1
        out += [(rows[which[i]][2], rows[which[i]][3], rows[which[i]][4] + place[i], rows[which[i]][4] + place[j] + window) for i, j in zip(cut, stop)]

    def spans(out: list):
        for i in range(0, len(out), 100_000):
            yield pa.RecordBatch.from_arrays([pa.array(np.array(c, np.int64)) for c in zip(*out[i : i + 100_000])], ["place", "h1", "start", "end"])

    def run(batches):  # sorted by (token, sub): an index holds whole shards of anchors
        held, size = [], 0
        for batch in batches:
            token, sub, place, h1, start, own = (batch.column(i).to_numpy(zero_copy_only=False) for i in (0, 1, 2, 3, 4, 6))
            words = batch.column(5)
            values, offsets = words.flatten().to_numpy(), words.offsets.to_numpy()
            offsets = offsets - offsets[0]
            for i in range(batch.num_rows):
                if size > INDEX_WORDS and (held[-1][0], held[-1][1]) != (token[i], sub[i]):
                    out = []
                    settle(held, out)
                    yield from spans(out)
                    held, size = [], 0
                held.append((token[i], sub[i], place[i], h1[i], start[i], values[offsets[i] : offsets[i + 1]], own[i]))
                size += int(offsets[i + 1] - offsets[i]) + 1
        if held:
            out = []
            settle(held, out)
            yield from spans(out)

    return run


def _removed(batches):
    for batch in batches:
        n, shas, h1s = np.zeros(batch.num_rows, np.int64), [""] * batch.num_rows, np.zeros(batch.num_rows, U64)
        raw, spans = batch.column(1), batch.column(2).to_pylist()
        for row, words in texts_of_words(raw, lower=False):
            h1s[row] = _identity(words)[0]
            me = int(longs(h1s[row : row + 1])[0])
            gone = np.zeros(len(words) + 1, np.int64)
            for s in spans[row]:
                if s["h1"] == me:
                    gone[s["start"]] += 1
                    gone[s["end"]] -= 1
            gone = np.cumsum(gone[:-1]) > 0
            n[row] = gone.sum()
            split = (raw[row].as_py() or "").encode().split()
            shas[row] = hashlib.sha256(b" ".join([split[i] for i in np.flatnonzero(~gone)])).hexdigest()
        yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(longs(h1s)), pa.array(n), pa.array(shas)], ["doc_id", "h1", "cut", "kept"])


def _restrict(docs: DataFrame, ids: DataFrame, how: str) -> DataFrame:
    return docs.join(F.broadcast(ids) if ids.count() <= BROADCAST_ROWS else ids, "doc_id", how)


def repeated_spans(docs: DataFrame, sigs: DataFrame, *, window: int, gram: int, scratch: Scratch) -> DataFrame:
    """(doc_id, h1, start, end): word spans of texts that an earlier document has too; copies of whole texts excepted."""
    spark = docs.sparkSession
    seen = scratch.save(anchors(docs, window, gram).groupBy("token").agg(F.min("h1").alias("lo"), F.max("h1").alias("hi")).where("lo <> hi").select("token"), "anchors")
    if (shared := seen.count()) == 0:
        return spark.createDataFrame([], "doc_id long, h1 long, start long, end long")
    if shared <= BROADCAST_ROWS:
        tokens = np.sort(seen.toPandas()["token"].to_numpy(np.int64).view(U64))
        parts = fragments(docs, window, gram, spark.sparkContext.broadcast(tokens))
    else:
        parts = fragments(docs, window, gram).join(seen, "token", "left_semi")
    total = sigs.agg(F.sum("n_words")).first()[0] or 0
    parts = scratch.save(parts.withColumn("place", F.coalesce("doc_id", F.lit(LAST))).drop("doc_id"), "fragments")
    # of equal fragments the earliest stands for all; the others lie in it as a whole
    firsts = parts.groupBy("token", "content").agg(F.min(F.struct("place", "h1", "start", "words")).alias("f"))
    firsts = scratch.save(firsts.select("token", "content", "f.*"), "firsts")
    early = firsts.select("token", "content", F.col("place").alias("first"))
    later = parts.select("token", "content", "place", "h1", "start", F.size("words").alias("n")).join(early, ["token", "content"]).where("place > first")
    later = later.select("place", "h1", "start", (F.col("start") + F.col("n")).cast("long").alias("end"))
    # an anchor of many fragments has several shards; a fragment is indexed in one and streamed through all
    hot = firsts.groupBy("token").agg(F.ceil(F.count("*") / ANCHOR_FRAGMENTS).cast("int").alias("subs")).where("subs > 1")
    few = hot.count() <= BROADCAST_ROWS
    dealt = firsts.join(F.broadcast(hot) if few else hot, "token", "left").withColumn("subs", F.coalesce("subs", F.lit(1)))
    dealt = dealt.withColumn("home", F.pmod(F.col("content"), F.col("subs")).cast("int")).withColumn("sub", F.explode(F.sequence(F.lit(0), F.col("subs") - 1)))
    dealt = dealt.select("token", "sub", "place", "h1", "start", "words", (F.col("sub") == F.col("home")).alias("own"))
    dealt = dealt.repartition(max(8, -(-total // SHARD_WORDS)), "token", "sub").sortWithinPartitions("token", "sub")
    found = dealt.transform(batched, _shard(window), "place long, h1 long, start long, end long").unionByName(later)
    return found.select(F.when(F.col("place") < LAST, F.col("place")).alias("doc_id"), "h1", "start", "end")


def remove_repeats(docs: DataFrame, *, window: int = 50, gram: int = 16, scratch: Scratch | None = None) -> DataFrame:
    """doc_id, n_words, n_removed, kept_sha256: one row per row of `docs` (doc_id, text).

    A word goes if it lies in a window whose words also start somewhere in a
    document with a smaller doc_id; windows are judged on the input. Null and
    blank texts have no words. A null doc_id counts as larger than any other
    and removes nothing. Rows with one doc_id never remove each other's words.
    Other columns are not read, whatever their names; no rows give no rows.
    Any window of two words or more will do; `gram` is cut to it.
    """
    gram = max(1, min(gram, window // 2))
    scratch = scratch or Scratch(docs.sparkSession, "substrings")
    docs = docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string"))
    sigs = scratch.save(texts(docs), "texts")
    firsts = sigs.where("n_words > 0").groupBy("n_words", "h1", "h2").agg(F.min(F.coalesce("doc_id", F.lit(LAST))).alias("first"))
    known = scratch.save(sigs.join(firsts, ["n_words", "h1", "h2"], "left"), "known")
    copies = known.where(f"n_words >= {window} and first < coalesce(doc_id, {LAST})")
    again = copies.where("doc_id is not null").select("doc_id").distinct()
    single = _restrict(docs, scratch.save(again.join(known.where(f"n_words >= {window} and first >= doc_id").select("doc_id"), "doc_id", "left_anti"), "copies"), "left_anti")
    spans = scratch.save(repeated_spans(single, sigs, window=window, gram=gram, scratch=scratch), "spans")
    by_doc = spans.groupBy("doc_id").agg(F.collect_list(F.struct("h1", "start", "end")).alias("spans"))
    cut = docs.join(by_doc, docs["doc_id"].eqNullSafe(by_doc["doc_id"])).select(docs["doc_id"], "text", "spans").transform(batched, _removed, "doc_id long, h1 long, cut long, kept string")
    cut = cut.groupBy("doc_id", "h1").agg(F.max("cut").alias("cut"), F.first("kept").alias("kept"))
    k, c = known.alias("k"), cut.alias("c")
    whole = f"k.n_words >= {window} and k.first < coalesce(k.doc_id, {LAST})"
    empty = hashlib.sha256(b"").hexdigest()
    return k.join(c, F.expr("k.doc_id <=> c.doc_id and k.h1 = c.h1"), "left").select(
        "k.doc_id", "k.n_words",
        F.expr(f"case when {whole} then k.n_words else coalesce(c.cut, 0L) end").alias("n_removed"),
        F.expr(f"case when {whole} then '{empty}' else coalesce(c.kept, k.whole_sha256) end").alias("kept_sha256"),
    )
