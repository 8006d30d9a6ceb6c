"""Clashing names, long texts, and each stage of the pipeline against a plain version of it."""

import re

import corpus_pipeline
from pyspark.sql import functions as F

from edgeflow.llm import chat, cotrain, decontaminate, jaccard, packing, secrets, substrings, tokens, words

CLASHES = {"p_poor": 0.5, "p_toxic": 0.5, "keep": "yes", "_id": 3, "_place": 4, "_bad_id": 5, "_bad_key": 6, "token": "t", "h1": 7, "n": 8, "words": "w", "leaf": 9, "place": 1, "rest": "r", "size": 2, "label": 1, "doc": 5, "ids": "x"}
SF = "/root/testdata/sf0.001"


def clashing(docs):
    return docs.withColumns({k: F.lit(v) for k, v in CLASHES.items()})


def test_names_do_not_matter(spark):
    """Every stage passes columns of its operators' own names through, unchanged; operators give the same rows with them."""
    docs = spark.read.parquet(f"{SF}/documents.parquet").where("doc_id < 60")
    more = clashing(docs)
    for _, stage in corpus_pipeline.STAGES[:-1]:
        plain, out = stage(spark, docs, SF), stage(spark, more, SF)
        assert out.columns == more.columns
        assert sorted(r["doc_id"] for r in plain.collect()) == sorted(r["doc_id"] for r in out.collect())
        first = out.first()
        assert all(first[k] == v for k, v in CLASHES.items())
    assert packing.pack(more).count() == packing.pack(docs).count()
    assert substrings.remove_repeats(more).exceptAll(substrings.remove_repeats(docs)).isEmpty()
    assert tokens.token_counts(more).exceptAll(tokens.token_counts(docs)).isEmpty()
    assert cotrain.classify(more, spark.read.parquet(f"{SF}/labels.parquet")).columns[-3:] == ["p_poor", "p_toxic", "keep"]
    nodes = spark.createDataFrame([(1, 1, None, "user", "a", 0.0, 7, 8), (1, 2, 1, "assistant", "b", 0.0, 7, 8)], "tree_id long, node long, parent long, role string, text string, score double, leaf long, rank long")
    assert [r["turns"][1]["text"] for r in chat.read_back(chat.conversations(nodes)).collect()] == ["b"]


def test_long_text(spark):
    """A text of 20 MB, with one word of 3 MB in it, beside small ones, through the operators that read whole texts."""
    many = " ".join(f"w{i % 5000}" for i in range(2_500_000))
    docs = spark.createDataFrame([(1, many + " " + "z" * 3_000_000), (2, "a b c"), (3, None)], "doc_id long, text string")
    count = {r["doc_id"]: r["n_words"] for r in substrings.remove_repeats(docs).collect()}
    assert count == {1: 2_500_001, 2: 3, 3: 0}
    assert {r["doc_id"]: r["n_shingles"] for r in jaccard.similar_documents(docs, words=3, percent=90).collect()} == {1: 5001, 2: 1, 3: 0}
    assert {r["doc_id"]: r["n_assign"] for r in secrets.scan(docs).collect()} == {1: 0, 2: 0, 3: 0}


def test_long_words_hash_alike(monkeypatch):
    import numpy as np
    import pyarrow as pa

    text = "é" * 70_000 + " " + "ab" * 40_000 + " x"
    whole = [h.tolist() for _, h in words.texts_of_words(pa.array([text]), lower=False)]
    monkeypatch.setattr(words, "HASH_BYTES", 1000)
    assert [h.tolist() for _, h in words.texts_of_words(pa.array([text]), lower=False)] == whole and len(np.unique(whole[0])) == 3


def low(text):
    return text.translate({c: c + 32 for c in range(65, 91)})


def test_stages_against_plain_versions(spark):
    """What each stage keeps and changes, on its own input, by hand."""
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    by_name = dict(corpus_pipeline.STAGES)
    rows = {r["doc_id"]: r["text"] or "" for r in docs.collect()}

    sets = {}
    for i, t in rows.items():
        w = low(t).split()
        sets[i] = {tuple(w[j : j + min(5, len(w))]) for j in range(len(w) - min(5, len(w)) + 1)} if w else set()
    label = {i: i for i in rows}
    ids = sorted(rows)
    for a in ids:
        for b in ids:
            n = len(sets[a] & sets[b]) if a < b else 0
            if n and 100 * n >= 80 * (len(sets[a]) + len(sets[b]) - n):
                x, y = label[a], label[b]
                label = {i: min(x, y) if c in (x, y) else c for i, c in label.items()}
    assert sorted(r["doc_id"] for r in by_name["near_duplicates"](spark, docs, SF).collect()) == sorted(i for i in ids if label[i] == i)

    word = re.compile(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")
    windows = set()
    for r in spark.read.parquet(f"{SF}/benchmark.parquet").collect():
        w = word.findall(low(r["text"] or ""))
        n = min(13, len(w))
        windows |= {tuple(w[j : j + n]) for j in range(len(w) - n + 1)} if w else set()
    kept = []
    for i, t in rows.items():
        w, hit = word.findall(low(t)), set()
        for n in {len(k) for k in windows}:
            for j in range(len(w) - n + 1):
                if tuple(w[j : j + n]) in windows:
                    hit |= set(range(j, j + n))
        kept += [i] * (not hit or 20 * len(hit) < len(w))
    assert sorted(r["doc_id"] for r in by_name["decontaminated"](spark, docs, SF).collect()) == sorted(kept)

    field = secrets.fit(docs)
    masked = {r["doc_id"]: (r["text"], r["n_chars"]) for r in by_name["secrets_masked"](spark, docs, SF).collect()}
    for i, t in rows.items():
        gone = [False] * len(t)
        for a, b in [*secrets.value_spans(t), *((a, b) for a, b, k in secrets.spans_of([t], field)[0] if k == 3)]:
            gone[a:b] = [True] * (b - a)
        want, at = "", 0
        while at < len(t):
            end = at
            while end < len(t) and gone[end]:
                end += 1
            want, at = (want + "<secret>", end) if end > at else (want + t[at], at + 1)
        assert masked[i] == (want, len(want))

    scores = {r["doc_id"]: r["p_poor"] <= 0.5 and r["p_toxic"] <= 0.5 for r in cotrain.classify(docs, spark.read.parquet(f"{SF}/labels.parquet")).collect()}
    assert sorted(r["doc_id"] for r in by_name["quality"](spark, docs, SF).collect()) == sorted(i for i, k in scores.items() if k)

    pieces = {}
    for r in by_name["packed"](spark, docs, SF).collect():
        pieces.setdefault(r["doc_id"], []).append((r["start"], r["ids"]))
    from edgeflow.llm import wordbpe

    for i, ids in zip(rows, wordbpe.WordBpe().encode(list(rows.values()))):
        assert b"".join(bytes(x) for _, x in sorted(pieces[i])) == ids + b"\x02\x00"


def test_no_benchmark_and_no_rows(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet").limit(5)
    items = spark.createDataFrame([(1, None), (2, "!!")], "item_id long, text string")
    assert decontaminate.clean(docs, items).count() == 5
