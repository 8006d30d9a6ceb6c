"""Quality and toxicity by co-training of two views of a page.

The content view sees words and word endings of the whole text; the metadata
view sees language, source, length and layout figures. For each target both
views are fitted on labelled documents; over some rounds each scores all
documents without a label and hands the ones that it is surest of, with its
labels, to the other. Each view is calibrated on labelled pages kept apart, and
a small model combines the two.

Fitting uses a bounded sample of labelled documents (chosen by a hash of their
ids, in documents and in bytes of text); pseudo-labels are taken from all
others, whose features are written once, and scoring covers every document.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .scratch import Scratch, unused
from .words import U64, batched, list_column, mix, release, sums_of, text_runs, word_bounds, word_hashes

#: Labelled documents used for fitting at most, and bytes of their texts, about.
SAMPLE, SAMPLE_BYTES = 5000, 64_000_000
BUCKETS, FEATURES, LEAST_DOCS = 1 << 18, 4000, 4
ROUNDS, SURE, HANDED = 3, 0.98, 300
#: Figures of a page besides its categories; and categories of a column that the fitted pages have in LEAST_DOCS pages or more, at most.
FIGURES, CATEGORIES = 9, 64


def content_buckets(column: pa.Array) -> list[np.ndarray]:
    """Distinct feature numbers of each text: its words in lower case, and the last two and three bytes of its words."""
    out = [np.zeros(0, np.int32)] * len(column)
    for row, data, offsets in text_runs(column, lower=True):
        starts, ends, at = word_bounds(data, offsets)
        last = data[ends - 1].astype(U64)
        second = np.where(ends - starts > 1, data[np.maximum(ends - 2, 0)], 0).astype(U64)
        third = np.where(ends - starts > 2, data[np.maximum(ends - 3, 0)], 0).astype(U64)
        two = last | second << U64(8)
        # punctuation around a word is not part of what it says
        s, e = starts.copy(), ends.copy()
        for _ in range(3):
            e = np.where((e - s > 1) & ~_WORD[data[e - 1]], e - 1, e)
            s = np.where((e - s > 1) & ~_WORD[data[np.minimum(s, len(data) - 1)]], s + 1, s)
        bare = word_hashes(data, s, e)
        all_ = np.stack((bare, mix(two + U64(1 << 40)), mix((two | third << U64(16)) + U64(1 << 41))))
        number = ((all_ >> U64(20)) & U64(BUCKETS - 1)).astype(np.int32)
        for i in range(len(offsets) - 1):
            out[row + i] = np.unique(number[:, at[i] : at[i + 1]])
    return out


_WORD = np.zeros(256, bool)
_WORD[[*range(48, 58), *range(97, 123), *range(128, 256)]] = True


def figures_of(column: pa.Array) -> np.ndarray:
    """Figures of each text: its layout, its length and how varied its words are."""
    out = np.zeros((len(column), FIGURES))
    out[:, 0] = 1
    for row, data, offsets in text_runs(column, lower=False):
        starts, ends, at = word_bounds(data, offsets)
        full = np.flatnonzero(offsets[1:] > offsets[:-1])
        for k in range(5):
            kind = (data >= 65) & (data <= 90), (data >= 48) & (data <= 57), data == 10, (data > 32) & (data < 48) | (data > 57) & (data < 65) | (data > 90) & (data < 97) | (data > 122) & (data < 127), data > 127
            out[row + full, 1 + k] = sums_of(kind[k], offsets[full], offsets[full + 1]) / (offsets[1:] - offsets[:-1])[full] * 5
        hashes = word_hashes(data, starts, ends)
        for i in range(len(offsets) - 1):
            size, words = max(1, offsets[i + 1] - offsets[i]), hashes[at[i] : at[i + 1]]
            n = max(1, len(words))
            out[row + i, 6:9] = np.log1p(size) / 5, len(np.unique(words)) / n, size / n / 10
    return out


def categories(column: pa.Array | None) -> list[str]:
    """The values that LEAST_DOCS pages or more have, the most frequent ones first."""
    if column is None:
        return []
    values, counts = np.unique(np.array([str(v) for v in column.to_pylist() if v is not None], object).astype(str), return_counts=True)
    order = np.lexsort((values, -counts))
    return [str(values[i]) for i in order if counts[i] >= LEAST_DOCS][:CATEGORIES]


def one_hot(column: pa.Array | None, known: list[str], rows: int) -> np.ndarray:
    """A column of 0 and 1 for each known value; nulls and other values have none."""
    out, number = np.zeros((rows, len(known))), {v: i for i, v in enumerate(known)}
    for i, v in enumerate(column.to_pylist() if column is not None and known else ()):
        if v is not None and (k := number.get(str(v))) is not None:
            out[i, k] = 1
    return out


@dataclass
class Logistic:
    """A linear model over given columns (content) or dense figures (metadata), calibrated by a scale and a shift."""

    weights: np.ndarray
    scale: float = 1.0
    shift: float = 0.0

    def calibrated(self, margin: np.ndarray) -> np.ndarray:
        return self.scale * margin + self.shift


def sigmoid(x: np.ndarray) -> np.ndarray:
    return 1 / (1 + np.exp(-np.clip(x, -40, 40)))


def _descend(gradient, size: int, steps: int, rate: float) -> np.ndarray:
    """Adam from zero."""
    w, m, v = np.zeros(size), np.zeros(size), np.zeros(size)
    for t in range(1, steps + 1):
        g = gradient(w)
        m, v = 0.9 * m + 0.1 * g, 0.99 * v + 0.01 * g * g
        w -= rate * (m / (1 - 0.9**t)) / (np.sqrt(v / (1 - 0.99**t)) + 1e-8)
    return w


def _fit_dense(x: np.ndarray, y: np.ndarray, l2: float = 1e-3, steps: int = 300) -> np.ndarray:
    weight = np.where(y > 0.5, 0.5 / max(1e-9, y.mean()), 0.5 / max(1e-9, 1 - y.mean())) ** 0.5
    return _descend(lambda w: x.T @ (weight * (sigmoid(x @ w) - y)) / len(y) + l2 * w, x.shape[1], steps, 0.1)


class Content:
    """Sparse presence features; only columns that tell the classes apart in the sample have weights."""

    def __init__(self, rows: list[np.ndarray]):
        self.rows = rows

    def fit(self, which: np.ndarray, y: np.ndarray) -> Logistic:
        rows = [self.rows[i] for i in which]
        flat, who = np.concatenate(rows), np.repeat(np.arange(len(rows)), [len(r) for r in rows])
        n, n1 = len(y), max(1.0, y.sum())
        df, d1 = np.bincount(flat, minlength=BUCKETS), np.bincount(flat, y[who], BUCKETS)
        p, q = d1 / n1, (df - d1) / max(1.0, n - n1)
        z = np.where(df >= LEAST_DOCS, np.abs(p - q) / np.sqrt((df / n) * (1 - df / n) * (1 / n1 + 1 / max(1.0, n - n1)) + 1e-9), 0)
        chosen = np.argsort(-z)[:FEATURES]
        chosen = chosen[z[chosen] > 4]
        number = np.full(BUCKETS, -1)
        number[chosen] = np.arange(len(chosen))
        held = number[flat] >= 0
        col, who = number[flat[held]], who[held]
        bias = len(chosen)

        def gradient(w):
            r = sigmoid(np.bincount(who, w[col], n) + w[bias]) - y
            return np.append(np.bincount(col, r[who], len(chosen)) / n + 2e-4 * w[:bias], r.mean())

        w = _descend(gradient, len(chosen) + 1, 150, 0.1)
        full = np.zeros(BUCKETS + 1)
        full[chosen], full[BUCKETS] = w[:-1], w[-1]
        return Logistic(full)


def content_margins(rows: list[np.ndarray], weights: np.ndarray) -> np.ndarray:
    return np.array([weights[r].sum() for r in rows]) + weights[BUCKETS]


@dataclass
class Model:
    """For each target: both views and the weights that combine their calibrated margins; and how metadata become numbers."""

    content: list[Logistic]
    meta: list[Logistic]
    joint: list[np.ndarray]
    mean: np.ndarray
    spread: np.ndarray
    known: dict[str, list[str]]

    def metadata(self, batch: dict[str, pa.Array], figures: np.ndarray) -> np.ndarray:
        rows = len(figures)
        return (np.concatenate([figures, *(one_hot(batch.get(c), self.known[c], rows) for c in ("lang", "source"))], axis=1) - self.mean) / self.spread

    def scores(self, rows: list[np.ndarray], figures: np.ndarray) -> np.ndarray:
        out = []
        for c, m, j in zip(self.content, self.meta, self.joint):
            both = np.stack((c.calibrated(content_margins(rows, c.weights)), m.calibrated(figures @ m.weights), np.ones(len(rows))), axis=1)
            out.append(sigmoid(both @ j))
        return np.stack(out) if rows else np.zeros((len(self.joint), 0))


def _calibrate(model: Logistic, margin: np.ndarray, y: np.ndarray) -> None:
    margin = np.clip(margin, -30, 30)
    w = _descend(lambda w: np.array([((p := sigmoid(w[0] * margin + w[1]) - y) * margin).mean() + 1e-3 * w[0], p.mean()]), 2, 300, 0.05)
    model.scale, model.shift = float(max(w[0], 1e-3)), float(w[1])


def _apart(y: np.ndarray) -> np.ndarray:
    """A quarter of each class, which calibrates."""
    return np.sort(np.concatenate([np.flatnonzero(y == c)[::4] for c in (0, 1)]))


def co_train(rows: list[np.ndarray], figures: np.ndarray, y: np.ndarray, surest, known: dict[str, list[str]], mean: np.ndarray, spread: np.ndarray) -> Model:
    """y: (documents, targets). `surest(models)` gives, for the views of each target as they are, the documents without a
    label that they are surest of: {(target, view): (content, figures, labels)}. A target whose labelled documents are all
    of one class, or have fewer than two of a class, has no model and scores 0."""
    out = Model([], [], [], mean, spread, known)
    targets = [t for t in range(y.shape[1]) if min((y[:, t] == 0).sum(), (y[:, t] == 1).sum()) >= 2]
    apart = {t: _apart(y[:, t]) for t in targets}
    train = {t: np.setdiff1d(np.arange(len(y)), apart[t]) for t in targets}
    handed = {(t, v): ([], np.zeros((0, figures.shape[1])), np.zeros(0)) for t in targets for v in "cm"}
    views: dict[int, tuple[Logistic, Logistic]] = {}
    for r in range(ROUNDS + 1):
        for t in targets:
            own, more = train[t], handed
            c_rows, _, c_y = more[t, "c"]
            _, m_x, m_y = more[t, "m"]
            content = Content([*(rows[i] for i in own), *c_rows])
            c = content.fit(np.arange(len(content.rows)), np.concatenate((y[own, t], c_y)).astype(float))
            m = Logistic(_fit_dense(np.concatenate((figures[own], m_x)), np.concatenate((y[own, t], m_y)).astype(float)))
            views[t] = (c, m)
        if r < ROUNDS and targets:
            found = surest({t: (*views[t], float(y[train[t], t].mean())) for t in targets})
            handed = {(t, "m" if v == "c" else "c"): x for (t, v), x in found.items()} | {k: x for k, x in handed.items() if (k[0], "m" if k[1] == "c" else "c") not in found}
    none = Logistic(np.zeros(BUCKETS + 1)), Logistic(np.zeros(figures.shape[1]))
    for t in range(y.shape[1]):
        if t not in views:  # the margin of probability 0
            out.content.append(none[0])
            out.meta.append(none[1])
            out.joint.append(np.array([0.0, 0.0, -40.0]))
            continue
        c, m = views[t]
        held, z = apart[t], y[apart[t], t]
        margins = content_margins([rows[i] for i in held], c.weights), figures[held] @ m.weights
        _calibrate(c, margins[0], z)
        _calibrate(m, margins[1], z)
        both = np.stack((c.calibrated(margins[0]), m.calibrated(margins[1]), np.ones(len(held))), axis=1)
        both[:, :2] = np.clip(both[:, :2], -12, 12)
        out.content.append(c)
        out.meta.append(m)
        out.joint.append(_descend(lambda w, b=both, z=z: b.T @ (sigmoid(b @ w) - z) / len(z) + 1e-3 * w, 3, 400, 0.05))
    return out


def _features(docs: DataFrame, columns: list[str]) -> DataFrame:
    """(doc_id, buckets, figures, lang, source) of documents."""

    def run(batches):
        for whole in batches:
            for at in range(0, whole.num_rows, 1000):
                batch = whole.slice(at, 1000)
                text = batch.column(1)
                rows, figures = content_buckets(text), figures_of(text)
                extra = [batch.column(2 + columns.index(c)) if c in columns else pa.nulls(batch.num_rows, pa.string()) for c in ("lang", "source")]
                yield pa.RecordBatch.from_arrays([batch.column(0), list_column(rows, pa.int32()), pa.array([x.tobytes() for x in figures.astype(np.float32)], pa.binary()), *extra], ["doc_id", "buckets", "figures", "lang", "source"])

    picked = docs.select(F.col("doc_id").cast("string"), F.col("text").cast("string"), *(F.col(c).cast("string") for c in columns))
    return picked.transform(batched, run, "doc_id string, buckets array<int>, figures binary, lang string, source string")


def _unpacked(table) -> tuple[list[np.ndarray], np.ndarray, dict[str, pa.Array]]:
    column = table.column("buckets")
    column = column.combine_chunks() if isinstance(column, pa.ChunkedArray) else column
    flat, offsets = column.flatten().to_numpy(), column.offsets.to_numpy()
    offsets = offsets - offsets[0]
    rows = [flat[a:b] for a, b in zip(offsets, offsets[1:])]
    figures = np.frombuffer(b"".join(table.column("figures").to_pylist()), np.float32).reshape(-1, FIGURES).astype(float)
    return rows, figures, {c: table.column(c) for c in ("lang", "source")}


def fit(docs: DataFrame, labels: DataFrame, *, sample: int = SAMPLE, sample_bytes: int = SAMPLE_BYTES) -> Model | None:
    """The model of a bounded sample of labelled documents and of all others; None without any labelled document.

    Labels with a null or doubtful value (not 0 or 1) are left out; of several labels of a document the largest quality
    and toxic count. A document of the corpus without a doc_id or a label has none; of repeated doc_ids all texts count.
    """
    spark, scratch = docs.sparkSession, Scratch(docs.sparkSession, "cotrain")
    columns = [c for c in ("lang", "source") if c in docs.columns]
    known = labels.where("doc_id is not null and quality in (0, 1) and toxic in (0, 1)").select(F.col("doc_id").cast("string").alias("doc_id"), "quality", "toxic").groupBy("doc_id").agg(F.max("quality").alias("quality"), F.max("toxic").alias("toxic"))
    # a threshold on a hash picks the sample, so no task sees more labels than its own
    grain = 1 << 30
    sizes = docs.select(F.col("doc_id").cast("string").alias("doc_id"), F.octet_length(F.col("text").cast("string")).alias("size")).join(known.select("doc_id"), "doc_id", "left_semi")
    count, size = sizes.agg(F.count("*"), F.coalesce(F.sum("size"), F.lit(0))).first()
    if not count:
        return None
    share = min(1.0, sample / count, sample_bytes / max(1, size))
    place = F.pmod(F.xxhash64("doc_id"), F.lit(grain))
    picked = scratch.save(known.where(place < int(share * grain)) if share < 1 else known, "picked")  # at most `sample` rows, about
    features = scratch.save(_features(docs, columns), "features")
    got = features.join(F.broadcast(picked), "doc_id").orderBy("doc_id").toArrow()
    rows, plain, parts = _unpacked(got)
    if not len(rows):
        return None
    y = np.stack((1 - got.column("quality").to_numpy(), got.column("toxic").to_numpy()), axis=1)
    del got
    vocabulary = {c: categories(parts[c]) for c in ("lang", "source")}
    x = np.concatenate([plain, *(one_hot(parts[c], vocabulary[c], len(rows)) for c in ("lang", "source"))], axis=1)
    mean, spread = x.mean(0), x.std(0) + 1e-6
    mean[0], spread[0] = 0, 1
    pool = features.join(F.broadcast(picked.select("doc_id")), "doc_id", "left_anti")
    shape = Model([], [], [], mean, spread, vocabulary)

    def surest(views: dict[int, tuple[Logistic, Logistic, float]]) -> dict:
        """Each task's surest documents by target, view and label, and of these the surest of all."""
        sent = spark.sparkContext.broadcast(views)

        def run(batches):
            best: dict[tuple[int, str, int], list] = {}
            for batch in batches:
                rows, figures, parts = _unpacked(batch)
                x = shape.metadata(parts, figures)
                for t, (c, m, share) in sent.value.items():
                    for v, p in (("c", sigmoid(content_margins(rows, c.weights))), ("m", sigmoid(x @ m.weights))):
                        for label, most in ((1, int(HANDED * share) + 1), (0, int(HANDED * (1 - share)) + 1)):
                            sure = p if label else 1 - p
                            at = np.flatnonzero(sure > SURE)
                            at = at[np.argsort(-sure[at], kind="stable")[:most]]
                            own = best.setdefault((t, v, label), [])
                            own += [(float(sure[i]), rows[i].tobytes(), x[i].tobytes()) for i in at]
                            own.sort(key=lambda r: (-r[0], r[1]))
                            del own[most:]
            out = [(t, v, label, *r) for (t, v, label), own in best.items() for r in own]
            for i in range(0, len(out), 500):
                t, v, label, sure, buckets, figures = zip(*out[i : i + 500])
                yield pa.RecordBatch.from_arrays([pa.array(t, pa.int32()), pa.array(v), pa.array(label, pa.int32()), pa.array(sure), pa.array(buckets, pa.binary()), pa.array(figures, pa.binary())], ["t", "v", "label", "sure", "buckets", "x"])

        found = pool.transform(batched, run, "t int, v string, label int, sure double, buckets binary, x binary").dropDuplicates(["t", "v", "label", "buckets", "x"])
        by = Window.partitionBy("t", "v", "label").orderBy(F.desc("sure"), "buckets", "x")
        shares = {t: s for t, (*_, s) in views.items()}
        most = F.lit(0)
        for t, s in shares.items():
            for label, n in ((1, int(HANDED * s) + 1), (0, int(HANDED * (1 - s)) + 1)):
                most = F.when((F.col("t") == t) & (F.col("label") == label), n).otherwise(most)
        kept = found.withColumn("n", F.row_number().over(by)).where(F.col("n") <= HANDED + 1).where(F.col("n") <= most)
        out: dict = {}
        for r in kept.drop("n").toLocalIterator():  # HANDED rows for each target and view
            own = out.setdefault((r["t"], r["v"]), ([], [], []))
            own[0].append(np.frombuffer(r["buckets"], np.int32))
            own[1].append(np.frombuffer(r["x"], np.float64))
            own[2].append(float(r["label"]))
        sent.destroy()
        return {k: (a, np.array(b), np.array(c)) for k, (a, b, c) in out.items()}

    try:
        return co_train(rows, (x - mean) / spread, y, surest, vocabulary, mean, spread)
    finally:
        scratch.drop()
        del rows, x
        release()


def score(docs: DataFrame, model: Model | None, names: tuple[str, ...] = ("p_poor", "p_toxic")) -> DataFrame:
    """All columns of `docs`, then the probabilities under the given names (0 without a model). Null texts are empty."""
    spark = docs.sparkSession
    if model is None:
        return docs.withColumns({a: F.lit(0.0) for a in names})
    held = spark.sparkContext.broadcast(model)
    columns = docs.columns
    schema = T.StructType([*docs.schema.fields, *(T.StructField(a, T.DoubleType()) for a in names)])

    def run(batches):
        for whole in batches:
            for at in range(0, max(1, whole.num_rows), 1000):
                batch = whole.slice(at, 1000)
                parts = {c: batch.column(columns.index(c)).cast(pa.string()) for c in ("text", "lang", "source") if c in columns}
                p = held.value.scores(content_buckets(parts["text"]), held.value.metadata(parts, figures_of(parts["text"])))
                yield pa.RecordBatch.from_arrays([*batch.columns, *(pa.array(x) for x in p)], schema.names)

    return docs.transform(batched, run, schema)


#: Documents with a larger probability are rejected.
LIMITS = {"poor": 0.5, "toxic": 0.5}


def classify(docs: DataFrame, labels: DataFrame, *, sample: int = SAMPLE, sample_bytes: int = SAMPLE_BYTES) -> DataFrame:
    """All columns of `docs` but any of the names of the results, then p_poor, p_toxic and keep (neither is above its limit).

    One row per row: null and empty texts are judged as empty ones, repeated rows alike, null doc_ids like others.
    Without labels, or of a target that the labels show one class of, p is 0. No rows give no rows.
    """
    taken = {"p_poor", "p_toxic", "keep"}
    own = docs.select(*(docs[c] for c in docs.columns if c.lower() not in taken))
    scored = score(own, fit(own, labels, sample=sample, sample_bytes=sample_bytes))
    return scored.withColumn("keep", (F.col("p_poor") <= LIMITS["poor"]) & (F.col("p_toxic") <= LIMITS["toxic"]))


def clean(docs: DataFrame, labels: DataFrame, *, sample: int = SAMPLE, sample_bytes: int = SAMPLE_BYTES) -> DataFrame:
    """The rows of `docs` that `classify` keeps, with all their columns, whatever their names."""
    names = unused("p_poor", docs), unused("p_toxic", docs)
    scored = score(docs, fit(docs, labels, sample=sample, sample_bytes=sample_bytes), names)
    return scored.where((F.col(names[0]) <= LIMITS["poor"]) & (F.col(names[1]) <= LIMITS["toxic"])).drop(*names)
