"""Token counts of whole texts by a public sub-word model, in Arrow batches that return lengths only."""

from __future__ import annotations

from collections.abc import Iterator

from edgeflow import _tokenizer_assets
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .words import batched

#: Bytes of text encoded at once, and characters of a piece of a long text at least.
BATCH_BYTES, PIECE_CHARS = 1_000_000, 50_000
MARK = "▁"

_models: dict[str, tuple] = {}


def _model(path: str):
    """The processor, and whether a single space between other characters is a safe boundary.

    It is if no piece holds a space after another character, spaces are kept
    as they are and each text gets one in front: the part after the boundary
    is then encoded as it is inside the text.
    """
    if path not in _models:
        import sentencepiece

        model = sentencepiece.SentencePieceProcessor(model_file=path)
        from sentencepiece import sentencepiece_model_pb2 as proto

        spec = proto.ModelProto()
        spec.ParseFromString(model.serialized_model_proto())
        norm = spec.normalizer_spec
        safe = norm.name == "identity" and norm.add_dummy_prefix and not norm.remove_extra_whitespaces and not spec.trainer_spec.treat_whitespace_as_suffix
        safe = safe and not any(MARK in p.piece.lstrip(MARK) for p in spec.pieces) and all(p.type != 4 for p in spec.pieces)
        _models[path] = model, safe
    return _models[path]


def pieces(text: str, safe: bool, least: int = PIECE_CHARS) -> Iterator[str]:
    """Parts of a long text whose counts add up; the space at each boundary is the one that the model puts in front."""
    start = 0
    while safe and len(text) - start > 2 * least:
        at = text.find(" ", start + least)
        while at > 0 and (at + 1 >= len(text) or text[at - 1] in " " + MARK or text[at + 1] in " " + MARK):
            at = text.find(" ", at + 1)
        if at < 0:
            break
        yield text[start:at]
        start = at + 1
    yield text[start:]


def batches_of_bytes(parts: Iterator[tuple[int, str]], most: int = BATCH_BYTES) -> Iterator[list[tuple[int, str]]]:
    held, size = [], 0
    for row, part in parts:
        held.append((row, part))
        size += len(part)
        if size >= most:
            yield held
            held, size = [], 0
    if held:
        yield held


def token_counts(docs: DataFrame, *, model: str | None = None, limit: int = 4096) -> DataFrame:
    """doc_id, n_bytes, n_tokens, over_limit: one row per row of `docs` (doc_id, text), whole texts, null as the empty text.

    `model`: path of a model file that every executor can read (default: the installed 32,000-piece vocabulary).
    """
    path = model or _tokenizer_assets.path("piece_bpe_32k.model")

    def run(batches):
        encoder, safe = _model(path)
        for batch in batches:
            text = pc.fill_null(batch.column(1), "")
            counts = [0] * batch.num_rows
            parts = ((row, part) for row, t in enumerate(text.to_pylist()) for part in pieces(t, safe))
            for some in batches_of_bytes(parts):
                for (row, _), ids in zip(some, encoder.encode([p for _, p in some], num_threads=1)):
                    counts[row] += len(ids)
            yield pa.RecordBatch.from_arrays([batch.column(0), pc.binary_length(text).cast(pa.int64()), pa.array(counts, pa.int64())], ["doc_id", "n_bytes", "n_tokens"])

    counted = docs.select("doc_id", F.col("text").cast("string")).transform(batched, run, f"doc_id {docs.schema['doc_id'].dataType.simpleString()}, n_bytes long, n_tokens long")
    return counted.withColumn("over_limit", F.col("n_tokens") > limit)
