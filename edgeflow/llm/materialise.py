"""Training order on disk: a keyed permutation gives every sequence a global slot, shards hold slots in fixed strides.

A Feistel network over the smallest even number of bits that can number all
sequences is a bijection; numbers beyond the last sequence are walked on until
they fall inside (cycle-walking), so slots are a permutation of 0..N-1 that
every task can compute alone. Shard s holds slots s * per_shard and up, one
record of `stride` bytes each, so slot k of a shard is at byte k * stride and
a reader resumes anywhere.

Record: doc_id (int64), start (int64), length (uint32), then `window` 16-bit
ids padded with 0, all little-endian. A null doc_id is written as -2^63.
"""

from __future__ import annotations

import uuid
import zlib

import numpy as np
import pyarrow as pa
import zstandard
from pyarrow import fs
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .packing import END_ID, token_batches
from .scratch import Scratch
from .words import U64, batched, mix

HEAD = np.dtype([("doc_id", "<i8"), ("start", "<i8"), ("length", "<u4")])
NO_ID, ROUNDS = -(2**63), 6


def stride_of(window: int) -> int:
    return HEAD.itemsize + 2 * window


def slots(numbers: np.ndarray, total: int, key: int) -> np.ndarray:
    """The permutation of 0..total-1 that the key names, at some numbers."""
    half = U64(max(1, -(-max(1, int(total - 1).bit_length()) // 2)))
    mask = (U64(1) << half) - U64(1)
    keys = mix(np.arange(ROUNDS, dtype=U64) + U64((key * 0x9E3779B97F4A7C15) & (2**64 - 1)))

    def network(x: np.ndarray) -> np.ndarray:
        left, right = x >> half, x & mask
        for k in keys:
            left, right = right, left ^ (mix(right + k) & mask)
        return left << half | right

    out = network(numbers.astype(U64))
    while (beyond := np.flatnonzero(out >= U64(total))).size:
        out[beyond] = network(out[beyond])
    return out.astype(np.int64)


def _write(root: str, window: int, per_shard: int):
    stride = stride_of(window)

    def run(batches):
        store, base = fs.FileSystem.from_uri(root)
        store.create_dir(base, recursive=True)
        shard, out, name = None, None, None

        def close():
            if out is not None:  # whole shards only ever appear under their name, whichever attempt ends first
                out.close()
                store.move(f"{base}/{name}", f"{base}/shard-{shard:08d}.bin")

        for batch in batches:
            slot = batch.column(0).to_numpy()
            own, numbers = slot // per_shard, slot % per_shard
            flat = np.frombuffer(b"".join(map(zstandard.ZstdDecompressor().decompress, batch.column(1).to_pylist())), np.uint8).reshape(batch.num_rows, stride).copy()
            body = flat[:, HEAD.itemsize :].reshape(batch.num_rows, 2, window)
            flat[:, HEAD.itemsize :] = body.transpose(0, 2, 1).reshape(batch.num_rows, 2 * window)
            raw = memoryview(flat.reshape(-1))
            cuts = [0, *(np.flatnonzero(own[1:] != own[:-1]) + 1).tolist(), len(own)]
            for a, b in zip(cuts, cuts[1:]):
                if own[a] != shard:
                    close()
                    shard = int(own[a])
                    name = f".{shard}-{uuid.uuid4().hex}"
                    out = store.open_output_stream(f"{base}/{name}")
                out.write(raw[a * stride : b * stride])
            head = np.ndarray((batch.num_rows,), HEAD, raw, 0, (stride,))
            ends = np.arange(batch.num_rows) * stride + HEAD.itemsize + 2 * head["length"].astype(np.int64)
            crc = [zlib.crc32(raw[i * stride + HEAD.itemsize : e]) for i, e in enumerate(ends.tolist())]
            doc = head["doc_id"].astype(np.int64)
            columns = [slot, own, numbers * stride, doc, head["start"].astype(np.int64), head["length"].astype(np.int64), np.array(crc, np.int64)]
            yield pa.RecordBatch.from_arrays([pa.array(c, mask=c == NO_ID if c is doc else None) for c in columns], ["slot", "shard", "byte", "doc_id", "start", "length", "ids_crc32"])
        close()

    return run


def materialise(docs: DataFrame, root: str, *, window: int = 512, per_shard: int = 32_768, key: int = 1, vocabulary: str | None = None, scratch: Scratch | None = None) -> DataFrame:
    """slot, shard, byte, doc_id, start, length, ids_crc32: what was written under `root`, one row per sequence.

    The documents of a scan task follow each other, each with an end id (null
    texts are empty), and are cut into sequences of `window` ids; only a
    task's last one is padded. doc_id and start tell where in which document
    a sequence begins. Repeated and null doc_ids are documents of their own;
    other columns than doc_id and text are not read; no documents give no
    records. The order before the permutation is that of the scan.
    """
    spark = docs.sparkSession
    scratch = scratch or Scratch(spark, "materialise")
    width = 2 * window

    def numbered(batches):
        part, number, rest = TaskContext.get().partitionId(), 0, b""
        open_ids, open_begins = [], np.zeros(0, np.int64)  # the documents that the rest has parts of, and where they begin relative to it

        def table(data: bytes, count: int, ids: list, begins: np.ndarray) -> pa.RecordBatch:
            at = np.arange(count) * window
            which = np.searchsorted(begins, at, "right") - 1
            cut = [data[i * width : (i + 1) * width] for i in range(count)]
            columns = [pa.array(np.full(count, part, np.int64)), pa.array(np.arange(number, number + count)), pa.array([ids[w] for w in which], pa.int64()), pa.array(at - begins[which]), pa.array([len(c) // 2 for c in cut], pa.int64()), pa.array(cut, pa.binary())]
            return pa.RecordBatch.from_arrays(columns, ["part", "number", "doc_id", "start", "length", "ids"])

        for batch in token_batches(vocabulary, END_ID, False)(batches):
            own = batch.column(1).to_pylist()
            ids = [*open_ids, *batch.column(0).to_pylist()]
            begins = np.concatenate((open_begins, len(rest) // 2 + np.cumsum([0, *(len(x) // 2 for x in own)])[:-1])).astype(np.int64)
            data = rest + b"".join(own)
            count = len(data) // width
            if count:
                yield table(data, count, ids, begins)
            first = max(0, int(np.searchsorted(begins, count * window, "right")) - 1)
            number, rest = number + count, data[count * width :]
            open_ids, open_begins = ids[first:], begins[first:] - count * window
        if rest:
            yield table(rest, 1, open_ids, open_begins)

    held = docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string")).transform(batched, numbered, "part long, number long, doc_id long, start long, length long, ids binary")
    held.write.mode("overwrite").option("compression", "zstd").option("parquet.compression.codec.zstd.level", "9").parquet(scratch.path("tokens"))
    held = spark.read.schema(held.schema).parquet(scratch.path("tokens"))
    parts = held.groupBy("part").agg(F.count("*").alias("n")).orderBy("part").collect()  # a number for each task of the scan
    begin = dict(zip([r["part"] for r in parts], np.concatenate(([0], np.cumsum([r["n"] for r in parts])))[:-1].tolist())) if parts else {}
    total = sum(r["n"] for r in parts)
    if not total:
        return spark.createDataFrame([], "slot long, shard long, byte long, doc_id long, start long, length long, ids_crc32 long")
    first = spark.sparkContext.broadcast(begin)

    def records(batches):
        squeeze = zstandard.ZstdCompressor(level=9).compress
        # low bytes first, then high ones: that is how 16-bit ids compress well

        def planes(ids: bytes) -> bytes:
            return np.frombuffer(ids + bytes(width - len(ids)), np.uint8).reshape(window, 2).T.tobytes()

        for batch in batches:
            part, number, doc, start, length = (batch.column(i).to_pylist() for i in range(5))
            slot = slots(np.array([first.value[p] + k for p, k in zip(part, number)], np.int64), total, key)
            head = np.array([(NO_ID if d is None else d, s, n) for d, s, n in zip(doc, start, length)], HEAD)
            out = [squeeze(h.tobytes() + planes(ids)) for h, ids in zip(head, batch.column(5).to_pylist())]
            yield pa.RecordBatch.from_arrays([pa.array(slot), pa.array(out, pa.binary())], ["slot", "record"])

    shards = -(-total // per_shard)
    # ranges of slots, one a shard: every partition is a shard, and every shard but the last has as many records
    dealt = held.transform(batched, records, "slot long, record binary").repartitionById(shards, F.floor(F.col("slot") / per_shard).cast("int")).sortWithinPartitions("slot")
    done = dealt.transform(batched, _write(root, window, per_shard), "slot long, shard long, byte long, doc_id long, start long, length long, ids_crc32 long")
    return scratch.save(done, "manifest")


def read_slots(root: str, first: int, count: int, *, window: int = 512, per_shard: int = 32_768) -> list[tuple[int | None, int, np.ndarray]]:
    """(doc_id, start, ids) of `count` slots from `first` on, read in order; ends at the last slot."""
    store, base = fs.FileSystem.from_uri(root)
    stride, out = stride_of(window), []
    while count > 0:
        shard, at = divmod(first, per_shard)
        path = f"{base}/shard-{shard:08d}.bin"
        if store.get_file_info(path).type == fs.FileType.NotFound:
            break
        with store.open_input_file(path) as f:
            f.seek(at * stride)
            raw = f.read(min(count, per_shard - at) * stride)
        for i in range(0, len(raw), stride):
            head = np.frombuffer(raw, HEAD, 1, i)[0]
            ids = np.frombuffer(raw, "<u2", int(head["length"]), i + HEAD.itemsize)
            out.append((None if head["doc_id"] == NO_ID else int(head["doc_id"]), int(head["start"]), ids))
        got = len(raw) // stride
        if not got:
            break
        first, count = first + got, count - got
    return out


def into_scratch(spark: SparkSession, docs: DataFrame, **options) -> tuple[str, DataFrame]:
    """Materialises under the shared folder: (root, manifest)."""
    scratch = Scratch(spark, "materialise")
    root = scratch.path("shards")
    root = root if "://" in root or root.startswith("/") is False else f"file://{root}"
    return root, materialise(docs, root, scratch=scratch, **options)
