"""Vectorised word kernels over Arrow text columns (NumPy, no per-word Python).

Words are runs of bytes that are not ASCII white space. A word's 64-bit hash
is a fixed function of its bytes, the same in every task and run.
"""

from __future__ import annotations

import contextlib
import ctypes
import gc
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame

U64 = np.uint64


def release() -> None:
    """Gives memory that is no longer in use back to the system."""
    gc.collect()
    pa.default_memory_pool().release_unused()
    with contextlib.suppress(OSError, AttributeError):  # other C libraries have no such call
        ctypes.CDLL(None).malloc_trim(0)


def tidy(run):
    """A task's work on batches that leaves little memory behind in its worker."""

    def out(batches):
        try:
            yield from run(batches)
        finally:
            release()

    return out


_SPACE = np.zeros(256, bool)
_SPACE[[9, 10, 11, 12, 13, 32]] = True
_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32
#: Texts are handled in runs of about this many bytes; one longer text is a run of its own.
RUN_BYTES = 500_000


#: Rows of the batches that Spark sends to Python, where the session has the default of ten times as many.
ARROW_ROWS = 1000


def batched(df: DataFrame, run, schema) -> DataFrame:
    """`df` mapped by `run` over Arrow batches of moderate size: whole texts are large rows.

    Plans take the size of batches when they run, so the session's default is lowered and stays so; a size that the user set is kept.
    """
    name = "spark.sql.execution.arrow.maxRecordsPerBatch"
    if df.sparkSession.conf.get(name) == "10000":
        df.sparkSession.conf.set(name, str(ARROW_ROWS))
    return df.mapInArrow(tidy(run), schema)


def mix(x: np.ndarray) -> np.ndarray:
    """A bijective scrambler of 64-bit words (xor-shift-multiply finaliser)."""
    x = x.astype(U64, copy=True)
    x ^= x >> U64(30)
    x *= U64(0xBF58476D1CE4E5B9)
    x ^= x >> U64(27)
    x *= U64(0x94D049BB133111EB)
    x ^= x >> U64(31)
    return x


_WEIGHT = mix(np.arange(1, 65537, dtype=U64) * U64(0x9E3779B97F4A7C15)) | U64(1)


def text_runs(column: pa.Array, lower: bool) -> Iterator[tuple[int, np.ndarray, np.ndarray]]:
    """(first row, bytes, offsets) for runs of consecutive texts; null is the empty text."""
    column = column.combine_chunks() if isinstance(column, pa.ChunkedArray) else column
    column = pc.fill_null(column.cast(pa.large_string()), "")
    offsets = np.frombuffer(column.buffers()[1], np.int64)[column.offset : column.offset + len(column) + 1]
    data = np.frombuffer(column.buffers()[2], np.uint8) if column.buffers()[2] is not None else np.zeros(0, np.uint8)
    row = 0
    while row < len(column):
        end = max(row + 1, int(np.searchsorted(offsets, offsets[row] + RUN_BYTES, "right")) - 1)
        part = data[offsets[row] : offsets[end]]
        yield row, (_LOWER[part] if lower else part), offsets[row : end + 1] - offsets[row]
        row = end


def word_bounds(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(start, end) byte of every word, and the number of words before each text."""
    inside = ~_SPACE[data]
    first = inside.copy()
    first[1:] &= ~inside[:-1]
    heads = offsets[:-1][offsets[:-1] < offsets[1:]]
    first[heads] |= inside[heads]
    last = inside.copy()
    last[:-1] &= ~inside[1:] | first[1:]
    starts, ends = np.flatnonzero(first), np.flatnonzero(last) + 1
    return starts, ends, np.searchsorted(starts, offsets)


#: Bytes of words that are hashed at once; a longer word is hashed piece by piece.
HASH_BYTES = 1_000_000


def _hash_run(data: np.ndarray, starts: np.ndarray, sizes: np.ndarray) -> np.ndarray:
    begin = np.concatenate(([0], np.cumsum(sizes)[:-1]))
    place = np.arange(int(sizes.sum())) - np.repeat(begin, sizes)
    return mix(np.add.reduceat(_weighed(data[place + np.repeat(starts, sizes)], place), begin) + sizes.astype(U64))


def _weighed(own: np.ndarray, place: np.ndarray) -> np.ndarray:
    value = (own.astype(U64) + U64(1)) * _WEIGHT[place & 65535]
    if len(place) and place[-1] > 65535 or place.max(initial=0) > 65535:
        value += mix(place.astype(U64) >> U64(16)) * (place > 65535)
    return value


def _hash_long(data: np.ndarray, start: int, size: int) -> np.ndarray:
    """The same hash of one long word, whose weighed bytes are summed in pieces."""
    total = np.zeros(1, U64)
    for at in range(0, size, HASH_BYTES):
        place = np.arange(at, min(size, at + HASH_BYTES))
        total += np.add.reduce(_weighed(data[start + place[0] : start + place[-1] + 1], place))
    return mix(total + U64(size))


def word_hashes(data: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """A hash of each word, in memory in proportion to the words' number, whatever their bytes."""
    out = np.zeros(len(starts), U64)
    sizes = ends - starts
    upto, row = np.cumsum(sizes), 0
    while row < len(starts):
        end = max(row + 1, int(np.searchsorted(upto, (upto[row - 1] if row else 0) + HASH_BYTES, "right")))
        out[row:end] = _hash_long(data, int(starts[row]), int(sizes[row])) if sizes[row] > HASH_BYTES else _hash_run(data, starts[row:end], sizes[row:end])
        row = end
    return out


def sums_of(mask: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """How many are set in each of some spans, which must not overlap, be empty, or be out of order."""
    if not len(starts):
        return np.zeros(0, np.int64)
    cuts = np.stack((starts, ends), axis=1).reshape(-1)
    return np.add.reduceat(mask, cuts[:-1] if cuts[-1] == len(mask) else cuts, dtype=np.int64)[::2]


def shingles(words: np.ndarray, k: int) -> np.ndarray:
    """Hashes of the k-word windows of one text; with fewer words, the whole sequence as one; none for none."""
    if not len(words):
        return np.zeros(0, U64)
    k = min(k, len(words))
    n = len(words) - k + 1
    total = np.full(n, k, U64)
    for i in range(k):
        total = mix(total * U64(0x9E3779B97F4A7C15) + words[i : i + n])
    return total


def texts_of_words(column: pa.Array, lower: bool) -> Iterator[tuple[int, np.ndarray]]:
    """(row, word hashes) for every text."""
    for row, data, offsets in text_runs(column, lower):
        starts, ends, at = word_bounds(data, offsets)
        hashes = word_hashes(data, starts, ends)
        for i in range(len(offsets) - 1):
            yield row + i, hashes[at[i] : at[i + 1]]


def longs(values: np.ndarray) -> np.ndarray:
    """Unsigned 64-bit hashes as Spark's signed longs."""
    return np.ascontiguousarray(values, U64).view(np.int64)


def list_column(rows: list[np.ndarray], kind: pa.DataType) -> pa.Array:
    offsets = np.concatenate(([0], np.cumsum([len(r) for r in rows], dtype=np.int64)))
    return pa.ListArray.from_arrays(pa.array(offsets, pa.int32()), pa.array(np.concatenate(rows) if rows else np.zeros(0, np.int64), kind))
