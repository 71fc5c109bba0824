"""Vectorised work on the bytes of Arrow string columns.

A word is a longest run of bytes above 0x20 (ASCII white space and controls separate words). All hashes are 64-bit and
depend on content alone, so that every task on every executor computes the same ones. Null text counts as empty text.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

SLICE_BYTES = 1 << 20
#: What Spark sends to a Python worker at once; its default of 64 MB is held twice or more on either side of the pipe.
BATCH_BYTES, _BATCH, _DEFAULT = 4 << 20, "spark.sql.execution.arrow.maxBytesPerBatch", 64 << 20
_BASE = np.uint64(0x9E3779B97F4A7C15 | 1)
_BASE_INVERSE = np.uint64(pow(int(_BASE), -1, 1 << 64))
U = np.uint64


def small_batches(spark: SparkSession) -> None:
    """Bounds the batches of text by `BATCH_BYTES`, as rows of text have no size of their own; a session that set another bound keeps it."""
    if spark.conf.get(_BATCH).rstrip("b") == str(_DEFAULT):
        spark.conf.set(_BATCH, str(BATCH_BYTES))


def small_side(df: DataFrame, most: int = 500_000) -> DataFrame:
    """df as the side of a join that is broadcast where it has at most `most` short rows, so that texts on the other side stay
    where they are; beyond that as it is, and both sides are shuffled."""
    return F.broadcast(df) if df.limit(most + 1).count() <= most else df


def raw(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Bytes of a string column and the offsets of its rows in them."""
    if column.null_count:
        column = column.fill_null("")
    wide = column.cast(pa.large_string())
    offsets = np.frombuffer(wide.buffers()[1], dtype=np.int64)[wide.offset : wide.offset + len(wide) + 1]
    data = np.frombuffer(wide.buffers()[2], dtype=np.uint8) if wide.buffers()[2] is not None else np.empty(0, np.uint8)
    first = offsets[0] if len(offsets) else 0
    return data[first : offsets[-1]] if len(wide) else data[:0], offsets - first


def slices(batches: Iterator[pa.RecordBatch], text: int = 1, most: int = SLICE_BYTES) -> Iterator[pa.RecordBatch]:
    """The same rows in batches of about `most` bytes of text, so that numpy temporaries stay small; a longer text is alone."""
    for batch in batches:
        if not batch.num_rows:
            continue
        lengths = batch.column(text).cast(pa.large_string())
        offsets = np.frombuffer(lengths.buffers()[1], dtype=np.int64)[lengths.offset : lengths.offset + len(lengths) + 1]
        at = 0
        while at < batch.num_rows:
            end = max(at + 1, int(np.searchsorted(offsets, offsets[at] + most, "right")) - 1)
            end = min(end, batch.num_rows)
            yield batch.slice(at, end - at)
            at = end


@lru_cache(maxsize=4)
def _powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    up, down = np.full(n, _BASE, U), np.full(n, _BASE_INVERSE, U)
    up[0] = down[0] = 1
    return np.cumprod(up), np.cumprod(down)


def powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    """Powers of the hash base and of its inverse modulo 2**64."""
    size = 1 << max(12, (n - 1).bit_length())
    up, down = _powers(size)
    return up[:n], down[:n]


def mix(x: np.ndarray) -> np.ndarray:
    """The finaliser of splitmix64."""
    x = (x ^ (x >> U(30))) * U(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> U(27))) * U(0x94D049BB133111EB)
    return x ^ (x >> U(31))


def word_bounds(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Start and end of each word, and the index of the first word of each row (with one more for the end)."""
    if not len(data):
        return np.empty(0, np.int64), np.empty(0, np.int64), np.zeros(len(offsets), np.int64)
    solid = data > 32
    before = np.empty_like(solid)
    before[0] = False
    before[1:] = solid[:-1]
    cuts = offsets[:-1][offsets[:-1] < len(data)]
    before[cuts] = False
    starts = np.flatnonzero(solid & ~before)
    after = np.empty_like(solid)
    after[-1] = False
    after[:-1] = solid[1:]
    after[cuts[cuts > 0] - 1] = False
    ends = np.flatnonzero(solid & ~after) + 1
    return starts, ends, np.searchsorted(starts, offsets)


def span_hash(data: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """64-bit hash of each byte span."""
    if not len(starts):
        return np.empty(0, U)
    up, down = powers(len(data) + 1)
    total = np.zeros(len(data) + 1, U)
    terms = total[1:]  # in place: fresh pages cost more than the sums
    terms[:] = data
    terms += U(1)
    terms *= up[:-1]
    np.cumsum(terms, out=terms)
    return mix((total[ends] - total[starts]) * down[starts] + (ends - starts).astype(U) * U(0xD6E8FEB86659FD93))


def window_hash(words: np.ndarray, first: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray]:
    """Hash of each run of n words that stays in its row, and its first word. A row of fewer words has one run of all."""
    counts = np.diff(first)
    runs = np.maximum(counts - n + 1, (counts > 0).astype(np.int64))
    if not runs.any():
        return np.empty(0, U), np.empty(0, np.int64)
    at = np.arange(runs.sum()) + np.repeat(first[:-1] - np.cumsum(runs) + runs, runs)
    size = np.repeat(np.minimum(counts, n), runs)
    total = np.zeros(len(at), U)
    for j in range(n):
        word = words[np.minimum(at + j, len(words) - 1)] * U((2 * j + 1) * 0x9FB21C651E98DF25 & (2**64 - 1))
        word[size <= j] = 0
        total += word
    return mix(total + size.astype(U)), at
