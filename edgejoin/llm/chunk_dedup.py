"""Substring dedup by content-defined chunks.

A gear hash rolls over the bytes of a text: each byte adds its random 32-bit word to the doubled hash, so the hash holds
the last 32 bytes. A chunk ends where the top bits of the hash are zero, `smallest` bytes after its start at the earliest
and `largest` at the latest. As the cuts follow content, an insertion moves the cuts near it only. Chunks are told apart
by a 128-bit digest; of equal chunks the one of the smallest (doc_id, chunk_no) is the keeper.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from edgejoin.llm.packed import Step, shuffled
from edgejoin.llm.text import raw, small_batches

SMALLEST, BITS, LARGEST = 64, 5, 1024
WINDOW = 32
_GEAR = np.random.Generator(np.random.PCG64(20_240_229)).integers(0, 1 << 32, 256, dtype=np.uint32)
SCHEMA = "doc_id bigint, chunk_no int, start bigint, length int, keeper_doc_id bigint, keeper_chunk_no int, copies bigint"


def gear(data: np.ndarray) -> np.ndarray:
    """The rolling hash after each byte: five doublings of the window give all 32 terms."""
    h = _GEAR[data]
    for step in (1, 2, 4, 8, 16):
        if len(h) > step:
            moved = h.copy()
            moved[step:] += h[:-step] << np.uint32(step)
            h = moved
    return h


def cut_points(data: np.ndarray, offsets: np.ndarray, smallest: int = SMALLEST, bits: int = BITS, largest: int = LARGEST) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Row, start and end of every chunk. `smallest` of 32 or more keeps the window inside the chunk's own text."""
    if smallest < WINDOW:
        raise ValueError(f"smallest must be at least the gear window, {WINDOW}")
    marks = np.flatnonzero(gear(data) >> np.uint32(32 - bits) == 0) + 1
    where = np.searchsorted(marks, offsets).tolist()
    rows, starts, marks = [], [], marks.tolist()
    bounds = offsets.tolist()
    for row in range(len(bounds) - 1):
        start, end = bounds[row], bounds[row + 1]
        if start == end:
            continue
        rows.append(row)
        starts.append(start)
        for mark in marks[where[row] : where[row + 1]]:
            if mark - start < smallest:
                continue
            while mark - start > largest:
                start += largest
                rows.append(row)
                starts.append(start)
            if smallest <= mark - start and mark < end:
                start = mark
                rows.append(row)
                starts.append(start)
        while end - start > largest:
            start += largest
            rows.append(row)
            starts.append(start)
    row, start = np.array(rows, np.int64), np.array(starts, np.int64)
    end = np.append(start[1:], len(data)) if len(start) else start
    return row, start, np.minimum(end, offsets[1:][row])


def _block(smallest: int, bits: int, largest: int):
    def block(batch: pa.RecordBatch) -> list[np.ndarray]:
        data, offsets = raw(batch.column(1))
        row, start, end = cut_points(data, offsets, smallest, bits, largest)
        view, digest = memoryview(np.ascontiguousarray(data)), xxhash.xxh3_128_digest
        ids = batch.column(0).to_numpy(zero_copy_only=False)
        number = np.arange(len(row)) - np.searchsorted(row, row, "left")
        # A short closing chunk has the digest of itself with the chunk before it; the seed keeps that from being any chunk's own.
        ending = (end - start < smallest) & (number > 0)
        since = np.where(ending, np.append(0, start[:-1])[: len(start)], start)
        both = np.frombuffer(b"".join([digest(view[a:b], seed) for a, b, seed in zip(since.tolist(), end.tolist(), ending.tolist())]), dtype="<u8").reshape(-1, 2)
        return [both[:, 0], both[:, 1], ids[row], number, start - offsets[row], end - start]

    return block


def repeated_chunks(docs: DataFrame, smallest: int = SMALLEST, bits: int = BITS, largest: int = LARGEST) -> DataFrame:
    """Every occurrence of a chunk that occurs more than once, the keeper's own among them.

    docs: doc_id, text; other columns are not read. Rows: doc_id, chunk_no, start and length in bytes of UTF-8, the
    keeper's doc_id and chunk_no, and the number of occurrences. A null or empty text has no chunks; a row with a null
    doc_id is left out; repeated rows count as copies of each other; of an empty table the result is empty. The end of a
    text closes its last chunk, however short. One under `smallest` bytes repeats where it is the whole text in both places,
    or where the chunks before it are equal too: its cut is not one of content, and a lone "." at two ends is no passage.
    """

    def group(a, b, doc, number, start, length):
        order = np.lexsort((number, doc, b, a))
        x, y = a[order], b[order]
        new = np.ones(len(x), bool)
        new[1:] = (x[1:] != x[:-1]) | (y[1:] != y[:-1])
        head = np.flatnonzero(new)
        run = np.cumsum(new) - 1
        copies = np.diff(np.append(head, len(x)))
        keep = copies[run] > 1
        pick, keeper = order[keep], order[head[run[keep]]]
        return {
            "doc_id": doc[pick], "chunk_no": number[pick], "start": start[pick], "length": length[pick],
            "keeper_doc_id": doc[keeper], "keeper_chunk_no": number[keeper], "copies": copies[run[keep]].astype(np.int64),
        }

    source = docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), F.col("text").cast("string").alias("text")).where("doc_id is not null and length(text) > 0")
    return shuffled(source, _block(smallest, bits, largest), [Step(["<u8", "<u8", "<i8", "<i4", "<i8", "<i4"], group)], SCHEMA)


def without_repeats(docs: DataFrame, smallest: int = SMALLEST, bits: int = BITS, largest: int = LARGEST) -> DataFrame:
    """doc_id and text of each document less its repeated chunks that are not keepers; cut inside a character, the character goes.

    Texts without a repeated chunk come back as they are. Rows with a null doc_id or text are left out.
    """
    lost = repeated_chunks(docs, smallest, bits, largest).where("keeper_doc_id <> doc_id or keeper_chunk_no <> chunk_no")
    spans = lost.groupBy("doc_id").agg(F.array_sort(F.collect_list(F.struct("start", "length"))).alias("spans"))
    source = docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), F.col("text").cast("string").alias("text")).where("doc_id is not null and text is not null")

    small_batches(docs.sparkSession)

    def rest(batches):
        for batch in batches:
            texts = []
            for text, spans in zip(batch.column("text").to_pylist(), batch.column("spans").to_pylist()):
                if spans:
                    data, out, at = text.encode(), [], 0
                    for span in spans:
                        out.append(data[at : span["start"]])
                        at = span["start"] + span["length"]
                    text = b"".join([*out, data[at:]]).decode("utf-8", "ignore")
                texts.append(text)
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(texts, pa.string())], names=["doc_id", "text"])

    return source.join(spans, "doc_id", "left").mapInArrow(rest, "doc_id bigint, text string")


def op1_chunk_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return repeated_chunks(spark.read.parquet(f"{sf_dir}/documents.parquet"))


QUERIES = {"op1_chunk_dedup": op1_chunk_dedup}
ORACLE: dict[str, str] = {}
