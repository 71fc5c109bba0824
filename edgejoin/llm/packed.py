"""Shuffles of millions of small records as few binary rows.

Map tasks sort the records of a block by bucket and send one row of column buffers for each bucket; a reduce group
concatenates the buffers of its bucket and works on numpy arrays. What it makes may be scattered again at once, for a
further step by another key. Spark moves, spills and recomputes ordinary rows, so a lost executor costs what it costs any
shuffle. There are as many buckets as `spark.sql.shuffle.partitions` says, and more where a bucket would stand for over
`BUCKET_BYTES` of input files.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from edgejoin.functions.session import partitions
from edgejoin.llm.text import slices, small_batches

BUCKET_BYTES = 4 << 20


def buckets_of(df: DataFrame) -> int:
    """By Spark's own estimate of the bytes of df, which for tables is that of their files; rows of the driver have none."""
    size = int(str(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))
    return max(partitions(df.sparkSession), -(-size // BUCKET_BYTES) if size < 1 << 60 else 0)


def bucket_of(keys: np.ndarray, buckets: int) -> np.ndarray:
    return ((keys >> np.uint64(32)) * np.uint64(buckets) >> np.uint64(32)).astype(np.uint16 if buckets < 65536 else np.int32)


@dataclass(frozen=True)
class Step:
    """A shuffle of records whose columns have the dtypes, and what is made of those of each bucket.

    The first column is the uint64 key that chooses the bucket; keyed: whether group gets it, else it gets the others alone.
    runs: so many last columns say whose a record is; they are sent once for all neighbouring records of one owner. group:
    from the concatenated columns to the record columns of the next step, or in the last step to a dict of result columns.
    """

    dtypes: list[str]
    group: Callable
    runs: int = 0
    keyed: bool = True

    @property
    def sent(self) -> list[str]:
        return [*self.dtypes[not self.keyed :], *(["<u4"] if self.runs else [])]

    @property
    def fields(self) -> list[str]:
        return ["bucket", *(f"c{i}" for i in range(len(self.sent)))]

    @property
    def schema(self) -> str:
        return "bucket int, " + ", ".join(f"{n} binary" for n in self.fields[1:])

    def scattered(self, columns: list[np.ndarray], buckets: int) -> list[pa.Array]:
        """A row for each bucket that has any of the records."""
        own = len(self.dtypes) - self.runs
        b = bucket_of(columns[0], buckets)
        order = np.argsort(b, kind="stable")
        used, begins, sizes = np.unique(b[order], return_index=True, return_counts=True)
        ends = begins + sizes
        bounds = [(begins, ends)] * own
        columns = [np.ascontiguousarray(c[order], dtype=k) for c, k in zip(columns, self.dtypes)]
        if self.runs:
            fresh = np.zeros(len(order), bool)
            fresh[begins] = True
            for c in columns[own:]:
                fresh[1:] |= c[1:] != c[:-1]
            at = np.flatnonzero(fresh)
            columns[own:] = [*(c[at] for c in columns[own:]), np.diff(at, append=len(order)).astype("<u4")]
            bounds += [(np.searchsorted(at, begins), np.searchsorted(at, ends))] * (self.runs + 1)
        arrays = [pa.array(used.astype(np.int32))]
        for column, (first, last) in list(zip(columns, bounds))[not self.keyed :]:
            arrays.append(pa.array([column[i:j].tobytes() for i, j in zip(first.tolist(), last.tolist())], pa.binary()))
        return arrays

    def gathered(self, table: pa.Table):
        columns = [np.concatenate([np.frombuffer(_bytes(chunk), kind) for chunk in table.column(name).chunks]) for name, kind in zip(self.fields[1:], self.sent)]
        if self.runs:
            last = -self.runs - 1
            columns = [*columns[:last], *(np.repeat(c, columns[-1]) for c in columns[last:-1])]
        return self.group(*columns)


def _bytes(chunk: pa.BinaryArray) -> memoryview:
    """What the values of a binary array hold, end to end."""
    offsets = np.frombuffer(chunk.buffers()[1], np.int32)[chunk.offset : chunk.offset + len(chunk) + 1]
    return memoryview(chunk.buffers()[2])[offsets[0] : offsets[-1]]


def shuffled(df: DataFrame, block: Callable[[pa.RecordBatch], list[np.ndarray]], steps: list[Step], schema: str) -> DataFrame:
    """Rows of `schema` that the last of the steps makes. df: the columns that block reads, a text second. block: the record
    columns of a batch for the first step."""
    small_batches(df.sparkSession)
    buckets = buckets_of(df)

    def scatter(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches):
            columns = block(batch)
            if len(columns[0]):
                yield pa.RecordBatch.from_arrays(steps[0].scattered(columns, buckets), names=steps[0].fields)

    def gather(step: Step, following: Step | None) -> Callable[[pa.Table], pa.Table]:
        def one(table: pa.Table) -> pa.Table:
            made = step.gathered(table)
            return pa.table(made) if following is None else pa.table(following.scattered(made, buckets), names=following.fields)

        return one

    out = df.mapInArrow(scatter, steps[0].schema)
    for step, following in zip(steps, [*steps[1:], None]):
        out = out.groupBy("bucket").applyInArrow(gather(step, following), schema if following is None else following.schema)
    return out
