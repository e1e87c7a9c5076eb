"""Packed exchange: records of fixed width travel as one binary per (batch, bucket).

Millions of small records (a hash, a document, an offset) cost less as a few arrays than as
rows. A batch's records are dealt to buckets by the high bits of their first column; one task
gets all arrays of a bucket and answers with rows of its own.

Records have no nulls; no records make no payload, and an empty frame of payloads has no answers.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

SCHEMA = "bucket int, payload binary"


#: Bytes of input for a bucket, and the range of bucket counts: below, tasks would idle; above, payloads would be single records.
BUCKET_BYTES = 16 << 20
FEWEST, MOST = 128, 1 << 16


def bucket_count(df: DataFrame) -> int:
    """By the estimated size of the input, and at least four for each shuffle partition."""
    size = int(str(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))
    least = max(FEWEST, 4 * int(df.sparkSession.conf.get("spark.sql.shuffle.partitions")))
    return max(least, min(MOST, size // BUCKET_BYTES))


def deal(records: np.ndarray, key: str, buckets: int) -> Iterator[pa.RecordBatch]:
    """Batches of (bucket, payload) of a structured array, by the high bits of an unsigned 64-bit field."""
    if not len(records):
        return
    to = (records[key] >> np.uint64(32)).astype(np.uint64) * np.uint64(buckets) >> np.uint64(32)
    order = np.argsort(to, kind="stable")
    records, to = records[order], to[order]
    cuts = np.flatnonzero(np.diff(to)) + 1
    starts = np.concatenate([[0], cuts])
    ends = np.concatenate([cuts, [len(to)]])
    payload = [_planes(records[a:b]) for a, b in zip(starts, ends, strict=True)]
    yield pa.RecordBatch.from_arrays([pa.array(to[starts].astype(np.int32)), pa.array(payload, pa.binary())], names=["bucket", "payload"])


def _planes(records: np.ndarray) -> bytes:
    """Records byte by byte of all: bytes that are mostly equal lie together, and shrink when shuffled."""
    return records.view(np.uint8).reshape(len(records), records.itemsize).T.tobytes()


def _records(payload, dtype: np.dtype) -> np.ndarray:
    return np.ascontiguousarray(np.frombuffer(payload, np.uint8).reshape(dtype.itemsize, -1).T).reshape(-1).view(dtype)


def gather(df: DataFrame, dtype: np.dtype, answer: Callable[[list[np.ndarray]], Iterator[pa.RecordBatch]], schema: str) -> DataFrame:
    """answer(batches of one bucket) for every bucket."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bucket, held = None, []
        for batch in batches:
            for b, payload in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
                if b != bucket:
                    if held:
                        yield from answer(held)
                    bucket, held = b, []
                held.append(_records(payload.as_buffer(), dtype))
        if held:
            yield from answer(held)

    return df.repartition("bucket").sortWithinPartitions("bucket").mapInArrow(run, schema)
