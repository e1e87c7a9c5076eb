"""A filter of fixed size over 64-bit keys, built where the keys are.

It only saves what needn't be shuffled: beyond what its size suits, more passes, and exact
joins follow everywhere.

Null keys are left out; repeated keys change nothing; without keys the filter has none.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import Broadcast
from pyspark.sql import DataFrame

from ..shipping import ship_package

BITS = 1 << 26
BLOCK = 1 << 16
HASHES = 4


def _positions(keys: np.ndarray, bits: int) -> list[np.ndarray]:
    h = (keys.astype(np.uint64) ^ (keys.astype(np.uint64) >> np.uint64(31))) * np.uint64(0xD6E8FEB86659FD93)
    step = (h >> np.uint64(32)) | np.uint64(1)
    return [(h + np.uint64(i) * step) % np.uint64(bits) for i in range(HASHES)]


def bloom_of(df: DataFrame, column: str, bits: int = BITS) -> tuple[Broadcast, int]:
    """Broadcast bytes of a filter over a long column: bits / 8 of them, whatever the input."""
    ship_package(df.sparkSession)

    def fill(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = np.zeros(bits // 8, np.uint8)
        for batch in batches:
            keys = batch.column(0).to_numpy(zero_copy_only=False).view(np.uint64)
            for p in _positions(keys, bits):
                np.bitwise_or.at(held, (p >> np.uint64(3)).astype(np.int64), np.uint8(1) << (p & np.uint64(7)).astype(np.uint8))
        blocks = held.reshape(-1, BLOCK)
        some = np.flatnonzero(blocks.any(axis=1))
        yield pa.RecordBatch.from_arrays([pa.array(some.astype(np.int32)), pa.array([blocks[i].tobytes() for i in some], pa.binary())], names=["block", "payload"])

    def unite(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict[int, np.ndarray] = {}
        for batch in batches:
            for b, x in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                x = np.frombuffer(x, np.uint8)
                held[b] = held[b] | x if b in held else x
        if held:
            yield pa.RecordBatch.from_arrays([pa.array(list(held), pa.int32()), pa.array([x.tobytes() for x in held.values()], pa.binary())], names=["block", "payload"])

    out = np.zeros((bits // 8 // BLOCK, BLOCK), np.uint8)
    for row in df.select(column).where(f"{column} is not null").mapInArrow(fill, "block int, payload binary").repartition("block").mapInArrow(unite, "block int, payload binary").collect():
        out[row.block] = np.frombuffer(row.payload, np.uint8)
    return df.sparkSession.sparkContext.broadcast(out.tobytes()), bits


def in_bloom(held: bytes, bits: int, keys: np.ndarray) -> np.ndarray:
    table, ok = np.frombuffer(held, np.uint8), np.ones(len(keys), bool)
    for p in _positions(keys.view(np.uint64), bits):
        ok &= (table[(p >> np.uint64(3)).astype(np.int64)] >> (p & np.uint64(7)).astype(np.uint8) & 1).astype(bool)
    return ok
