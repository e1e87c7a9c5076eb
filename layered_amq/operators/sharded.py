"""Sharded layered filters: an independent stack for each shard of the keys.

One shuffle brings a shard's positives and frequent negatives together; all its layers are
built in that task. Probing joins queries with the layers of their shard, and tests bits in
generated code. A shard's filter is bounded by the number of shards, so filters grow with the
cluster and not with one machine.
"""

from __future__ import annotations

from collections.abc import Sequence

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.hashing import digest, shard_of
from ..shipping import ship_package
from .bloom import Bloom
from .layered import LayerSpec, decision

HALF = (1 << 30) - 1


def _bits_of(digests: np.ndarray, n_bits: int, hashes: int) -> np.ndarray:
    h1, h2 = digests & HALF, (digests >> 30) | 1
    return np.stack([(h1 + i * h2) % n_bits for i in range(hashes)], 1)


def build_sharded(positives: DataFrame, frequent: DataFrame, specs: Sequence[LayerSpec], key: str, n_shards: int, family: str = "fast") -> DataFrame:
    """(shard, layer, n_items, n_bits, n_hashes, words): every layer of every shard that has keys."""
    ship_package(positives.sparkSession)
    count = len(specs)

    def dealt(df: DataFrame) -> DataFrame:
        rows = df.select(key).where(F.col(key).isNotNull()).distinct()
        return rows.select(shard_of(F.col(key), n_shards, family).alias("shard"), *[digest(F.col(key), i + 1, family).alias(f"d{i}") for i in range(count)])

    def run(left: pa.Table, right: pa.Table) -> pa.Table:
        sides = [np.stack([t.column(f"d{i}").to_numpy() for i in range(count)], 1) for t in (left, right)]
        shard = (left if left.num_rows else right).column("shard")[0].as_py()
        out = []
        for i, spec in enumerate(specs):
            held = sides[i % 2]
            shape = spec.shape(len(held), i + 1, family)
            bits = np.zeros(-(-shape.n_bits // 64) * 64, np.uint8)
            bits[_bits_of(held[:, i], shape.n_bits, shape.n_hashes).ravel()] = 1
            out.append((shard, i + 1, len(held), shape.n_bits, shape.n_hashes, np.packbits(bits, bitorder="little").view("<i8").tolist()))
            other = sides[1 - i % 2]
            sides[1 - i % 2] = other[bits[_bits_of(other[:, i], shape.n_bits, shape.n_hashes)].all(axis=1)]
        cols = list(zip(*out, strict=True))
        kinds = (pa.int32(), pa.int32(), pa.int64(), pa.int64(), pa.int32(), pa.list_(pa.int64()))
        return pa.table([pa.array(c, k) for c, k in zip(cols, kinds, strict=True)], names=["shard", "layer", "n_items", "n_bits", "n_hashes", "words"])

    return dealt(positives).groupBy("shard").cogroup(dealt(frequent).groupBy("shard")).applyInArrow(run, "shard int, layer int, n_items long, n_bits long, n_hashes int, words array<bigint>")


def _wide(layers: DataFrame, count: int) -> DataFrame:
    """One row for each shard: sizes _m<i> and words _w<i> of its layers."""
    return layers.groupBy("shard").agg(*[e for i in range(1, count + 1) for e in (F.max(F.when(F.col("layer") == i, F.col("n_bits"))).alias(f"_m{i}"), F.first(F.when(F.col("layer") == i, F.col("words")), True).alias(f"_w{i}"))])


def _decided(rows: DataFrame, own: list[str], key: str, specs: Sequence[LayerSpec], family: str) -> DataFrame:
    shapes = [Bloom(F.col(f"_m{i}"), s.n_hashes, i, family) for i, s in enumerate(specs, 1)]
    none = F.struct(F.lit(False).alias("accepted"), F.lit(0).alias("layers_probed"), F.lit(0).alias("decided_by"))
    d = F.when(F.col("_m1").isNull(), none).otherwise(decision(F.col(key), shapes, [F.col(f"_w{i}") for i in range(1, len(specs) + 1)], F.col("_g")))
    return rows.withColumn("_d", d).select(*own, "_d.accepted", "_d.layers_probed", "_d.decided_by")


def probe_sharded_stack(df: DataFrame, key: str, layers: DataFrame, specs: Sequence[LayerSpec], n_shards: int, family: str = "fast") -> DataFrame:
    """Adds accepted, layers_probed, decided_by. A shard without a filter accepts nothing.

    Queries move only by shard; hot shards of the query side are split by the engine's skew rule.
    """
    rows = df.withColumn("shard", shard_of(F.col(key), n_shards, family)).withColumn("_g", digest(F.col(key), 1, family)).join(_wide(layers, len(specs)).hint("shuffle_hash"), "shard", "left")
    return _decided(rows, df.columns, key, specs, family)


def probe_colocated(df: DataFrame, key: str, layers: DataFrame, specs: Sequence[LayerSpec], family: str = "fast") -> DataFrame:
    """As probe_sharded_stack, for a log and layers that are stored bucketed by `shard`: the join needs no exchange of either."""
    rows = df.withColumn("_g", digest(F.col(key), 1, family)).join(_wide(layers, len(specs)).hint("shuffle_hash"), "shard", "left")
    return _decided(rows, df.columns, key, specs, family)
