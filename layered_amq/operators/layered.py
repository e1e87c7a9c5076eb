"""Layered filters: build, probe, insert, delete, store, shards.

Layer 1 holds all positives. The frequent negatives that it accepts go to layer 2, the
positives that layer 2 accepts to layer 3, and so on. A key is decided by the first layer that
rejects it: a positive layer says no, a negative one yes; what none rejects is accepted.
Positives are never rejected, as each walks at a probe the way it walked when layers were built.
"""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass, replace

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.hashing import digest
from ..functions.metrics import check_layers
from .bloom import LEAST_BITS, LITERAL_BYTES, Bloom, bloom_of_digests, build_bloom, contains, contains_digest, contains_each, counting_rows, counting_update, merge, plan_bloom, positions_in, probe_bloom, words_literal


#: Survivors of either side up to which the rest of a stack is built on the driver: at most a few MB of digests.
LOCAL_KEYS = 100_000


@dataclass(frozen=True)
class LayerSpec:
    """How a layer is sized: whole bits for each item and a number of hashes, or a rate."""

    bits_per_item: int | None = None
    n_hashes: int | None = None
    rate: float | None = None

    @property
    def share(self) -> float:
        """The planned share of the other side's keys that pass."""
        return self.rate if self.rate is not None else 2.0 ** (-self.bits_per_item * 0.6931471805599453)

    def shape(self, n_items: int, seed: int, family: str) -> Bloom:
        if self.bits_per_item is None:
            return plan_bloom(n_items, rate=self.rate, seed=seed, family=family)
        return Bloom(max(LEAST_BITS, self.bits_per_item * n_items), self.n_hashes, seed, family)


@dataclass(frozen=True)
class LayeredFilter:
    layers: tuple[Bloom, ...]

    @property
    def rates(self) -> list[float]:
        return [f.rate for f in self.layers]

    @property
    def n_bits(self) -> int:
        return sum(f.n_bits for f in self.layers)

    @property
    def bits_per_key(self) -> float:
        return self.n_bits / max(1, self.layers[0].n_items)

    def describe(self) -> str:
        """Each layer as a certificate: what it rejects is surely not in the set that it holds."""
        kinds = ("positives", "frequent negatives")
        return "\n".join(f"layer {i}: {f.n_items} {kinds[(i - 1) % 2]}, {f.n_bits} bits, {f.n_hashes} hashes, rate {f.rate:.6f}; a rejection is {'no' if i % 2 else 'yes'}" for i, f in enumerate(self.layers, 1))


def specs_of(rates: Sequence[float]) -> list[LayerSpec]:
    return [LayerSpec(rate=a) for a in rates]


def build_layered(positives: DataFrame, frequent: DataFrame, specs: Sequence[LayerSpec], key: str, family: str = "fast", allocation: str = "actual", first_seed: int = 1) -> LayeredFilter:
    """Builds layer by layer over survivors, which shrink by each layer's rate.

    allocation: `actual` sizes a layer by its survivors, `expected` by the planned rates, up
    front. Duplicate and null keys are dropped. A stack ends when no negatives survive a
    positive layer; a later layer without positives stays and rejects everything.
    """
    check_layers(len(specs))
    sides = [positives.select(key).where(F.col(key).isNotNull()).distinct(), frequent.select(key).where(F.col(key).isNotNull()).distinct()]
    held = [s.persist() for s in sides]
    counts = [s.count() for s in sides]
    expected = [float(c) for c in counts]
    layers: list[Bloom] = []
    try:
        for i, spec in enumerate(specs):
            side = i % 2
            if side == 1 and counts[1] == 0:
                break
            if i and max(counts) <= LOCAL_KEYS:
                layers += _finished(sides, key, list(specs), i, counts, expected, family, allocation, first_seed)
                break
            n = counts[side] if allocation == "actual" else round(expected[side])
            shape = spec.shape(n, first_seed + i, family)
            layer = build_bloom(sides[side], key, shape, counts[side])
            layers.append(layer)
            if i + 1 < len(specs):
                passed = surviving(sides[1 - side], key, layer).persist()
                held.append(passed)
                sides[1 - side], counts[1 - side] = passed, passed.count()
                expected[1 - side] *= spec.share
    finally:
        for frame in held:
            frame.unpersist()
    return LayeredFilter(tuple(layers[: len(layers) - (len(layers) % 2 == 0)]))


def _finished(sides: list[DataFrame], key: str, specs: list[LayerSpec], start: int, counts: list[int], expected: list[float], family: str, allocation: str, first_seed: int) -> list[Bloom]:
    """The layers from `start` on, over so few survivors that their digests are built here and not by a job for each layer."""
    rest = range(start, len(specs))
    held = [np.stack([c.to_numpy() for c in s.select(*[digest(F.col(key), first_seed + i, family).alias(f"d{i}") for i in rest]).toArrow().columns], 1) for s in sides]
    out: list[Bloom] = []
    for i in rest:
        side = i % 2
        if side == 1 and not len(held[1]):
            break
        shape = specs[i].shape(len(held[side]) if allocation == "actual" else round(expected[side]), first_seed + i, family)
        layer, bits = bloom_of_digests(held[side][:, i - start], shape)
        out.append(layer)
        other = held[1 - side]
        held[1 - side] = other[bits[positions_in(other[:, i - start], shape)].all(axis=1)]
        expected[1 - side] *= specs[i].share
    return out


def surviving(df: DataFrame, key: str, layer: Bloom) -> DataFrame:
    """Rows whose key a layer accepts."""
    return probe_bloom(df, key, layer, "_ok").where("_ok").drop("_ok")


def _each(layer: Bloom, words: Column):
    return lambda d: contains_each(d, layer, words)


def decision(key: Column, layers: Sequence[Bloom], words: Sequence[Column], first: Column | None = None) -> Column:
    """struct(accepted, layers_probed, decided_by) of a key; decided_by is 0 if no layer rejects it.

    Each layer's hashes stand inside its own branch, so a key pays for the layers that it
    reaches. The first layer's bits are compiled; `first` holds its digest as a column. Of later
    layers, that few negatives reach, digest and bits are a function of one value: one
    expression of all bits would outgrow what is compiled.
    """

    def verdict(accepted: bool, probed: int, by: int) -> Column:
        return F.struct(F.lit(accepted).alias("accepted"), F.lit(probed).alias("layers_probed"), F.lit(by).alias("decided_by"))

    out = verdict(True, len(layers), 0)
    for i in range(len(layers), 0, -1):
        layer, held = layers[i - 1], words[i - 1]
        if i == 1:
            hit = contains_digest(digest(key, layer.seed, layer.family) if first is None else first, layer, held)
        else:
            hit = F.transform(F.array(digest(key, layer.seed, layer.family)), _each(layer, held))[0]
        out = F.when(hit, out).otherwise(verdict(i % 2 == 0, i, i))
    return F.when(key.isNull(), verdict(False, 0, 0)).otherwise(out)


def fits_literal(lf: LayeredFilter) -> bool:
    """Whether all layers together are small enough to travel as literals."""
    return sum(f.n_words for f in lf.layers) * 8 <= LITERAL_BYTES


def words_row(spark: SparkSession, lf: LayeredFilter) -> DataFrame:
    """One row with the words of layer i + 1 in column _w<i>."""
    return spark.createDataFrame([tuple(list(f.words) for f in lf.layers)], ", ".join(f"_w{i} array<bigint>" for i in range(len(lf.layers))))


def probe(df: DataFrame, key: str, lf: LayeredFilter, strategy: str = "auto") -> DataFrame:
    """Adds accepted, layers_probed and decided_by. A null key is never accepted.

    strategy: `literal` puts the words in the plan; `broadcast` joins one row of words; `arrow`
    tests bits with numpy over a broadcast, with digests computed in the engine, and is the
    fastest for filters too large for a literal.
    """
    if strategy == "auto":
        strategy = "literal" if fits_literal(lf) else "arrow"
    head = digest(F.col(key), lf.layers[0].seed, lf.layers[0].family)
    if strategy in ("literal", "broadcast"):
        words = [F.col(f"_w{i}") for i in range(len(lf.layers))]
        rows = df.withColumn("_g", head)
        if strategy == "literal":
            words = [words_literal(f) for f in lf.layers]
        else:
            rows = rows.crossJoin(F.broadcast(words_row(df.sparkSession, lf)))
        out = rows.withColumn("_d", decision(F.col(key), lf.layers, words, F.col("_g")))
        return out.select(*df.columns, "_d.accepted", "_d.layers_probed", "_d.decided_by")
    if strategy == "arrow":
        return _probe_arrow(df, key, lf)
    raise ValueError(f"unknown strategy {strategy!r}")


def predicate(key: Column, lf: LayeredFilter) -> Column:
    """The filter as a boolean expression for WHERE, which can be pushed below joins; for filters small enough to be literals."""
    return decision(key, lf.layers, [words_literal(f) for f in lf.layers])["accepted"]


def _probe_arrow(df: DataFrame, key: str, lf: LayeredFilter) -> DataFrame:
    """Digests as plain longs to Python, the number of the deciding layer back; each layer tests the keys that are left."""
    shapes = [(f.n_bits, f.n_hashes) for f in lf.layers]
    words = df.sparkSession.sparkContext.broadcast([np.array([w & (1 << 64) - 1 for w in f.words], np.uint64) for f in lf.layers])

    @F.pandas_udf("int")
    def decide(*digests: pd.Series) -> pd.Series:
        by = np.zeros(len(digests[0]), np.int32)
        by[digests[0].to_numpy() < 0] = -1
        left = np.flatnonzero(by == 0)
        for i, ((n_bits, n_hashes), held) in enumerate(zip(shapes, words.value, strict=True)):
            d = digests[i].to_numpy()[left]
            h1, h2 = d & ((1 << 30) - 1), (d >> 30) | 1
            hit = np.ones(len(left), bool)
            at = np.arange(len(left))
            for k in range(n_hashes):
                # Only keys whose bits were all set so far are tested further.
                p = (h1[at] + k * h2[at]) % n_bits
                ok = (held[p >> 6] >> (p & 63).astype(np.uint64) & np.uint64(1)).astype(bool)
                hit[at[~ok]] = False
                at = at[ok]
            by[left[~hit]] = i + 1
            left = left[hit]
        return pd.Series(by)

    digests = [F.coalesce(digest(F.col(key), f.seed, f.family), F.lit(-1).cast("long")) for f in lf.layers]
    return _verdict(df.withColumn("_by", decide(*digests)), df.columns, len(lf.layers))


def _verdict(df: DataFrame, own: list[str], layers: int) -> DataFrame:
    """accepted, layers_probed and decided_by of `_by`: the layer that rejects a key, 0 if none does, -1 for a null key."""
    by = F.col("_by")
    return df.select(*own, ((by == 0) | (by > 0) & (by % 2 == 0)).alias("accepted"), F.when(by == 0, F.lit(layers)).otherwise(F.greatest(by, F.lit(0))).alias("layers_probed"), F.greatest(by, F.lit(0)).alias("decided_by"))


def insert(lf: LayeredFilter, positives: DataFrame, key: str) -> LayeredFilter:
    """Adds positives: each is set in the positive layers up to the first negative layer that rejects it."""
    rest = positives.select(key).where(F.col(key).isNotNull()).distinct()
    layers = list(lf.layers)
    for i, layer in enumerate(layers):
        if i % 2 == 0:
            layers[i] = merge(layer, build_bloom(rest, key, replace(layer, words=(), n_items=0)))
        else:
            rest = surviving(rest, key, layer)
    return LayeredFilter(tuple(layers))


@dataclass(frozen=True)
class CountingLayered:
    """A stack whose positive layers are counting tables (p, n), so positives can be deleted."""

    shapes: tuple[Bloom, ...]
    counts: tuple[DataFrame | None, ...]


def counting_layered(lf: LayeredFilter, positives: DataFrame, key: str) -> CountingLayered:
    rest, counts = positives.select(key).where(F.col(key).isNotNull()).distinct(), []
    for i, layer in enumerate(lf.layers):
        if i % 2 == 0:
            counts.append(counting_rows(rest, key, layer))
        else:
            counts.append(None)
            rest = surviving(rest, key, layer)
    return CountingLayered(lf.layers, tuple(counts))


def delete(cl: CountingLayered, gone: DataFrame, key: str) -> CountingLayered:
    """Removes positives that were inserted, along the way they were inserted; negative layers stay."""
    rest, counts = gone.select(key).where(F.col(key).isNotNull()).distinct(), list(cl.counts)
    for i, layer in enumerate(cl.shapes):
        if i % 2 == 0:
            counts[i] = counting_update(counts[i], counting_rows(rest, key, layer, -1))
        else:
            rest = surviving(rest, key, layer)
    return CountingLayered(cl.shapes, tuple(counts))


def freeze(cl: CountingLayered) -> LayeredFilter:
    """The plain filter of what is counted now."""
    layers = []
    for shape, counts in zip(cl.shapes, cl.counts, strict=True):
        if counts is None:
            layers.append(shape)
            continue
        words = [0] * shape.n_words
        rows = counts.selectExpr("CAST(p DIV 64 AS INT) AS word", "shiftleft(1L, CAST(p % 64 AS INT)) AS bit").groupBy("word").agg(F.bit_or("bit").alias("bits"))
        for row in rows.collect():
            words[row.word] = row.bits
        layers.append(replace(shape, words=tuple(words)))
    return LayeredFilter(tuple(layers))


LAYER_SCHEMA = "filter_id string, shard int, layer int, polarity string, rate double, seed int, family string, n_items long, n_bits long, n_hashes int, words array<bigint>"


def layer_rows(spark: SparkSession, lf: LayeredFilter, filter_id: str, shard: int = 0) -> DataFrame:
    """A filter as a table: one row for each layer."""
    rows = [(filter_id, shard, i, "positive" if i % 2 else "negative", f.rate, f.seed, f.family, f.n_items, f.n_bits, f.n_hashes, list(f.words)) for i, f in enumerate(lf.layers, 1)]
    return spark.createDataFrame(rows, LAYER_SCHEMA)


def from_rows(rows: DataFrame, filter_id: str) -> LayeredFilter:
    got = rows.where(F.col("filter_id") == filter_id).orderBy("layer").collect()
    return LayeredFilter(tuple(Bloom(r.n_bits, r.n_hashes, r.seed, r.family, r.n_items, tuple(r.words)) for r in got))
