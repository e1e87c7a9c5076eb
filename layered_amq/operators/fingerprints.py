"""Flat filters that store fingerprints: quotient, cuckoo, xor.

The quotient filter is kept as relational rows (quotient, remainder, count): membership is the
presence of a fingerprint, deletion a negative count, and no size has to be a power of two.

Stacks of any kind are stored as a table with a row for each shard and layer: all layers of a
shard are built in one task, as displacement and peeling need its keys together, and a probe
brings a shard's queries to its rows. `shards_for` takes the number of shards from the keys.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.hashing import digest, shard_of
from ..shipping import ship_package

# Quotient filters as rows.


def fingerprints(keys: DataFrame, key: str, bits: int, seed: int, family: str = "fast") -> DataFrame:
    return keys.where(F.col(key).isNotNull()).withColumn("_fp", digest(F.col(key), seed, family).bitwiseAND(F.lit((1 << bits) - 1)))


def build_quotient(keys: DataFrame, key: str, bits: int, remainder_bits: int, seed: int = 1, family: str = "fast", sign: int = 1) -> DataFrame:
    """(quotient, remainder, cnt); sign -1 gives the rows of a deletion."""
    rows = fingerprints(keys, key, bits, seed, family)
    parts = rows.select(F.shiftright("_fp", remainder_bits).alias("quotient"), F.col("_fp").bitwiseAND(F.lit((1 << remainder_bits) - 1)).alias("remainder"))
    return parts.groupBy("quotient", "remainder").agg((F.count("*") * sign).alias("cnt"))


def update_quotient(table: DataFrame, change: DataFrame) -> DataFrame:
    """The table after an insertion or deletion; counts of zero go."""
    return table.unionByName(change).groupBy("quotient", "remainder").agg(F.sum("cnt").alias("cnt")).where("cnt > 0")


def probe_quotient(df: DataFrame, key: str, table: DataFrame, bits: int, remainder_bits: int, seed: int = 1, family: str = "fast", out: str = "accepted") -> DataFrame:
    stored = table.select((F.shiftleft("quotient", remainder_bits) + F.col("remainder")).alias("_fp"), F.lit(True).alias("_hit"))
    asked = df.withColumn("_fp", digest(F.col(key), seed, family).bitwiseAND(F.lit((1 << bits) - 1)))
    return asked.join(stored, "_fp", "left").withColumn(out, F.coalesce("_hit", F.lit(False))).select(*df.columns, out)


@dataclass(frozen=True)
class QuotientStack:
    """Layers as frames of distinct fingerprints, with their bits."""

    bits: tuple[int, ...]
    layers: tuple[DataFrame, ...]
    family: str

    def passing(self, df: DataFrame, key: str, layer: int) -> DataFrame:
        rows = df.withColumn("_fp", digest(F.col(key), layer, self.family).bitwiseAND(F.lit((1 << self.bits[layer - 1]) - 1)))
        return rows.join(self.layers[layer - 1], "_fp", "left_semi").drop("_fp")


def build_quotient_stack(positives: DataFrame, frequent: DataFrame, bits: tuple[int, ...], key: str, family: str = "fast") -> QuotientStack:
    sides, layers = [positives.select(key).distinct(), frequent.select(key).distinct()], []
    for i, b in enumerate(bits):
        fps = fingerprints(sides[i % 2], key, b, i + 1, family).select("_fp").distinct()
        layers.append(fps)
        other = QuotientStack(bits, tuple(layers), family)
        sides[1 - i % 2] = other.passing(sides[1 - i % 2], key, i + 1)
    return QuotientStack(tuple(bits), tuple(layers), family)


def probe_quotient_stack(df: DataFrame, key: str, stack: QuotientStack) -> DataFrame:
    """Adds accepted and decided_by, by a left join for each layer."""
    rows = df
    for i, (b, layer) in enumerate(zip(stack.bits, stack.layers, strict=True), 1):
        fp = digest(F.col(key), i, stack.family).bitwiseAND(F.lit((1 << b) - 1))
        rows = rows.withColumn("_fp", fp).join(layer.withColumn(f"_h{i}", F.lit(True)), "_fp", "left").drop("_fp")
    by, accepted = F.lit(0), F.lit(True)
    for i in range(len(stack.bits), 0, -1):
        miss = F.col(f"_h{i}").isNull()
        by, accepted = F.when(miss, i).otherwise(by), F.when(miss, F.lit(i % 2 == 0)).otherwise(accepted)
    return rows.select(*df.columns, accepted.alias("accepted"), by.alias("decided_by"))


# Cuckoo tables.

SLOTS = 4
LOAD = 0.95
SPREAD = 2654435761


def cuckoo_buckets(n: int) -> int:
    """Two more than the load asks for, as few keys fill few buckets unevenly."""
    return math.ceil(n / (SLOTS * LOAD)) + 2


class CuckooTable:
    """Fingerprints in one of two buckets of four slots. Fingerprint 0 is stored as itself; -1 is empty.

    The other bucket of a fingerprint at b is (spread of the fingerprint - b) mod m: the same
    rule leads back, for any number of buckets.
    """

    def __init__(self, n_buckets: int, bits: int):
        self.m, self.bits = n_buckets, bits
        self.slots = np.full((n_buckets, SLOTS), -1, np.int64)
        self.stash: list[tuple[int, int]] = []

    def parts(self, digests: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        d = np.asarray(digests, np.int64)
        fp = d & ((1 << self.bits) - 1)
        b = (d >> 20) % self.m
        return fp, b, (fp * SPREAD % self.m - b) % self.m

    def insert(self, d: int, kicks: int = 500) -> bool:
        fp, b, other = (int(x[0]) for x in self.parts(np.array([d])))
        for k in range(kicks):
            for at in (b, other):
                free = np.flatnonzero(self.slots[at] < 0)
                if len(free):
                    self.slots[at, free[0]] = fp
                    return True
            at, slot = (b, other)[k % 2], k % SLOTS
            fp, self.slots[at, slot] = int(self.slots[at, slot]), fp
            b = (fp * SPREAD % self.m - at) % self.m
            other = (fp * SPREAD % self.m - b) % self.m
        self.stash.append((fp, b))
        return False

    def fill(self, digests: np.ndarray, rounds: int = 4000) -> bool:
        """Insert into an empty table, all at once: in each round keys take free slots of their bucket, then one in each full bucket takes another's slot, which goes on to its other bucket. What wanders on after all rounds is settled one by one, so False means that there is no way to hold all."""
        fp, at, _ = self.parts(digests)
        used, rng = np.zeros(self.m, np.int64), np.random.default_rng(1)
        for k in range(rounds):
            order = np.argsort(at, kind="stable")
            fp, at = fp[order], at[order]
            head = np.append(True, at[1:] != at[:-1])[: len(at)]
            rank = np.arange(len(at)) - np.flatnonzero(head)[np.cumsum(head) - 1] if len(at) else at
            slot = used[at] + rank
            ok = slot < SLOTS
            self.slots[at[ok], slot[ok]] = fp[ok]
            np.add.at(used, at[ok], 1)
            fp, at, rank = fp[~ok], at[~ok], rank[~ok]
            if not len(fp):
                return True
            if k:
                one = np.append(True, at[1:] != at[:-1])
                slot = rng.integers(0, SLOTS, int(one.sum()))
                victim = self.slots[at[one], slot]
                self.slots[at[one], slot] = fp[one]
                fp[one] = victim
            at = (fp * SPREAD % self.m - at) % self.m
        return all(self.settle(int(f), int(b)) for f, b in zip(fp, at, strict=True))

    def settle(self, fp: int, at: int) -> bool:
        """Place a fingerprint by a shortest chain of moves that ends in a free slot; False only if there is none, so that it can't be placed beside the others."""
        front = np.unique([at, (fp * SPREAD % self.m - at) % self.m])
        seen, moved = np.zeros(self.m, bool), np.full(self.m, -1, np.int64)
        seen[front] = True
        while not (free := (self.slots[front] < 0).any(axis=1)).any():
            to = ((self.slots[front] * SPREAD % self.m - front[:, None]) % self.m).ravel()
            here = (front[:, None] * SLOTS + np.arange(SLOTS)).ravel()
            to, here = to[~seen[to]], here[~seen[to]]
            front, one = np.unique(to, return_index=True)
            if not len(front):
                return False
            seen[front], moved[front] = True, here[one]
        end = int(front[np.argmax(free)])
        slot = int(np.flatnonzero(self.slots[end] < 0)[0])
        while moved[end] >= 0:
            b, i = divmod(int(moved[end]), SLOTS)
            self.slots[end, slot] = self.slots[b, i]
            end, slot = b, i
        self.slots[end, slot] = fp
        return True

    def delete(self, d: int) -> bool:
        fp, b, other = (int(x[0]) for x in self.parts(np.array([d])))
        for at in (b, other):
            hit = np.flatnonzero(self.slots[at] == fp)
            if len(hit):
                self.slots[at, hit[0]] = -1
                return True
        return False

    def contains(self, digests: np.ndarray) -> np.ndarray:
        fp, b, other = self.parts(digests)
        return (self.slots[b] == fp[:, None]).any(axis=1) | (self.slots[other] == fp[:, None]).any(axis=1)

    @property
    def load(self) -> float:
        return float((self.slots >= 0).sum() / self.slots.size)


def build_cuckoo(digests: np.ndarray, bits: int, n_buckets: int | None = None) -> CuckooTable:
    """A table of all digests; on failure it grows by 5 % and starts again."""
    m = n_buckets or cuckoo_buckets(len(digests))
    while True:
        table = CuckooTable(m, bits)
        if table.fill(np.asarray(digests, np.int64)):
            return table
        m = max(m + 1, math.ceil(m * 1.05))


class XorTable:
    """Static: the fingerprint of a key is the xor of three cells, found by peeling."""

    def __init__(self, digests: np.ndarray, bits: int):
        self.bits, self.n = bits, len(digests)
        keys = np.unique(np.asarray(digests, np.uint64))
        for seed in range(100):
            self.seed = seed
            self.block = max(1, math.ceil((1.23 * len(keys) + 32) / 3))
            if (order := self._peel(keys)) is not None:
                break
        else:
            raise RuntimeError("no seed peels")
        self.cells = np.zeros(3 * self.block, np.int64)
        fp, cells = self._parts(keys)
        for k, at in reversed(order):
            self.cells[at] = fp[k] ^ self.cells[cells[k, 0]] ^ self.cells[cells[k, 1]] ^ self.cells[cells[k, 2]] ^ self.cells[at]

    def _parts(self, keys: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        h = (keys + np.uint64(self.seed * 0x9E3779B97F4A7C15 & (1 << 64) - 1)) * np.uint64(0xBF58476D1CE4E5B9)
        h ^= h >> np.uint64(31)
        g = h * np.uint64(0x94D049BB133111EB)
        g ^= g >> np.uint64(29)
        b = np.uint64(self.block)
        cells = np.stack([h % b, (h >> np.uint64(21)) % b + b, g % b + np.uint64(2) * b], 1).astype(np.int64)
        return ((g >> np.uint64(17)) & np.uint64((1 << self.bits) - 1)).astype(np.int64), cells

    def _peel(self, keys: np.ndarray) -> list[tuple[int, int]] | None:
        _, cells = self._parts(keys)
        count = np.bincount(cells.ravel(), minlength=3 * self.block)
        mix = np.zeros(3 * self.block, np.int64)
        for i in range(3):
            np.bitwise_xor.at(mix, cells[:, i], np.arange(len(keys)))
        todo, order = list(np.flatnonzero(count == 1)), []
        while todo:
            at = int(todo.pop())
            if count[at] != 1:
                continue
            k = int(mix[at])
            order.append((k, at))
            for c in cells[k]:
                count[c] -= 1
                mix[c] ^= k
                if count[c] == 1:
                    todo.append(c)
        return order if len(order) == len(keys) else None

    def contains(self, digests: np.ndarray) -> np.ndarray:
        fp, cells = self._parts(np.asarray(digests, np.uint64))
        return self.cells[cells].T[0] ^ self.cells[cells].T[1] ^ self.cells[cells].T[2] == fp


def probe_sharded(positives: DataFrame, queries: DataFrame, key: str, kind: str, bits: int, n_shards: int = 1, seed: int = 1, family: str = "fast") -> DataFrame:
    """(key, accepted) of distinct queried keys, and with key null one row a shard: (n_items, load).

    Both sides are dealt by shard; each shard's table is built and asked in one task.
    """
    ship_package(queries.sparkSession)

    def dealt(df: DataFrame) -> DataFrame:
        rows = df.select(key).where(F.col(key).isNotNull()).distinct()
        return rows.select(shard_of(F.col(key), n_shards, family).alias("shard"), F.col(key), digest(F.col(key), seed, family).alias("d"))

    kind_of_key = queries.schema[key].dataType.simpleString()

    def run(left: pa.Table, right: pa.Table) -> pa.Table:
        held = left.column("d").to_numpy()
        table = build_cuckoo(np.sort(held), bits) if kind == "cuckoo" else XorTable(held, bits)
        asked = right.column("d").to_numpy()
        hit = table.contains(asked) if len(asked) else np.zeros(0, bool)
        load = table.load if kind == "cuckoo" else len(held) / max(1, len(table.cells))
        shard = (left if left.num_rows else right).column("shard")[0].as_py()
        n = len(asked)
        return pa.table({
            "shard": pa.array([shard] * (n + 1), pa.int32()), "key": pa.concat_arrays([*right.column(key).chunks, pa.nulls(1, right.column(key).type)]),
            "accepted": pa.array([*hit.tolist(), None], pa.bool_()), "n_items": pa.array([None] * n + [len(held)], pa.int64()), "load": pa.array([None] * n + [load], pa.float64()),
        })

    return dealt(positives).groupBy("shard").cogroup(dealt(queries).groupBy("shard")).applyInArrow(run, f"shard int, key {kind_of_key}, accepted boolean, n_items long, load double")


class FingerprintSet:
    """A quotient filter's fingerprints, ascending."""

    def __init__(self, digests: np.ndarray, bits: int):
        self.bits, self.n = bits, len(digests)
        self.held = np.unique(np.asarray(digests, np.int64) & ((1 << bits) - 1))

    def contains(self, digests: np.ndarray) -> np.ndarray:
        if not len(self.held):
            return np.zeros(len(digests), bool)
        fp = np.asarray(digests, np.int64) & ((1 << self.bits) - 1)
        return self.held[np.minimum(np.searchsorted(self.held, fp), len(self.held) - 1)] == fp


KINDS = ("quotient", "cuckoo", "xor")
SHARD_KEYS = 1_000_000
STACK_SCHEMA = "shard int, layer int, n_items long, size long, seed long, load double, cells binary"


def shards_for(n_keys: int, per_shard: int = SHARD_KEYS) -> int:
    return max(1, -(-n_keys // per_shard))


def make_table(kind: str, digests: np.ndarray, bits: int):
    if kind == "cuckoo":
        return build_cuckoo(np.sort(digests), bits)
    return XorTable(digests, bits) if kind == "xor" else FingerprintSet(digests, bits)


def _stored(kind: str, table) -> tuple[int, int, float, bytes]:
    """(size, seed, load, cells)."""
    if kind == "cuckoo":
        return table.m, 0, table.load, table.slots.astype("<i8").tobytes()
    if kind == "xor":
        return table.block, table.seed, table.n / max(1, len(table.cells)), table.cells.astype("<i8").tobytes()
    return len(table.held), 0, table.n / (1 << table.bits), table.held.astype("<i8").tobytes()


def _loaded(kind: str, bits: int, size: int, seed: int, cells: bytes):
    values = np.frombuffer(cells, "<i8").copy()
    if kind == "cuckoo":
        table = CuckooTable(size, bits)
        table.slots = values.reshape(size, SLOTS)
        return table
    table = object.__new__(XorTable if kind == "xor" else FingerprintSet)
    table.bits = bits
    if kind == "xor":
        table.block, table.seed, table.cells = size, seed, values
    else:
        table.held = values
    return table


def _dealt(df: DataFrame, key: str, n_shards: int, layers: int, family: str) -> DataFrame:
    rows = df.select(key).where(F.col(key).isNotNull()).distinct()
    return rows.select(shard_of(F.col(key), n_shards, family).alias("shard"), F.col(key), *[digest(F.col(key), i + 1, family).alias(f"_d{i}") for i in range(layers)])


def _row(shard: int, layer: int, n: int, kind: str, table) -> tuple:
    return shard, layer, n, *_stored(kind, table)


def _as_table(rows: list[tuple]) -> pa.Table:
    kinds = (pa.int32(), pa.int32(), pa.int64(), pa.int64(), pa.int64(), pa.float64(), pa.binary())
    cols = list(zip(*rows, strict=True)) or [[]] * len(kinds)
    return pa.table([pa.array(c, k) for c, k in zip(cols, kinds, strict=True)], names=["shard", "layer", "n_items", "size", "seed", "load", "cells"])


def build_stack(positives: DataFrame, frequent: DataFrame, key: str, kind: str, bits: tuple[int, ...], n_shards: int = 1, family: str = "fast") -> DataFrame:
    """STACK_SCHEMA: the layers of every shard that has keys; one layer is a flat filter. A shard's stack has all its layers, empty ones too."""
    if kind not in KINDS:
        raise ValueError(f"fingerprint filter {kind!r} is not one of {KINDS}")
    ship_package(positives.sparkSession)
    count = len(bits)

    def run(left: pa.Table, right: pa.Table) -> pa.Table:
        sides = [np.stack([t.column(f"_d{i}").to_numpy() for i in range(count)], 1) for t in (left, right)]
        shard, out = (left if left.num_rows else right).column("shard")[0].as_py(), []
        for i, b in enumerate(bits):
            held, other = sides[i % 2], sides[1 - i % 2]
            table = make_table(kind, held[:, i], b)
            out.append(_row(shard, i + 1, len(held), kind, table))
            sides[1 - i % 2] = other[table.contains(other[:, i])] if len(held) else other[:0]
        return _as_table(out)

    both = [_dealt(df, key, n_shards, count, family).groupBy("shard") for df in (positives, frequent)]
    return both[0].cogroup(both[1]).applyInArrow(run, STACK_SCHEMA)


def probe_stack(df: DataFrame, key: str, stack: DataFrame, kind: str, bits: tuple[int, ...], n_shards: int = 1, family: str = "fast") -> DataFrame:
    """(key, accepted, layers_probed, decided_by) of the distinct keys of `df`; a shard without a filter accepts nothing, as does an empty layer."""
    ship_package(df.sparkSession)
    count, kind_of_key = len(bits), df.schema[key].dataType.simpleString()

    def run(left: pa.Table, right: pa.Table) -> pa.Table:
        n = left.num_rows
        by, left_over = np.zeros(n, np.int32), np.arange(n)
        if not right.num_rows:
            by[:], left_over = 1, left_over[:0]
        for row in sorted(right.to_pylist(), key=lambda r: r["layer"]):
            i = row["layer"] - 1
            d = left.column(f"_d{i}").to_numpy()[left_over]
            hit = _loaded(kind, bits[i], row["size"], row["seed"], row["cells"]).contains(d) if row["n_items"] and len(d) else np.zeros(len(d), bool)
            by[left_over[~hit]] = i + 1
            left_over = left_over[hit]
        return pa.table({key: left.column(key), "accepted": pa.array((by == 0) | (by % 2 == 0)), "layers_probed": pa.array(np.where(by == 0, count, by).astype(np.int32)), "decided_by": pa.array(by)})

    asked = _dealt(df, key, n_shards, count, family).groupBy("shard")
    return asked.cogroup(stack.groupBy("shard")).applyInArrow(run, f"{key} {kind_of_key}, accepted boolean, layers_probed int, decided_by int")


def delete_keys(stack: DataFrame, gone: DataFrame, key: str, bits: int, n_shards: int = 1, family: str = "fast") -> DataFrame:
    """A flat cuckoo filter (one layer) without keys that were inserted; each takes one slot with its fingerprint away."""
    ship_package(stack.sparkSession)

    def run(left: pa.Table, right: pa.Table) -> pa.Table:
        out = []
        for row in left.to_pylist():
            table = _loaded("cuckoo", bits, row["size"], row["seed"], row["cells"])
            n = sum(table.delete(int(d)) for d in right.column("_d0").to_numpy())
            out.append(_row(row["shard"], row["layer"], row["n_items"] - n, "cuckoo", table))
        return _as_table(out)

    return stack.groupBy("shard").cogroup(_dealt(gone, key, n_shards, 1, family).groupBy("shard")).applyInArrow(run, STACK_SCHEMA)
