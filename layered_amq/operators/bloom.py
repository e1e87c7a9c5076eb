"""Flat Bloom filters: plan, build, probe, merge, counts for deletion.

Bits are built where the keys are: positions are united word by word, first within tasks and
then over a shuffle of words, so what moves is bounded by the filter and not by the keys. A
filter's words come to the driver only up to MAX_BYTES; larger sets use sharded filters.
"""

from __future__ import annotations

import math
from dataclasses import dataclass, field, replace

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.hashing import digest, positions, positions_of

MAX_BYTES = 64 << 20
LITERAL_BYTES = 64 << 10
LEAST_BITS = 64


@dataclass(frozen=True)
class Bloom:
    """n_bits bits in 64-bit words; an empty filter rejects every key."""

    n_bits: int
    n_hashes: int
    seed: int
    family: str = "fast"
    n_items: int = 0
    words: tuple[int, ...] = field(default=(), repr=False)

    @property
    def n_words(self) -> int:
        return -(-self.n_bits // 64)

    @property
    def n_set(self) -> int:
        return sum((w & (1 << 64) - 1).bit_count() for w in self.words)

    @property
    def rate(self) -> float:
        """The rate that the built bits give."""
        return (self.n_set / self.n_bits) ** self.n_hashes

    @property
    def full(self) -> bool:
        """Whether half of the bits are set, where the hashes are at their best."""
        return 2 * self.n_set >= self.n_bits


def plan_bloom(n_items: int, bits_per_item: float | None = None, rate: float | None = None, seed: int = 1, family: str = "fast") -> Bloom:
    """Bits and hashes for so many items, by bits for each or by rate."""
    bits = bits_per_item if bits_per_item is not None else -math.log2(rate) / math.log(2)
    n_bits = max(LEAST_BITS, math.ceil(bits * n_items))
    return Bloom(n_bits, max(1, round(bits * math.log(2))), seed, family)


def bit_rows(keys: DataFrame, key: str, shape: Bloom) -> DataFrame:
    """(word, bits): the set bits of a filter over a key column; null keys are left out."""
    # The digest is a column, as within the explosion it would be computed for each position.
    digests = keys.where(F.col(key).isNotNull()).select(digest(F.col(key), shape.seed, shape.family).alias("_g"))
    found = digests.select(F.explode(F.array(*positions_of(F.col("_g"), shape.n_bits, shape.n_hashes))).alias("p"))
    word = F.expr("CAST(p DIV 64 AS INT)").alias("word")
    return found.select(word, F.expr("shiftleft(1L, CAST(p % 64 AS INT))").alias("bit")).groupBy("word").agg(F.bit_or("bit").alias("bits"))


def build_bloom(keys: DataFrame, key: str, shape: Bloom, n_items: int | None = None) -> Bloom:
    """The filter with its words; its size is checked before anything is collected."""
    if shape.n_bits > MAX_BYTES * 8:
        raise ValueError(f"{shape.n_bits} bits are more than one filter may have here; build a sharded one")
    words = words_of(bit_rows(keys, key, shape), shape.n_words)
    n = keys.where(F.col(key).isNotNull()).count() if n_items is None else n_items
    return replace(shape, n_items=n, words=words)


def words_of(rows: DataFrame, n_words: int) -> tuple[int, ...]:
    """All words of (word, bits) rows, as columns and not as rows of objects; missing ones are 0."""
    got = rows.toArrow()
    words = np.zeros(n_words, np.int64)
    words[got.column("word").to_numpy()] = got.column("bits").to_numpy()
    return tuple(words.tolist())


def bloom_of_digests(digests: np.ndarray, shape: Bloom) -> tuple[Bloom, np.ndarray]:
    """The filter of some keys' digests, and its bits as bytes of 0 and 1."""
    bits = np.zeros(shape.n_words * 64, np.uint8)
    bits[positions_in(digests, shape).ravel()] = 1
    return replace(shape, n_items=len(digests), words=tuple(np.packbits(bits, bitorder="little").view("<i8").tolist())), bits


def positions_in(digests: np.ndarray, shape: Bloom) -> np.ndarray:
    """A row of bit positions for each digest."""
    h1, h2 = digests & ((1 << 30) - 1), (digests >> 30) | 1
    return np.stack([(h1 + i * h2) % shape.n_bits for i in range(shape.n_hashes)], 1)


def build_grouped(keys: DataFrame, group: str, key: str, bits_per_item: int, n_hashes: int, seed: int = 1, family: str = "fast") -> DataFrame:
    """(group, n_items, n_bits, words): a flat filter for each group, all in one pass; words has every word.

    Bits are united word by word in partial aggregates, as for one filter. Groups must be few enough for their filters to be rows.
    """
    rows = keys.where(F.col(key).isNotNull() & F.col(group).isNotNull())
    sizes = rows.groupBy(group).agg(F.count("*").alias("n_items")).withColumn("n_bits", F.greatest(F.lit(LEAST_BITS).cast("long"), F.col("n_items") * bits_per_item))
    size = [group, "n_items", "n_bits"]
    at = rows.join(F.broadcast(sizes), group).select(*size, F.explode(F.array(*positions(F.col(key), F.col("n_bits"), n_hashes, seed, family))).alias("p"))
    bits = at.select(*size, F.shiftright("p", 6).cast("int").alias("word"), F.expr("shiftleft(1L, CAST(p % 64 AS INT))").alias("bit"))
    # A row of no bits for every word, so that words in their order are the array and none has to be looked up.
    none = sizes.select(*size, F.explode(F.sequence(F.lit(0), F.floor((F.col("n_bits") - 1) / 64).cast("int"))).alias("word"), F.lit(0).cast("long").alias("bit"))
    word = bits.unionByName(none).groupBy(*size, "word").agg(F.bit_or("bit").alias("bits"))
    held = word.groupBy(*size).agg(F.sort_array(F.collect_list(F.struct("word", "bits"))).alias("m"))
    return held.select(*size, F.col("m.bits").alias("words"))


def probe_grouped(df: DataFrame, key: str, filters: DataFrame, group: str, n_hashes: int, seed: int = 1, family: str = "fast", out: str = "accepted") -> DataFrame:
    """Every row once for each group, with whether the group's filter accepts its key.

    Words are broadcast as arrays to numpy, which tests a row's digest in all groups at once; as columns of a join they would be carried by every row.
    """
    small = filters.select(group, "n_bits", "words").persist()
    total = small.agg(F.sum("n_bits").alias("b")).first().b or 0
    if total > MAX_BYTES * 8:
        small.unpersist()
        raise ValueError(f"filters of {total} bits are too many to be broadcast; probe them group by group")
    got = small.toArrow()
    small.unpersist()
    sizes = got.column("n_bits").to_pylist()
    held = df.sparkSession.sparkContext.broadcast([w.values.to_numpy().view(np.uint64) for w in got.column("words")])

    @F.arrow_udf("array<boolean>")
    def hits(digests: pa.Array) -> pa.Array:
        d = digests.to_numpy(zero_copy_only=False)
        h1, h2 = d & ((1 << 30) - 1), (d >> 30) | 1
        hit = np.zeros((len(d), len(sizes)), bool)
        for g, (n_bits, words) in enumerate(zip(sizes, held.value, strict=True)):
            at = np.flatnonzero(d >= 0)
            for k in range(n_hashes):
                p = (h1[at] + k * h2[at]) % n_bits
                at = at[(words[p >> 6] >> (p & 63).astype(np.uint64) & np.uint64(1)).astype(bool)]
            hit[at, g] = True
        return pa.ListArray.from_arrays(pa.array(np.arange(len(d) + 1) * len(sizes), pa.int32()), pa.array(hit.ravel()))

    names = df.sparkSession.createDataFrame(list(enumerate(got.column(group).to_pylist())), f"_at int, {group} {filters.schema[group].dataType.simpleString()}")
    rows = df.select(*df.columns, hits(F.coalesce(digest(F.col(key), seed, family), F.lit(-1).cast("long"))).alias("_hits"))
    return rows.select(*df.columns, F.posexplode("_hits").alias("_at", out)).join(F.broadcast(names), "_at").select(*df.columns, group, out)


def merge(a: Bloom, b: Bloom) -> Bloom:
    """The union of two filters of one shape."""
    if (a.n_bits, a.n_hashes, a.seed, a.family) != (b.n_bits, b.n_hashes, b.seed, b.family):
        raise ValueError("filters of different shapes can't be merged")
    return replace(a, n_items=a.n_items + b.n_items, words=tuple(x | y for x, y in zip(a.words, b.words, strict=True)))


def words_literal(f: Bloom) -> Column:
    """The words as a folded literal: for filters up to LITERAL_BYTES, as they travel with every task."""
    if f.n_words * 8 > LITERAL_BYTES:
        raise ValueError(f"{f.n_words * 8} bytes are too many for a literal; probe by a broadcast or by shards")
    return F.split(F.lit(",".join(map(str, f.words))), ",").cast("array<bigint>")


def contains(key: Column, f: Bloom, words: Column) -> Column:
    """Whether a filter may hold a key; false for null. Bits are tested in turn, the first unset one decides."""
    return contains_digest(digest(key, f.seed, f.family), f, words)


def contains_digest(d: Column, f: Bloom, words: Column) -> Column:
    """As contains, for a column that already has the key's digest: it is then computed once and not for each bit."""
    test = None
    for p in positions_of(d, f.n_bits, f.n_hashes):
        bit = F.getbit(F.get(words, F.shiftright(p, 6).cast("int")), p.bitwiseAND(F.lit(63).cast("long")).cast("int")) == 1
        test = bit if test is None else test & bit
    return F.coalesce(test, F.lit(False))


def contains_each(d: Column, f: Bloom, words: Column) -> Column:
    """As contains_digest, by a function over the positions: little code, for layers that few keys reach."""
    held = lambda p: F.getbit(F.get(words, F.shiftright(p, 6).cast("int")), p.bitwiseAND(F.lit(63).cast("long")).cast("int")) == 1
    return F.coalesce(F.forall(F.array(*positions_of(d, f.n_bits, f.n_hashes)), held), F.lit(False))


def with_words(df: DataFrame, f: Bloom, name: str) -> tuple[DataFrame, Column]:
    """(frame, words): a literal if the filter is small, else a column `name` from a one-row broadcast."""
    if f.n_words * 8 <= LITERAL_BYTES:
        return df, words_literal(f)
    row = df.sparkSession.createDataFrame([(list(f.words),)], f"{name} array<bigint>")
    return df.crossJoin(F.broadcast(row)), F.col(name)


def probe_bloom(df: DataFrame, key: str, f: Bloom, out: str = "accepted") -> DataFrame:
    """Adds whether the filter accepts each key: literal words if small, else a one-row broadcast."""
    rows, words = with_words(df.withColumn("_g", digest(F.col(key), f.seed, f.family)), f, "_words")
    return rows.withColumn(out, contains_digest(F.col("_g"), f, words)).drop("_words", "_g")


def _lots(filters: dict) -> list[list[str]]:
    """Names of filters in lots that together have the words of one filter of MAX_BYTES at most."""
    lots: list[list[str]] = []
    size = 0
    for name, (f, _) in filters.items():
        if f.n_bits > MAX_BYTES * 8:
            raise ValueError(f"{f.n_bits} bits are more than one filter may have here; build a sharded one")
        size += f.n_bits
        if not lots or size > MAX_BYTES * 8:
            lots, size = [*lots, []], f.n_bits
        lots[-1].append(name)
    return lots


def _asked(key: str, filters: dict, lot: list[str]) -> tuple[list[Column], list[tuple[int, int, int]]]:
    """What numpy needs of a row for a lot of filters: digests, one for each seed, and numbers of hashes; then (digest, n_bits, n_hashes) of each filter."""
    seeds = list(dict.fromkeys((filters[name][0].seed, filters[name][0].family) for name in lot))
    digests = [F.coalesce(digest(F.col(key), seed, family), F.lit(-1).cast("long")) for seed, family in seeds]
    hashes = [F.coalesce(filters[name][1].cast("int"), F.lit(0)) for name in lot]
    shapes = [(seeds.index((f.seed, f.family)), f.n_bits, f.n_hashes) for f in (filters[name][0] for name in lot)]
    return [c.alias(f"_c{i}") for i, c in enumerate([*digests, *hashes])], shapes


def _united(sizes: list[tuple[int, int, int]], n_digests: int):
    """A function of batches of digests and numbers of hashes: the words of all filters that have bits."""

    def united(batches):
        held = [np.zeros(-(-n_bits // 64), np.uint64) for _, n_bits, _ in sizes]
        for batch in batches:
            got = [c.to_numpy(zero_copy_only=False) for c in batch.columns]
            for words, n, (at_digest, n_bits, n_hashes) in zip(held, got[n_digests:], sizes, strict=True):
                at = np.flatnonzero(got[at_digest] >= 0)
                for k in range(n_hashes):
                    at = at[n[at] > k]
                    d = got[at_digest][at]
                    p = ((d & ((1 << 30) - 1)) + k * ((d >> 30) | 1)) % n_bits
                    np.bitwise_or.at(words, p >> 6, np.uint64(1) << (p & 63).astype(np.uint64))
        for i, words in enumerate(held):
            at = np.flatnonzero(words)
            for a in range(0, len(at), 1 << 16):
                some = at[a : a + (1 << 16)]
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(some), i, np.int32)), pa.array(some.astype(np.int32)), pa.array(words[some].view(np.int64))], ["filter", "word", "bits"])

    return united


def build_together(keys: DataFrame, key: str, shapes: dict[str, tuple[Bloom, Column]]) -> dict[str, Bloom]:
    """Filters over one key column, in one pass: of a shape's n_hashes positions a row sets as many as its column says, none for 0 or null.

    A task unites its rows' bits in an array for each filter and sends the words that have any, so what moves is bounded by the filters.
    """
    out: dict[str, Bloom] = {}
    for lot in _lots(shapes):
        columns, sizes = _asked(key, shapes, lot)
        n_digests = len(columns) - len(lot)
        # No more tasks than can run at once, as each sends its own words.
        rows = keys.select(*columns).coalesce(max(1, keys.sparkSession.sparkContext.defaultParallelism)).mapInArrow(_united(sizes, n_digests), "filter int, word int, bits long")
        got = rows.groupBy("filter", "word").agg(F.bit_or("bits").alias("bits")).toArrow()
        which, word, bits = (got.column(c).to_numpy() for c in ("filter", "word", "bits"))
        for i, name in enumerate(lot):
            words = np.zeros(shapes[name][0].n_words, np.int64)
            words[word[which == i]] = bits[which == i]
            out[name] = replace(shapes[name][0], words=tuple(words.tolist()))
    return out


def _hits(words, sizes: list[tuple[int, int, int]], n_digests: int):
    """A function of digests and numbers of hashes: one bit for each filter that accepts a row."""

    @F.arrow_udf("long")
    def hits(*columns: pa.Array) -> pa.Array:
        got = [c.to_numpy(zero_copy_only=False) for c in columns]
        out = np.zeros(len(got[0]), np.int64)
        for i, (held, n, (at_digest, n_bits, n_hashes)) in enumerate(zip(words.value, got[n_digests:], sizes, strict=True)):
            at = np.flatnonzero((got[at_digest] >= 0) & (n > 0))
            for k in range(n_hashes):
                d = got[at_digest][at]
                p = ((d & ((1 << 30) - 1)) + k * ((d >> 30) | 1)) % n_bits
                # A row whose hashes are all tested stays.
                at = at[(held[p >> 6] >> (p & 63).astype(np.uint64) & np.uint64(1)).astype(bool) | (n[at] <= k)]
            out[at] |= 1 << i
        return pa.array(out)

    return hits


def probe_together(df: DataFrame, key: str, filters: dict[str, tuple[Bloom, Column]]) -> DataFrame:
    """Adds for each filter, by its name, whether it accepts a row's key by as many hashes as the row's column says; for 0, null or a null key it does not.

    Digests, one for each seed, go to numpy as plain columns beside a broadcast of all words: words that are columns would be copied with every row
    wherever an expression isn't compiled.
    """
    own, rows = df.columns, df
    for lot in _lots(filters):
        columns, sizes = _asked(key, filters, lot)
        n_digests = len(columns) - len(lot)
        words = df.sparkSession.sparkContext.broadcast([np.array(filters[name][0].words or [0] * filters[name][0].n_words, np.int64).view(np.uint64) for name in lot])
        rows = rows.select(*rows.columns, _hits(words, sizes, n_digests)(*columns).alias("_hits"))
        rows = rows.select(*[c for c in rows.columns if c != "_hits"], *[(F.col("_hits").bitwiseAND(F.lit(1 << i).cast("long")) != 0).alias(name) for i, name in enumerate(lot)])
    return rows.select(*own, *filters)


def counting_rows(keys: DataFrame, key: str, shape: Bloom, sign: int = 1) -> DataFrame:
    """(p, n): a counting filter as rows. A deletion is the union with rows of sign -1, summed."""
    at = F.explode(F.array(*positions(F.col(key), shape.n_bits, shape.n_hashes, shape.seed, shape.family)))
    return keys.where(F.col(key).isNotNull()).select(at.alias("p")).groupBy("p").agg((F.count("*") * sign).alias("n"))


def counting_update(counts: DataFrame, change: DataFrame) -> DataFrame:
    """Counts after a change; positions that fall to zero go."""
    return counts.unionByName(change).groupBy("p").agg(F.sum("n").alias("n")).where("n > 0")


def counting_contains(df: DataFrame, key: str, shape: Bloom, counts: DataFrame, out: str = "accepted") -> DataFrame:
    """Keys whose positions are all counted, by joins: for filters kept as tables."""
    keys = df.select(key).distinct()
    at = keys.where(F.col(key).isNotNull()).select(key, F.explode(F.array_distinct(F.array(*positions(F.col(key), shape.n_bits, shape.n_hashes, shape.seed, shape.family)))).alias("p"))
    hits = at.join(counts.select("p", F.lit(1).alias("hit")), "p", "left").groupBy(key).agg((F.count("hit") == F.count("*")).alias(out))
    return df.join(hits, key, "left").withColumn(out, F.coalesce(out, F.lit(False)))
