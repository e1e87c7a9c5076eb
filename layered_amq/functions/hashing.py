"""Digests, hash positions and fingerprints as columns.

A key of any hashable type is reduced to a digest with a layer's own seed: product formulas
for stacked layers hold only if layers are independent. Two families exist. `fast` is Spark's
64-bit hash. `portable` is 60 bits of an MD5 of the key's text, which other engines compute
alike; exactness is tested with it.

A digest gives two 30-bit halves; position i of a layer of m bits is (h1 + i * h2) mod m with
h2 made odd. All sums stay far below 2^63, as ANSI arithmetic needs.
"""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

HALF = (1 << 30) - 1
FAMILIES = ("fast", "portable")
SHARD_SEED = 7919


def digest(key: Column, seed: int, family: str = "fast") -> Column:
    """A 60-bit non-negative digest of a key; null for a null key."""
    if family == "fast":
        return F.when(key.isNotNull(), F.xxhash64(key, F.lit(seed)).bitwiseAND(F.lit((1 << 60) - 1)))
    if family == "portable":
        text = F.concat(key.cast("string"), F.lit(f":{seed}"))
        return F.conv(F.substring(F.md5(text.cast("binary")), 1, 15), 16, 10).cast("long")
    raise ValueError(f"hash family {family!r} is not one of {FAMILIES}")


def halves(d: Column) -> tuple[Column, Column]:
    return d.bitwiseAND(F.lit(HALF)), F.shiftright(d, 30).bitwiseOR(F.lit(1).cast("long"))


def positions(key: Column, n_bits: int | Column, n_hashes: int, seed: int, family: str = "fast") -> list[Column]:
    """The bit positions of a key, from 0 below n_bits."""
    return positions_of(digest(key, seed, family), n_bits, n_hashes)


def positions_of(d: Column, n_bits: int | Column, n_hashes: int) -> list[Column]:
    """The bit positions of a digest."""
    h1, h2 = halves(d)
    m = F.lit(n_bits).cast("long") if isinstance(n_bits, int) else n_bits
    return [(h1 if i == 0 else h1 + F.lit(i).cast("long") * h2) % m for i in range(n_hashes)]


def fingerprint(key: Column, bits: int, seed: int, family: str = "fast") -> Column:
    """The low bits of a digest."""
    return digest(key, seed, family).bitwiseAND(F.lit((1 << bits) - 1))


def shard_of(key: Column, n_shards: int, family: str = "fast") -> Column:
    """The shard of a key, by a seed that no layer uses."""
    return F.pmod(digest(key, SHARD_SEED, family), F.lit(n_shards).cast("long")).cast("int")


def url_key(url: Column) -> Column:
    """Host and path of a URL: no scheme, query or fragment, host in lower case."""
    bare = F.regexp_replace(F.regexp_replace(url, r"^[A-Za-z][A-Za-z0-9+.-]*://", ""), r"[?#].*$", "")
    host = F.lower(F.regexp_extract(bare, r"^[^/]*", 0))
    return F.concat(host, F.regexp_replace(bare, r"^[^/]*", ""))
