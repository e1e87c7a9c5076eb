"""Filters inside queries: pruning before joins, SQL functions, traces."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .bloom import MAX_BYTES, contains, words_literal
from .layered import LayeredFilter, fits_literal, predicate, probe, words_row


def prune_join(left: DataFrame, right: DataFrame, left_key: str, right_key: str, lf: LayeredFilter, how: str = "inner") -> DataFrame:
    """left joined with right, whose keys the filter was built from.

    Left rows that the filter rejects have no partner, so they leave before the shuffle; the
    exact join removes false positives. Only joins that drop unmatched left rows may be pruned.
    """
    if how not in ("inner", "left_semi"):
        raise ValueError(f"a {how} join keeps rows that a filter would drop")
    kept = probe(left, left_key, lf).where("accepted").drop("accepted", "layers_probed", "decided_by")
    return kept.join(right, F.col(left_key) == F.col(right_key), how)


def register_sql(spark: SparkSession, name: str, lf: LayeredFilter, key_type: str = "BIGINT", held: str | None = None) -> None:
    """A SQL function name(key) -> boolean for this session; its body is inlined into queries.

    Digests of the fast family depend on the key's type, so it is fixed here. The words are literals
    of the body; those of filters too large for that are read from a view `held`, made here with a
    column of words for each layer, by subqueries of one row.
    """
    if held is None or fits_literal(lf):
        body = _sql_body(lf, [f"CAST(split('{','.join(map(str, f.words))}', ',') AS ARRAY<BIGINT>)" for f in lf.layers] if fits_literal(lf) else None)
    else:
        words_row(spark, lf).createOrReplaceTempView(held)
        body = _sql_body(lf, [f"(SELECT _w{i} FROM {held})" for i in range(len(lf.layers))])
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}(k {key_type}) RETURNS BOOLEAN RETURN {body}")


def _sql_body(lf: LayeredFilter, held: list[str] | None) -> str:
    if held is None:
        raise ValueError(f"{lf.n_bits // 8} bytes are too many for the body of a function; probe by a broadcast or by shards")
    out = "TRUE"
    for i in range(len(lf.layers), 0, -1):
        f = lf.layers[i - 1]
        digest = f"xxhash64(k, {f.seed}) & {(1 << 60) - 1}" if f.family == "fast" else f"CAST(conv(substring(md5(CAST(concat(CAST(k AS STRING), ':{f.seed}') AS BINARY)), 1, 15), 16, 10) AS BIGINT)"
        words = held[i - 1]
        tests = []
        for h in range(f.n_hashes):
            p = f"pmod((({digest}) & 1073741823) + {h}L * (shiftright({digest}, 30) | 1L), {f.n_bits}L)"
            tests.append(f"getbit(element_at({words}, CAST(1 + {p} DIV 64 AS INT)), CAST({p} % 64 AS INT)) = 1")
        out = f"CASE WHEN {' AND '.join(tests)} THEN {out} ELSE {'TRUE' if i % 2 == 0 else 'FALSE'} END"
    return f"CASE WHEN k IS NULL THEN FALSE ELSE {out} END"


def layer_trace(df: DataFrame, key: str, lf: LayeredFilter) -> DataFrame:
    """(key, layer, hit): one row for each layer that a key visits. Words are literals if small, else columns of one broadcast row."""
    words = [words_literal(f) for f in lf.layers] if fits_literal(lf) else [F.col(f"_w{i}") for i in range(len(lf.layers))]
    rows, asked = [], df.select(key)
    if not fits_literal(lf):
        asked = asked.crossJoin(F.broadcast(words_row(df.sparkSession, lf)))
    still = F.col(key).isNotNull()
    for i, f in enumerate(lf.layers, 1):
        hit = contains(F.col(key), f, words[i - 1])
        rows.append(F.when(still, F.struct(F.lit(i).alias("layer"), hit.alias("hit"))))
        still = still & hit
    return asked.select(key, F.explode(F.filter(F.array(*rows), lambda x: x.isNotNull())).alias("v")).select(key, "v.layer", "v.hit")


def trace_udtf(spark: SparkSession, name: str, lf: LayeredFilter) -> None:
    """A SQL table function name(key) with one row for each visited layer, for portable filters."""
    import hashlib

    from pyspark.sql.functions import udtf

    layers = [(f.n_bits, f.n_hashes, f.seed, f.words) for f in lf.layers]

    class Trace:
        def eval(self, key: int) -> Iterator[tuple[int, bool]]:
            for i, (m, k, seed, words) in enumerate(layers, 1):
                d = int(hashlib.md5(f"{key}:{seed}".encode()).hexdigest()[:15], 16)
                h1, h2 = d & (1 << 30) - 1, (d >> 30) | 1
                hit = all(words[p // 64] >> (p % 64) & 1 for p in ((h1 + j * h2) % m for j in range(k)))
                yield i, hit
                if not hit:
                    return

    spark.udtf.register(name, udtf(Trace, returnType="layer int, hit boolean"))


def filter_where(df: DataFrame, key: str, lf: LayeredFilter) -> DataFrame:
    """The filter as a deterministic predicate, which the optimiser pushes below joins and projections; filters too large for literals are probed by their broadcast words."""
    if fits_literal(lf):
        return df.where(predicate(F.col(key), lf))
    return probe(df, key, lf).where("accepted").select(*df.columns)


def engine_bloom(positives: DataFrame, key: str, n_bits: int) -> bytes:
    """The engine's own flat filter over a key column, as it builds one for joins; serialised."""
    if n_bits > MAX_BYTES * 8:
        raise ValueError(f"{n_bits} bits are more than one filter may have here")
    rows = positives.select(key).where(F.col(key).isNotNull()).select(F.xxhash64(key).alias("h"))
    jvm = positives.sparkSession._jvm
    built = rows._jdf.stat().bloomFilter("h", max(1, rows.count()), max(64, n_bits))
    out = jvm.java.io.ByteArrayOutputStream()
    built.writeTo(out)
    return bytes(out.toByteArray())


def probe_engine_bloom(df: DataFrame, key: str, held: bytes, out: str = "accepted") -> DataFrame:
    """Adds whether the engine's filter accepts each key, by the expression that its runtime join filters use."""
    jvm = df.sparkSession._jvm
    convert = jvm.org.apache.spark.sql.classic.ExpressionUtils
    inside = [convert.expression(c._jc) for c in (F.lit(bytearray(held)), F.xxhash64(key))]
    found = Column(convert.column(jvm.org.apache.spark.sql.catalyst.expressions.BloomFilterMightContain(*inside)))
    return df.withColumn(out, F.col(key).isNotNull() & F.coalesce(found, F.lit(False)))
