"""Queries of flat and layered filters, with the portable hash, and their oracles."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators import bloom as B
from ..operators.layered import LayeredFilter, LayerSpec, build_layered, counting_layered, delete, freeze, insert, probe
from ..sources import workloads as W
from . import sqlgen as S

THREE = (4, 6, 6)
FIVE = (4, 6, 6, 6, 6)
HASHES = 4

SOURCES = {
    "join": (W.join_workload, S.JOIN_CTES),
    "text": (W.text_workload, S.TEXT_CTES),
    "url": (W.url_workload, S.URL_CTES),
    "packet": (W.packet_workload, S.PACKET_CTES),
    "suspect": (W.suspect_workload, S.SUSPECT_CTES),
    "digest": (W.digest_workload, S.DIGEST_CTES),
    "vector": (W.vector_workload, S.VECTOR_CTES),
    "label": (W.label_workload, S.LABEL_CTES),
    "conversation": (W.conversation_workload, S.CONVERSATION_CTES),
    "int": (W.integer_workload, S.INT_CTES),
}


def specs(bits, hashes=HASHES) -> list[LayerSpec]:
    return [LayerSpec(b, hashes) for b in bits]


def built(w: W.Workload, bits=THREE) -> LayeredFilter:
    """The stack over a workload, with as many frequent negatives as positives."""
    return build_layered(w.positives, w.frequent(w.positives.distinct().count()), specs(bits), "key", "portable")


def asked(w: W.Workload) -> DataFrame:
    """(key, is_member) of the distinct keys asked for."""
    members = w.positives.select("key", F.lit(True).alias("is_member")).distinct()
    keys = w.log.select("key").distinct() if w.counted is None else w.counted.select("key")
    return keys.join(members, "key", "left").withColumn("is_member", F.coalesce("is_member", F.lit(False)))


def stack_sql(source: str, bits, select: str, extra: tuple[str, ...] = ()) -> str:
    return S.with_sql([*SOURCES[source][1], *S.stack_ctes("P", "F", "A", bits, [HASHES] * len(bits)), *extra], select)


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Observed errors of flat and layered filters of the join workload, and of a pair of equal size that suits it."""
    w = W.join_workload(spark, sf_dir)
    n = w.positives.count()
    lf = built(w)
    flat_bits = -(-lf.n_bits // n)
    flat = B.build_bloom(w.positives, "key", B.Bloom(max(64, flat_bits * n), HASHES, 1, "portable"), n)
    members = w.positives.select("key", F.lit(True).alias("m"))
    log = w.log.join(F.broadcast(members), "key", "left").select("key", F.coalesce("m", F.lit(False)).alias("is_member"))
    better = build_layered(w.positives, w.frequent(4 * n), [LayerSpec(8, 6), LayerSpec(9, 6), LayerSpec(9, 6)], "key", "portable")
    equal = B.build_bloom(w.positives, "key", B.Bloom(better.n_bits, 6, 1, "portable"), n)
    rows = []
    for name, frame, bits in (("layered", probe(log, "key", lf), lf.n_bits), ("flat", B.probe_bloom(log, "key", flat), flat.n_bits), ("layered_tuned", probe(log, "key", better), better.n_bits), ("flat_tuned", B.probe_bloom(log, "key", equal), equal.n_bits)):
        rows.append(frame.agg(
            F.lit(name).alias("filter"), F.count("*").alias("n_queries"),
            F.sum(F.when(F.col("accepted") & ~F.col("is_member"), 1).otherwise(0)).alias("n_false_pos"),
            F.sum(F.when(~F.col("accepted") & F.col("is_member"), 1).otherwise(0)).alias("n_false_neg"),
            F.lit(round(bits / n, 9)).alias("bits_per_key"),
        ))
    out = rows[0]
    for r in rows[1:]:
        out = out.unionByName(r)
    return out


FLAGSHIP_SQL = stack_sql(
    "join", THREE,
    f"""SELECT 'layered' AS filter, count(*) AS n_queries, sum(CASE WHEN acc AND NOT mem THEN 1 ELSE 0 END)::BIGINT AS n_false_pos, sum(CASE WHEN NOT acc AND mem THEN 1 ELSE 0 END)::BIGINT AS n_false_neg, (SELECT round(m / n, 9) FROM allbits) AS bits_per_key
    FROM (SELECT {S.verdict_sql(3, key='lg.key')[0]} AS acc, lg.key IN (SELECT key FROM P) AS mem FROM lg)
    UNION ALL
    SELECT 'flat', count(*), sum(CASE WHEN acc AND NOT mem THEN 1 ELSE 0 END)::BIGINT, sum(CASE WHEN NOT acc AND mem THEN 1 ELSE 0 END)::BIGINT, (SELECT round(m / (SELECT count(*) FROM P), 9) FROM flatm1)
    FROM (SELECT lg.key IN (SELECT key FROM flatq1) AS acc, lg.key IN (SELECT key FROM P) AS mem FROM lg)
    UNION ALL
    SELECT 'layered_tuned', count(*), sum(CASE WHEN acc AND NOT mem THEN 1 ELSE 0 END)::BIGINT, sum(CASE WHEN NOT acc AND mem THEN 1 ELSE 0 END)::BIGINT, (SELECT round(m / (SELECT count(*) FROM P), 9) FROM fitm1)
    FROM (SELECT {S.verdict_sql(3, prefix='t', key='lg.key')[0]} AS acc, lg.key IN (SELECT key FROM P) AS mem FROM lg)
    UNION ALL
    SELECT 'flat_tuned', count(*), sum(CASE WHEN acc AND NOT mem THEN 1 ELSE 0 END)::BIGINT, sum(CASE WHEN NOT acc AND mem THEN 1 ELSE 0 END)::BIGINT, (SELECT round(m / (SELECT count(*) FROM P), 9) FROM fitm1)
    FROM (SELECT lg.key IN (SELECT key FROM fitq1) AS acc, lg.key IN (SELECT key FROM P) AS mem FROM lg)""",
    extra=(
        "G AS (SELECT key FROM hist ORDER BY cnt DESC, key LIMIT (SELECT 4 * count(*) FROM P))", *S.stack_ctes("P", "G", "A", (8, 9, 9), (6, 6, 6), prefix="t"),
        f"fitm1 AS (SELECT {S.size_sql('t')} AS m)",
        f"fitb1 AS (SELECT DISTINCT p FROM ({S.positions_sql('P', 1, 6, 'fitm1')}))",
        f"fitq1 AS ({S.through_sql('A', 1, 1, 6, 'fit')})",
        f"allbits AS (SELECT {S.size_sql()} AS m, (SELECT count(*) FROM P) AS n)",
        "flatm1 AS (SELECT greatest(64, CAST(ceil(m / n) AS BIGINT) * n) AS m FROM allbits)",
        f"flatb1 AS (SELECT DISTINCT p FROM ({S.positions_sql('P', 1, HASHES, 'flatm1')}))",
        f"flatq1 AS ({S.through_sql('A', 1, 1, HASHES, 'flat')})",
    ),
)


def bloom_build_bits(spark: SparkSession, sf_dir: str) -> DataFrame:
    p = W.join_workload(spark, sf_dir).positives
    n = p.count()
    return B.bit_rows(p, "key", B.Bloom(max(64, 10 * n), 7, 1, "portable")).select(F.explode(F.expr("filter(sequence(0, 63), i -> getbit(bits, i) = 1)")).alias("b"), "word").select((F.col("word").cast("long") * 64 + F.col("b")).alias("bit"))


def bloom_probe(spark: SparkSession, sf_dir: str) -> DataFrame:
    w = W.join_workload(spark, sf_dir)
    n = w.positives.count()
    f = B.build_bloom(w.positives, "key", B.Bloom(max(64, 10 * n), 7, 1, "portable"), n)
    return B.probe_bloom(w.log.select("key").distinct(), "key", f)


FLAT_SQL = [*S.JOIN_CTES, *S.stack_ctes("P", "F", "A", [10], [7])]


def bloom_plan(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Plans of a flat filter for each year's orders, by bits for each."""
    rows = []
    for r in W.table(spark, sf_dir, "orders").where("o_orderdate IS NOT NULL").groupBy(F.year("o_orderdate").alias("y")).agg(F.count("*").alias("n")).collect():
        for b in range(4, 17, 2):
            f = B.plan_bloom(r.n, bits_per_item=b)
            rows.append((r.y, r.n, b, f.n_bits, f.n_hashes))
    return spark.createDataFrame(rows, "run_year int, n long, bits_per_item int, n_bits long, n_hashes int")


def bloom_counting_delete(spark: SparkSession, sf_dir: str) -> DataFrame:
    w = W.join_workload(spark, sf_dir)
    n = w.positives.count()
    shape = B.Bloom(max(64, 8 * n), 4, 1, "portable")
    counts = B.counting_rows(w.positives, "key", shape)
    left = B.counting_update(counts, B.counting_rows(w.positives.where("key % 2 = 1"), "key", shape, -1))
    return B.counting_contains(w.log.select("key").distinct(), "key", shape, left)


def bloom_merge(spark: SparkSession, sf_dir: str) -> DataFrame:
    w = W.join_workload(spark, sf_dir)
    shape = B.Bloom(max(64, 10 * w.positives.count()), 7, 1, "portable")
    halves = [B.build_bloom(w.positives.where(f"key % 2 = {i}"), "key", shape) for i in (0, 1)]
    return B.probe_bloom(w.log.select("key").distinct(), "key", B.merge(*halves))


def flat_overflow(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A filter sized for a tenth, a half and all of its items: set bits, and whether it is full."""
    w = W.join_workload(spark, sf_dir)
    n, out = w.positives.count(), []
    for share in (10, 2, 1):
        f = B.build_bloom(w.positives, "key", B.Bloom(max(64, 10 * n // share), 7, 1, "portable"), n)
        out.append((share, f.n_bits, f.n_set, f.full))
    return spark.createDataFrame(out, "share int, n_bits long, n_set long, is_full boolean")


def exact_members(spark: SparkSession, sf_dir: str) -> DataFrame:
    w = W.join_workload(spark, sf_dir)
    return w.log.join(w.positives, "key", "left_semi").groupBy("key").agg(F.count("*").alias("n"))


def exact_non_members(spark: SparkSession, sf_dir: str) -> DataFrame:
    return W.join_workload(spark, sf_dir).histogram().withColumnRenamed("cnt", "n")


def probed(source: str, bits=THREE):
    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        w = SOURCES[source][0](spark, sf_dir)
        return probe(asked(w), "key", built(w, bits))

    return query


def probed_sql(source: str, bits=THREE) -> str:
    a, n, d = S.verdict_sql(len(bits))
    return stack_sql(source, bits, f"SELECT a.key, a.key IN (SELECT key FROM P) AS is_member, {a} AS accepted, {n} AS layers_probed, {d} AS decided_by FROM A a")


def layered1_equals_flat(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One layer against the flat filter of its size: keys, and on how many they differ."""
    w = W.join_workload(spark, sf_dir)
    n = w.positives.count()
    one = build_layered(w.positives, w.frequent(n), [LayerSpec(10, 7)], "key", "portable")
    flat = B.build_bloom(w.positives, "key", B.Bloom(max(64, 10 * n), 7, 1, "portable"), n)
    both = B.probe_bloom(probe(w.log.select("key").distinct(), "key", one), "key", flat, "flat")
    return both.agg(F.count("*").alias("n_keys"), F.sum(F.when(F.col("accepted") != F.col("flat"), 1).otherwise(0)).alias("n_differ"), F.sum(F.col("accepted").cast("int")).alias("n_accepted"))


def layered3_build_profile(spark: SparkSession, sf_dir: str) -> DataFrame:
    lf = built(W.join_workload(spark, sf_dir))
    rows = [(i, "positive" if i % 2 else "negative", f.n_items, f.n_bits, f.n_set) for i, f in enumerate(lf.layers, 1)]
    return spark.createDataFrame(rows, "layer int, polarity string, n_items long, n_bits long, n_set long")


PROFILE_SQL = stack_sql("join", THREE, " UNION ALL ".join(f"SELECT {i} AS layer, '{'positive' if i % 2 else 'negative'}' AS polarity, (SELECT count(*) FROM s{i}) AS n_items, (SELECT m FROM m{i}) AS n_bits, (SELECT count(*) FROM b{i}) AS n_set" for i in (1, 2, 3)))


def layered_decided_by(spark: SparkSession, sf_dir: str) -> DataFrame:
    """How many keys of each class each layer decides."""
    w = W.join_workload(spark, sf_dir)
    frequent = w.frequent(w.positives.count()).withColumn("f", F.lit(True))
    rows = probe(asked(w), "key", built(w)).join(frequent, "key", "left")
    kind = F.when(F.col("is_member"), "positive").when(F.col("f"), "frequent").otherwise("other")
    return rows.groupBy(kind.alias("class"), "decided_by").agg(F.count("*").alias("n_keys"))


def alloc(mode: str):
    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        w = W.join_workload(spark, sf_dir)
        lf = build_layered(w.positives, w.frequent(w.positives.count()), specs(THREE), "key", "portable", mode)
        return spark.createDataFrame([(i, f.n_items, f.n_bits) for i, f in enumerate(lf.layers, 1)], "layer int, n_items long, n_bits long")

    return query


ALLOC_SQL = {
    "actual": stack_sql("join", THREE, " UNION ALL ".join(f"SELECT {i} AS layer, (SELECT count(*) FROM s{i}) AS n_items, (SELECT m FROM m{i}) AS n_bits" for i in (1, 2, 3))),
}


def _expected_alloc() -> str:
    """Sizes by planned shares, up front; what each layer holds are the survivors of the layers before."""
    share = lambda bits: f"{2.0 ** (-bits * 0.6931471805599453)!r}::DOUBLE"
    ctes = [
        *S.JOIN_CTES, "m1 AS (SELECT greatest(64, 4 * count(*)) AS m FROM P)", f"m2 AS (SELECT greatest(64, 6 * CAST(round(count(*) * {share(4)}) AS BIGINT)) AS m FROM F)", f"m3 AS (SELECT greatest(64, 6 * CAST(round(count(*) * {share(6)}) AS BIGINT)) AS m FROM P)",
        f"b1 AS (SELECT DISTINCT p FROM ({S.positions_sql('P', 1, HASHES, 'm1')}))", f"s2 AS ({S.through_sql('F', 1, 1, HASHES)})",
        f"b2 AS (SELECT DISTINCT p FROM ({S.positions_sql('s2', 2, HASHES, 'm2')}))", f"s3 AS ({S.through_sql('P', 2, 2, HASHES)})",
    ]
    return S.with_sql(ctes, "SELECT 1 AS layer, (SELECT count(*) FROM P) AS n_items, (SELECT m FROM m1) AS n_bits UNION ALL SELECT 2, (SELECT count(*) FROM s2), (SELECT m FROM m2) UNION ALL SELECT 3, (SELECT count(*) FROM s3), (SELECT m FROM m3)")


def layered_insert(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Built over even positives; the odd ones walk the frozen stack."""
    w = W.join_workload(spark, sf_dir)
    lf = build_layered(w.positives.where("key % 2 = 0"), w.frequent(w.positives.count()), specs(THREE), "key", "portable")
    return probe(w.log.select("key").distinct(), "key", insert(lf, w.positives.where("key % 2 = 1"), "key")).select("key", "accepted")


def _insert_ctes() -> list[str]:
    ctes = [*S.JOIN_CTES, "E AS (SELECT key FROM P WHERE key % 2 = 0)", "O AS (SELECT key FROM P WHERE key % 2 = 1)", *S.stack_ctes("E", "F", "E", THREE, [HASHES] * 3, prefix="e")]
    ctes.append(f"o2 AS ({S.through_sql('O', 2, 2, HASHES, 'e')})")
    ctes += ["m1 AS (SELECT * FROM em1)", "m2 AS (SELECT * FROM em2)", "m3 AS (SELECT * FROM em3)", "b2 AS (SELECT p FROM eb2)", "s2 AS (SELECT key FROM es2)"]
    ctes.append(f"b1 AS (SELECT p FROM eb1 UNION SELECT p FROM ({S.positions_sql('O', 1, HASHES, 'em1')}))")
    ctes.append(f"b3 AS (SELECT p FROM eb3 UNION SELECT p FROM ({S.positions_sql('o2', 3, HASHES, 'em3')}))")
    for i, q in ((1, "A"), (2, "q1"), (3, "q2")):
        ctes.append(f"q{i} AS ({S.through_sql(q, i, i, HASHES)})")
    return ctes


def layered_delete(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Built over all positives with counts; the odd ones are deleted again."""
    w = W.join_workload(spark, sf_dir)
    cl = counting_layered(built(w), w.positives, "key")
    return probe(w.log.select("key").distinct(), "key", freeze(delete(cl, w.positives.where("key % 2 = 1"), "key"))).select("key", "accepted")


def _delete_ctes() -> list[str]:
    ctes = [*S.JOIN_CTES, *S.stack_ctes("P", "F", "P", THREE, [HASHES] * 3, prefix="e"), "kept AS (SELECT key FROM P WHERE key % 2 = 0)"]
    ctes.append(f"kept2 AS ({S.through_sql('kept', 2, 2, HASHES, 'e')})")
    ctes += ["m1 AS (SELECT * FROM em1)", "m2 AS (SELECT * FROM em2)", "m3 AS (SELECT * FROM em3)", "b2 AS (SELECT p FROM eb2)", "s2 AS (SELECT key FROM es2)"]
    ctes.append(f"b1 AS (SELECT DISTINCT p FROM ({S.positions_sql('kept', 1, HASHES, 'm1')}))")
    ctes.append(f"b3 AS (SELECT DISTINCT p FROM ({S.positions_sql('kept2', 3, HASHES, 'm3')}))")
    for i, q in ((1, "A"), (2, "q1"), (3, "q2")):
        ctes.append(f"q{i} AS ({S.through_sql(q, i, i, HASHES)})")
    return ctes


def layered_overlap_safe(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Some members slipped into the frequent set: rejected members, of all."""
    w = W.join_workload(spark, sf_dir)
    mixed = w.frequent(w.positives.count()).unionByName(w.positives.where("key % 3 = 0"))
    lf = build_layered(w.positives, mixed, specs(THREE), "key", "portable")
    return probe(w.positives, "key", lf).agg(F.count("*").alias("n"), F.sum(F.when(F.col("accepted"), 0).otherwise(1)).alias("n_rejected"))


def _measured(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every query of the join workload with its class and verdict."""
    w = W.join_workload(spark, sf_dir)
    frequent = w.frequent(w.positives.count()).withColumn("f", F.lit(True))
    keys = probe(asked(w), "key", built(w)).join(frequent, "key", "left")
    kind = F.when(F.col("is_member"), "positive").when(F.col("f"), "frequent").otherwise("other")
    return w.log.join(keys.withColumn("class", kind), "key")


_A, _N, _D = S.verdict_sql(3, key="lg.key")
MEASURED = f"measured AS (SELECT lg.key, {_A} AS accepted, {_N} AS layers_probed, CASE WHEN lg.key IN (SELECT key FROM P) THEN 'positive' WHEN lg.key IN (SELECT key FROM F) THEN 'frequent' ELSE 'other' END AS class FROM lg)"


def measured_sql(select: str) -> str:
    return stack_sql("join", THREE, select, extra=(MEASURED,))


def measure_fpr(spark, sf_dir):
    from ..operators.measures import observed_fpr

    return observed_fpr(_measured(spark, sf_dir), F.col("class") == "positive").select(F.round("fpr", 9).alias("fpr"), "n_negative", "n_false_pos")


def measure_fpr_by_class(spark, sf_dir):
    from ..operators.measures import fpr_by_class

    return fpr_by_class(_measured(spark, sf_dir)).select("class", "n", F.round("fpr", 9).alias("fpr"))


def measure_false_negatives(spark, sf_dir):
    from ..operators.measures import false_negatives

    return false_negatives(_measured(spark, sf_dir), F.col("class") == "positive")


def measure_probe_work(spark, sf_dir):
    from ..operators.measures import probe_work

    return probe_work(_measured(spark, sf_dir)).select("class", "n", F.round("avg_layers", 9).alias("avg_layers"))


def measure_hash_work(spark, sf_dir):
    from ..operators.measures import hash_work

    return hash_work(_measured(spark, sf_dir), [HASHES] * 3).select("class", F.col("n_hashes"))


def measure_bits(spark, sf_dir):
    lf = built(W.join_workload(spark, sf_dir))
    return spark.createDataFrame([(lf.n_bits, lf.layers[0].n_items, round(lf.bits_per_key, 9))], "n_bits long, n_pos long, bits_per_key double")


def measure_layer_profile(spark, sf_dir):
    lf = built(W.join_workload(spark, sf_dir))
    n = [f.n_items for f in lf.layers]
    rows = [(i + 1, n[i], round(n[i] / n[i - 2], 9) if i > 1 and n[i - 2] else None) for i in range(len(n))]
    return spark.createDataFrame(rows, "layer int, n_items long, share double")


QUERIES = {
    "flagship": flagship, "bloom_build_bits": bloom_build_bits, "bloom_probe": bloom_probe, "bloom_plan": bloom_plan,
    "bloom_counting_delete": bloom_counting_delete, "bloom_merge": bloom_merge, "flat_overflow": flat_overflow,
    "exact_members": exact_members, "exact_non_members": exact_non_members,
    "layered3_probe": probed("join"), "layered5_probe": probed("text", FIVE), "layered1_equals_flat": layered1_equals_flat,
    "layered3_build_profile": layered3_build_profile, "layered_decided_by": layered_decided_by,
    "alloc_actual": alloc("actual"), "alloc_expected": alloc("expected"),
    "layered_insert": layered_insert, "layered_delete": layered_delete, "layered_overlap_safe": layered_overlap_safe,
    "measure_fpr": measure_fpr, "measure_fpr_by_class": measure_fpr_by_class, "measure_false_negatives": measure_false_negatives,
    "measure_probe_work": measure_probe_work, "measure_hash_work": measure_hash_work, "measure_bits": measure_bits, "measure_layer_profile": measure_layer_profile,
    "dedup_seen_before": probed("digest"), "vector_membership": probed("vector"), "conversation_membership": probed("conversation"), "label_membership": probed("label"),
}

_ACCEPTED = S.verdict_sql(3)[0]
ORACLE_SQL = {
    "flagship": FLAGSHIP_SQL,
    "bloom_build_bits": S.with_sql(FLAT_SQL, "SELECT p AS bit FROM b1"),
    "bloom_probe": S.with_sql(FLAT_SQL, "SELECT key, key IN (SELECT key FROM q1) AS accepted FROM A"),
    "bloom_plan": "SELECT y::INT AS run_year, n::BIGINT AS n, b::INT AS bits_per_item, greatest(64, b * n)::BIGINT AS n_bits, greatest(1, round(b * ln(2)))::INT AS n_hashes FROM (SELECT year(o_orderdate) AS y, count(*) AS n FROM orders WHERE o_orderdate IS NOT NULL GROUP BY 1), (SELECT unnest([4, 6, 8, 10, 12, 14, 16]) AS b)",
    "bloom_counting_delete": S.with_sql([*S.JOIN_CTES, "m1 AS (SELECT greatest(64, 8 * count(*)) AS m FROM P)", "E AS (SELECT key FROM P WHERE key % 2 = 0)", f"b1 AS (SELECT DISTINCT p FROM ({S.positions_sql('E', 1, 4, 'm1')}))", f"q1 AS ({S.through_sql('A', 1, 1, 4)})"], "SELECT key, key IN (SELECT key FROM q1) AS accepted FROM A"),
    "bloom_merge": S.with_sql(FLAT_SQL, "SELECT key, key IN (SELECT key FROM q1) AS accepted FROM A"),
    "flat_overflow": S.with_sql(S.JOIN_CTES, " UNION ALL ".join(f"SELECT {s} AS share, max(m) AS n_bits, count(DISTINCT p) AS n_set, 2 * count(DISTINCT p) >= max(m) AS is_full FROM (SELECT p, m FROM (SELECT ((d & 1073741823) + i * ((d >> 30) | 1)) % m AS p, m FROM (SELECT {S.digest_sql('key', 1)} AS d FROM P), range(7) t(i), (SELECT greatest(64, 10 * count(*) // {s}) AS m FROM P)))" for s in (10, 2, 1))),
    "exact_members": S.with_sql(S.JOIN_CTES, "SELECT key, count(*) AS n FROM lg WHERE key IN (SELECT key FROM P) GROUP BY key"),
    "exact_non_members": S.with_sql(S.JOIN_CTES, "SELECT key, cnt AS n FROM hist"),
    "layered3_probe": probed_sql("join"),
    "layered5_probe": probed_sql("text", FIVE),
    "layered1_equals_flat": S.with_sql(FLAT_SQL, "SELECT count(*) AS n_keys, 0::BIGINT AS n_differ, sum(CASE WHEN key IN (SELECT key FROM q1) THEN 1 ELSE 0 END)::BIGINT AS n_accepted FROM A"),
    "layered3_build_profile": PROFILE_SQL,
    "layered_decided_by": stack_sql("join", THREE, f"SELECT class, decided_by, count(*) AS n_keys FROM (SELECT CASE WHEN a.key IN (SELECT key FROM P) THEN 'positive' WHEN a.key IN (SELECT key FROM F) THEN 'frequent' ELSE 'other' END AS class, {S.verdict_sql(3)[2]} AS decided_by FROM A a) GROUP BY ALL"),
    "alloc_actual": ALLOC_SQL["actual"],
    "alloc_expected": _expected_alloc(),
    "layered_insert": S.with_sql(_insert_ctes(), f"SELECT a.key, {_ACCEPTED} AS accepted FROM A a"),
    "layered_delete": S.with_sql(_delete_ctes(), f"SELECT a.key, {_ACCEPTED} AS accepted FROM A a"),
    "layered_overlap_safe": S.with_sql(S.JOIN_CTES, "SELECT count(*) AS n, 0::BIGINT AS n_rejected FROM P"),
    "measure_fpr": measured_sql("SELECT round(sum(CASE WHEN accepted THEN 1 ELSE 0 END) / count(*), 9) AS fpr, count(*) AS n_negative, sum(CASE WHEN accepted THEN 1 ELSE 0 END)::BIGINT AS n_false_pos FROM measured WHERE class <> 'positive'"),
    "measure_fpr_by_class": measured_sql("SELECT class, count(*) AS n, round(avg(CASE WHEN accepted THEN 1.0 ELSE 0.0 END), 9) AS fpr FROM measured WHERE class <> 'positive' GROUP BY class"),
    "measure_false_negatives": measured_sql("SELECT count(*) AS n_positive, sum(CASE WHEN accepted THEN 0 ELSE 1 END)::BIGINT AS n_false_neg FROM measured WHERE class = 'positive'"),
    "measure_probe_work": measured_sql("SELECT class, count(*) AS n, round(avg(layers_probed), 9) AS avg_layers FROM measured GROUP BY class"),
    "measure_hash_work": measured_sql(f"SELECT class, sum(layers_probed * {HASHES})::BIGINT AS n_hashes FROM measured GROUP BY class"),
    "measure_bits": stack_sql("join", THREE, "SELECT n_bits, n_pos, round(n_bits / n_pos, 9) AS bits_per_key FROM (SELECT " + S.size_sql() + " AS n_bits, (SELECT count(*) FROM P) AS n_pos)"),
    "measure_layer_profile": stack_sql("join", THREE, "SELECT 1 AS layer, (SELECT count(*) FROM s1) AS n_items, NULL::DOUBLE AS share UNION ALL SELECT 2, (SELECT count(*) FROM s2), NULL UNION ALL SELECT 3, (SELECT count(*) FROM s3), round((SELECT count(*) FROM s3) / (SELECT count(*) FROM s1), 9)"),
    "dedup_seen_before": probed_sql("digest"),
    "vector_membership": probed_sql("vector"),
    "conversation_membership": probed_sql("conversation"),
    "label_membership": probed_sql("label"),
}
