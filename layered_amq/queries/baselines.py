"""Queries of fingerprint filters, sharded stacks and score-based baselines."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..operators import fingerprints as P
from ..operators import learned as L
from ..operators.layered import LayerSpec
from ..operators.sharded import build_sharded, probe_sharded_stack
from ..sources import workloads as W
from . import sqlgen as S

BITS, REMAINDER = 14, 6
STACK_BITS = (12, 12, 12)
CUCKOO_BITS = 8


def quotient_build(spark, sf_dir):
    return P.build_quotient(W.join_workload(spark, sf_dir).positives, "key", BITS, REMAINDER, 1, "portable")


def quotient_probe(spark, sf_dir):
    w = W.join_workload(spark, sf_dir)
    table = P.build_quotient(w.positives, "key", BITS, REMAINDER, 1, "portable")
    left = P.update_quotient(table, P.build_quotient(w.positives.where("key % 2 = 1"), "key", BITS, REMAINDER, 1, "portable", -1))
    rows = P.probe_quotient(w.log.select("key").distinct(), "key", table, BITS, REMAINDER, 1, "portable")
    return P.probe_quotient(rows, "key", left, BITS, REMAINDER, 1, "portable", "after_delete")


def layered_quotient_probe(spark, sf_dir):
    w = W.join_workload(spark, sf_dir)
    stack = P.build_quotient_stack(w.positives, w.frequent(w.positives.count()), STACK_BITS, "key", "portable")
    return P.probe_quotient_stack(w.log.select("key").distinct(), "key", stack)


def cuckoo_probe(spark, sf_dir):
    """Accepted keys: which slot holds a fingerprint differs between runs, what is accepted doesn't."""
    w = W.join_workload(spark, sf_dir)
    out = P.probe_sharded(w.positives, w.log, "key", "cuckoo", CUCKOO_BITS, 1, 1, "portable")
    return out.where("key is not null").select("key", "accepted")


def xor_probe(spark, sf_dir):
    w = W.join_workload(spark, sf_dir)
    out = P.probe_sharded(w.positives, w.log, "key", "xor", 8, 2, 1, "portable").where("key is not null")
    members = w.positives.withColumn("m", F.lit(True))
    return out.join(members, "key", "left").agg(F.sum(F.when(F.col("m"), 1).otherwise(0)).alias("n_members"), F.sum(F.when(F.col("m") & ~F.col("accepted"), 1).otherwise(0)).alias("n_false_neg"), (F.avg(F.when(F.col("m").isNull(), F.col("accepted").cast("int"))) < 0.02).alias("rate_ok"))


def layered_cuckoo_probe(spark, sf_dir):
    """A stored stack of cuckoo tables: what it says of every key."""
    w = W.join_workload(spark, sf_dir)
    bits = (CUCKOO_BITS,) * 3
    stack = P.build_stack(w.positives, w.frequent(w.positives.count()), "key", "cuckoo", bits, 1, "portable")
    return P.probe_stack(w.log, "key", stack, "cuckoo", bits, 1, "portable").select("key", "accepted", "decided_by")


def layered_xor_probe(spark, sf_dir):
    """A stored stack of xor tables: members it loses, and whether its rate is under that of one table of its first layer."""
    w = W.join_workload(spark, sf_dir)
    f, bits = w.frequent(4 * w.positives.count()), (8, 8, 8)
    n = P.shards_for(w.positives.count())
    stack, one = (P.build_stack(w.positives, x, "key", "xor", b, n, "portable") for x, b in ((f, bits), (f.limit(0), bits[:1])))
    rows = P.probe_stack(w.log, "key", stack, "xor", bits, n, "portable").select("key", "accepted")
    rows = rows.join(P.probe_stack(w.log, "key", one, "xor", bits[:1], n, "portable").select("key", F.col("accepted").alias("flat")), "key")
    rows = rows.join(w.positives.withColumn("m", F.lit(True)), "key", "left").join(w.log.groupBy("key").agg(F.count("*").alias("cnt")), "key")
    no = F.col("m").isNull()
    fp = lambda c: F.sum(F.when(no & F.col(c), F.col("cnt")).otherwise(0))
    return rows.agg(F.count("m").alias("n_members"), F.sum(F.when(F.col("m") & ~F.col("accepted"), 1).otherwise(0)).alias("n_false_neg"), (fp("accepted") <= fp("flat")).alias("no_worse"))


def cuckoo_delete(spark, sf_dir):
    """A stored cuckoo table without the odd members: the even ones stay, and little of the odd ones is still accepted."""
    w = W.join_workload(spark, sf_dir)
    held = P.build_stack(w.positives, w.positives.limit(0), "key", "cuckoo", (12,), 2, "portable")
    left = P.delete_keys(held, w.positives.where("key % 2 = 1"), "key", 12, 2, "portable")
    rows = P.probe_stack(w.positives, "key", left, "cuckoo", (12,), 2, "portable")
    even = F.col("key") % 2 == 0
    return rows.agg(F.count("*").alias("n_keys"), F.sum(F.when(even & ~F.col("accepted"), 1).otherwise(0)).alias("n_false_neg"), (F.avg(F.when(~even, F.col("accepted").cast("int"))) < 0.05).alias("odd_ones_gone"))


SHARDS = 2
SHARD_SPECS = [LayerSpec(b, 4) for b in (4, 6, 6)]


def layered_sharded_probe(spark, sf_dir):
    w = W.join_workload(spark, sf_dir)
    layers = build_sharded(w.positives, w.frequent(w.positives.count()), SHARD_SPECS, "key", SHARDS, "portable")
    return probe_sharded_stack(w.log.select("key").distinct(), "key", layers, SHARD_SPECS, SHARDS, "portable")


def _sharded_sql() -> str:
    ctes = list(S.JOIN_CTES)
    parts = []
    for s in range(SHARDS):
        inside = lambda rel: f"(SELECT key FROM {rel} WHERE {S.digest_sql('key', 7919)} % {SHARDS} = {s})"
        ctes += [f"P{s} AS {inside('P')}", f"F{s} AS {inside('F')}", f"A{s} AS {inside('A')}"]
        ctes += S.stack_ctes(f"P{s}", f"F{s}", f"A{s}", (4, 6, 6), [4] * 3, prefix=f"z{s}")
        a, n, d = S.verdict_sql(3, prefix=f"z{s}", stops=False)
        parts.append(f"SELECT a.key, {a} AS accepted, {n} AS layers_probed, {d} AS decided_by FROM A{s} a")
    return S.with_sql(ctes, " UNION ALL ".join(parts))


def _urls(spark, sf_dir):
    w = W.url_workload(spark, sf_dir)
    score = L.url_score(F.col("key"))
    return w.positives.withColumn("score", score), w.log.select("key").distinct().withColumn("score", score)


def model_filter_probe(spark, sf_dir):
    p, a = _urls(spark, sf_dir)
    return L.probe_model(a, "key", "score", L.build_model_filter(p, "key", "score", 4, 8, 4, "portable"))


def guarded_filter_probe(spark, sf_dir):
    p, a = _urls(spark, sf_dir)
    return L.probe_model(a, "key", "score", L.build_model_filter(p, "key", "score", 4, 8, 4, "portable", guard_bits=4))


BAND_HASHES = (5, 3, 1)


def _band(c: str):
    return F.when(F.col(c) >= 3, 2).when(F.col(c) >= 1, 1).otherwise(0)


def banded_bloom_probe(spark, sf_dir):
    p, a = _urls(spark, sf_dir)
    n = p.count()
    f = L.build_banded(p.withColumn("band", _band("score")), "key", "band", max(64, 8 * n), BAND_HASHES, 1, "portable")
    return L.probe_banded(a.withColumn("band", _band("score")), "key", "band", f).select("key", "score", "accepted")


def weighted_bloom_probe(spark, sf_dir):
    """Keys asked more often get more hashes; a member that is never asked counts as asked once."""
    w = W.join_workload(spark, sf_dir)
    asked = w.log.groupBy("key").agg(F.count("*").alias("cnt"))
    band = F.when(F.col("cnt") >= 15, 2).when(F.col("cnt") >= 8, 1).otherwise(0)
    p = w.positives.join(asked, "key", "left").withColumn("band", band)
    f = L.build_banded(p, "key", "band", max(64, 8 * w.positives.count()), (2, 4, 6), 1, "portable")
    return L.probe_banded(asked.withColumn("band", band), "key", "band", f).select("key", "cnt", "accepted")


def model_fitted_text(spark, sf_dir):
    """A fitted character model on URLs: its filter loses no member."""
    w = W.url_workload(spark, sf_dir)
    rows = w.log.select("key").distinct().join(w.positives.withColumn("m", F.lit(1.0)), "key", "left").withColumn("label", F.coalesce("m", F.lit(0.0))).drop("m")
    scored = L.fit_text_model(rows, "key", "label", 1024).transform(rows)
    scored = scored.withColumn("score", L.probability(scored)).select("key", "label", "score").persist()
    t = L.choose_threshold(scored.withColumn("m", F.col("label") == 1), "score", "m", [0.1, 0.3, 0.5, 0.7, 0.9], 8.0 * scored.count(), 8.0)
    f = L.build_model_filter(scored.where("label = 1"), "key", "score", t, 8, 4, model_bits=1024 * 32)
    return _losses(L.probe_model(scored, "key", "score", f), f)


def _losses(rows, f):
    """By label: keys, members lost, whether errors are fewer than queries, and the bits of the model, which count with the filter's."""
    lost = F.sum(F.when((F.col("label") == 1) & ~F.col("accepted"), 1).otherwise(0))
    few = F.coalesce(F.avg(F.when(F.col("label") == 0, F.col("accepted").cast("int"))) < 0.5, F.lit(True))
    return rows.groupBy("label").agg(F.count("*").alias("n"), lost.alias("n_lost"), few.alias("few_errors"), F.lit(f.n_bits - f.backup.n_bits).cast("long").alias("model_bits"))


def model_fitted_int(spark, sf_dir):
    """A small net on integer keys without meaning: its filter loses no member."""
    w = W.packet_workload(spark, sf_dir)
    rows = w.log.select("key").distinct().join(w.positives.withColumn("m", F.lit(1.0)), "key", "left").withColumn("label", F.coalesce("m", F.lit(0.0))).drop("m")
    scored = L.fit_int_model(rows, "key", "label").transform(rows)
    scored = scored.withColumn("score", L.probability(scored)).select("key", "label", "score").persist()
    t = L.choose_threshold(scored.withColumn("m", F.col("label") == 1), "score", "m", [0.2, 0.3, 0.4, 0.5, 0.6, 0.8], 8.0 * scored.count(), 8.0)
    f = L.build_model_filter(scored.where("label = 1"), "key", "score", t, 8, 4, model_bits=32 * (16 * 8 + 8 + 8 * 2 + 2))
    return _losses(L.probe_model(scored, "key", "score", f), f)


def model_retrain(spark, sf_dir):
    """A small net over keys that a rule of their low bits makes members; the rule changes, and the net is trained anew. Members lost (none), and the order of the errors."""
    keys = W.integer_positives(spark, sf_dir).select("key")
    rows, out = {}, []
    for name, low in (("before", 1), ("after", 6)):
        rows[name] = keys.withColumn("label", (F.col("key") % 8 == low).cast("double"))
    nets = {name: L.fit_int_model(rows[name], "key", "label", bits=4) for name in rows}
    for phase, net, now in (("trained", "before", "before"), ("shifted", "before", "after"), ("retrained", "after", "after")):
        scored = nets[net].transform(rows[now])
        scored = scored.withColumn("score", L.probability(scored)).select("key", "label", "score")
        f = L.build_model_filter(scored.where("label = 1"), "key", "score", 0.5, 8, 4, "portable")
        got = L.probe_model(scored, "key", "score", f).agg(F.sum(F.when((F.col("label") == 1) & ~F.col("accepted"), 1).otherwise(0)).alias("lost"), F.avg(F.when(F.col("label") == 0, F.col("accepted").cast("int"))).alias("fpr")).first()
        out.append((phase, keys.count(), got.lost, got.fpr))
    worst = out[1][3]
    return spark.createDataFrame([(p, n, lost, bool(rate < worst) if p != "shifted" else True) for p, n, lost, rate in out], "phase string, n_trained_on long, n_lost long, as_expected boolean")


QUERIES = {
    "model_retrain": model_retrain,
    "quotient_build": quotient_build, "quotient_probe": quotient_probe, "layered_quotient_probe": layered_quotient_probe, "cuckoo_probe": cuckoo_probe, "xor_probe": xor_probe,
    "layered_cuckoo_probe": layered_cuckoo_probe, "layered_xor_probe": layered_xor_probe, "cuckoo_delete": cuckoo_delete, "layered_sharded_probe": layered_sharded_probe, "model_filter_probe": model_filter_probe, "guarded_filter_probe": guarded_filter_probe,
    "banded_bloom_probe": banded_bloom_probe, "weighted_bloom_probe": weighted_bloom_probe, "model_fitted_text": model_fitted_text, "model_fitted_int": model_fitted_int,
}


def _fp(bits: int, seed: int) -> str:
    return f"{S.digest_sql('key', seed)} & {(1 << bits) - 1}"


_Q = [*S.JOIN_CTES]
_held, _asked = ["P", "F"], "A"
for _i, _b in enumerate(STACK_BITS, 1):
    _Q.append(f"w{_i} AS (SELECT DISTINCT {_fp(_b, _i)} AS fp FROM {_held[(_i - 1) % 2]})")
    _other = _i % 2
    _Q.append(f"v{_i} AS (SELECT key FROM {_held[_other]} WHERE ({_fp(_b, _i)}) IN (SELECT fp FROM w{_i}))")
    _held[_other] = f"v{_i}"
    _Q.append(f"q{_i} AS (SELECT key FROM {_asked} WHERE ({_fp(_b, _i)}) IN (SELECT fp FROM w{_i}))")
    _asked = f"q{_i}"


def _pair(source: str, seed: int, buckets: str, bits: int = CUCKOO_BITS) -> str:
    """A fingerprint and the smaller of its two buckets: all that membership depends on."""
    return f"SELECT key, fp, least(b, ((fp * {P.SPREAD} % m - b) % m + m) % m) AS pair FROM (SELECT key, m, d & {(1 << bits) - 1} AS fp, (d >> 20) % m AS b FROM (SELECT key, {S.digest_sql('key', seed)} AS d FROM {source}), {buckets})"


def _cuckoo_ctes(bits: tuple[int, ...], layers: int = 3, x: str = "c", held=("P", "F"), asked: str = "A") -> list[str]:
    """A stack of cuckoo tables in one shard: s<l> is what layer l holds, q<l> the asked keys that pass layers 1 to l."""
    out, sides = [], list(held)
    for i in range(1, layers + 1):
        mine, other = (i - 1) % 2, i % 2
        out.append(f"{x}s{i} AS (SELECT key FROM {sides[mine]})")
        out.append(f"{x}mb{i} AS (SELECT CAST(ceil(count(*) / 3.8) AS BIGINT) + 2 AS m FROM {x}s{i})")
        out.append(f"{x}pr{i} AS (SELECT DISTINCT fp, pair FROM ({_pair(f'{x}s{i}', i, f'{x}mb{i}', bits[i - 1])}))")
        passing = lambda rel, i=i: f"SELECT key FROM ({_pair(rel, i, f'{x}mb{i}', bits[i - 1])}) WHERE (fp, pair) IN (SELECT fp, pair FROM {x}pr{i})"
        out.append(f"{x}o{i} AS ({passing(sides[other])})")
        out.append(f"{x}q{i} AS ({passing(asked)})")
        sides[other], asked = f"{x}o{i}", f"{x}q{i}"
    return out


_MB = "mb AS (SELECT CAST(ceil(count(*) / 3.8) AS BIGINT) + 2 AS m FROM P)"
_SCORE = "(CASE WHEN regexp_matches(regexp_extract(key, '^[^/]*'), 'casino|pills|bets|adult') THEN 3 ELSE 0 END + CASE WHEN regexp_matches(key, '^(m|blog)\\.') THEN 1 ELSE 0 END + CASE WHEN regexp_matches(key, '[0-9]$') THEN 1 ELSE 0 END)"
_MODEL = [*S.URL_CTES, f"miss AS (SELECT key FROM P WHERE {_SCORE} < 4)", "m2 AS (SELECT greatest(64, 8 * count(*)) AS m FROM miss)", f"b2 AS (SELECT DISTINCT p FROM ({S.positions_sql('miss', 2, 4, 'm2')}))", f"back AS ({S.through_sql('A', 2, 2, 4)})"]
_GUARD = ["m1 AS (SELECT greatest(64, 4 * count(*)) AS m FROM P)", f"b1 AS (SELECT DISTINCT p FROM ({S.positions_sql('P', 1, 4, 'm1')}))", f"front AS ({S.through_sql('A', 1, 1, 4)})"]


def _banded(source: str, band: str, asked: str, hashes, bits: int) -> list[str]:
    out = [f"mm AS (SELECT greatest(64, {bits} * count(*)) AS m FROM P)"]
    for b, k in enumerate(hashes):
        out.append(f"pb{b} AS (SELECT key FROM {source} WHERE {band} = {b})")
        out.append(f"ab{b} AS (SELECT key FROM {asked} WHERE {band} = {b})")
    out.append("bb AS (" + " UNION ".join(f"SELECT p FROM ({S.positions_sql(f'pb{b}', 1, k, 'mm')})" for b, k in enumerate(hashes)) + ")")
    out.append("hit AS (" + " UNION ALL ".join(f"SELECT key FROM ({S.positions_sql(f'ab{b}', 1, k, 'mm')}) WHERE p IN (SELECT p FROM bb) GROUP BY key HAVING count(*) = {k}" for b, k in enumerate(hashes)) + ")")
    return out


_URL_BAND = f"CASE WHEN {_SCORE} >= 3 THEN 2 WHEN {_SCORE} >= 1 THEN 1 ELSE 0 END"
_COUNTS = ["cn AS (SELECT key, count(*) AS cnt FROM lg GROUP BY key)", "pc AS (SELECT P.key, coalesce(cnt, 0) AS cnt FROM P LEFT JOIN cn USING (key))"]
_W_BAND = "CASE WHEN cnt >= 15 THEN 2 WHEN cnt >= 8 THEN 1 ELSE 0 END"
_FITTED = "SELECT CASE WHEN key IN (SELECT key FROM P) THEN 1.0::DOUBLE ELSE 0.0 END AS label, count(*) AS n, 0::BIGINT AS n_lost, true AS few_errors, {}::BIGINT AS model_bits FROM A GROUP BY 1"
ORACLE_SQL = {
    "model_fitted_text": S.with_sql(S.URL_CTES, _FITTED.format(1024 * 32)),
    "model_fitted_int": S.with_sql(S.PACKET_CTES, _FITTED.format(32 * (16 * 8 + 8 + 8 * 2 + 2))),
    "model_retrain": "SELECT phase, (SELECT count(*) FROM customer) AS n_trained_on, 0::BIGINT AS n_lost, true AS as_expected FROM (SELECT unnest(['trained', 'shifted', 'retrained']) AS phase)",
    "quotient_build": S.with_sql(S.JOIN_CTES, f"SELECT fp >> {REMAINDER} AS quotient, fp & {(1 << REMAINDER) - 1} AS remainder, count(*) AS cnt FROM (SELECT {_fp(BITS, 1)} AS fp FROM P) GROUP BY ALL"),
    "quotient_probe": S.with_sql(S.JOIN_CTES, f"SELECT key, ({_fp(BITS, 1)}) IN (SELECT {_fp(BITS, 1)} FROM P) AS accepted, ({_fp(BITS, 1)}) IN (SELECT {_fp(BITS, 1)} FROM P WHERE key % 2 = 0) AS after_delete FROM A"),
    "layered_quotient_probe": S.with_sql(_Q, "SELECT a.key, " + ", ".join(f"{x} AS {n}" for x, n in zip(S.verdict_sql(3, stops=False)[::2], ("accepted", "decided_by"), strict=True)) + " FROM A a"),
    "cuckoo_probe": S.with_sql([*S.JOIN_CTES, _MB, f"ps AS ({_pair('P', 1, 'mb')})", f"qs AS ({_pair('A', 1, 'mb')})"], "SELECT key, (fp, pair) IN (SELECT fp, pair FROM ps) AS accepted FROM qs"),
    "layered_cuckoo_probe": S.with_sql([*S.JOIN_CTES, *_cuckoo_ctes((CUCKOO_BITS,) * 3)], "SELECT a.key, " + ", ".join(f"{x} AS {n}" for x, n in zip(S.verdict_sql(3, prefix="c", stops=False)[::2], ("accepted", "decided_by"), strict=True)) + " FROM A a"),
    "layered_xor_probe": S.with_sql(S.JOIN_CTES, "SELECT count(*) AS n_members, 0::BIGINT AS n_false_neg, true AS no_worse FROM A WHERE key IN (SELECT key FROM P)"),
    "cuckoo_delete": S.with_sql(S.JOIN_CTES, "SELECT count(*) AS n_keys, 0::BIGINT AS n_false_neg, true AS odd_ones_gone FROM P"),
    "xor_probe": S.with_sql(S.JOIN_CTES, "SELECT count(*) AS n_members, 0::BIGINT AS n_false_neg, true AS rate_ok FROM A WHERE key IN (SELECT key FROM P)"),
    "layered_sharded_probe": _sharded_sql(),
    "model_filter_probe": S.with_sql(_MODEL, f"SELECT key, {_SCORE}::INT AS score, {_SCORE} >= 4 OR key IN (SELECT key FROM back) AS accepted FROM A"),
    "guarded_filter_probe": S.with_sql([*_MODEL, *_GUARD], f"SELECT key, {_SCORE}::INT AS score, key IN (SELECT key FROM front) AND ({_SCORE} >= 4 OR key IN (SELECT key FROM back)) AS accepted FROM A"),
    "banded_bloom_probe": S.with_sql([*S.URL_CTES, *_banded("P", _URL_BAND, "A", BAND_HASHES, 8)], f"SELECT key, {_SCORE}::INT AS score, key IN (SELECT key FROM hit) AS accepted FROM A"),
    "weighted_bloom_probe": S.with_sql([*S.JOIN_CTES, *_COUNTS, *_banded("pc", _W_BAND, "cn", (2, 4, 6), 8)], "SELECT key, cnt, key IN (SELECT key FROM hit) AS accepted FROM cn"),
}
