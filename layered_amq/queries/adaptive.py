"""Queries of the adaptive filter: replays, monitoring, streams."""

from __future__ import annotations

import uuid
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..functions.metrics import BASES
from ..operators.layered import LayerSpec, build_layered, probe
from ..plans import workload as K
from ..sources import workloads as W
from ..streaming import adaptive as A
from . import sqlgen as S
from .workload import zipf_sql

SPECS = tuple(LayerSpec(b, 4) for b in (8, 6, 6))
ORDINALS = ("first", "second", "third", "fourth", "fifth", "sixth", "seventh", "eighth", "ninth")


def ordinal(i: int) -> str:
    return ORDINALS[i] if i < len(ORDINALS) else f"{i + 1}."


def sizes(spark, sf_dir) -> tuple[int, int, int]:
    """(draws, capacity, window) by the number of positives."""
    n = W.integer_positives(spark, sf_dir).count()
    return 12 * n, n // 20, 2 * n // 3


def mixed(spark, sf_dir, ranked=None):
    """Draws in an order that isn't that of popularity: seq is spread by a fixed multiplier."""
    n = sizes(spark, sf_dir)[0]
    w = K.zipf_weights(W.integer_negatives(spark, sf_dir) if ranked is None else ranked, 1.0)
    d = K.zipf_draws(w.select("rank", "key", "weight"), n).select("seq", "rank", "key")
    return d.withColumn("seq", (F.col("seq") * 7919 + 13) % n)


def _replay(spark, sf_dir):
    return A.replay(mixed(spark, sf_dir).select("seq", "key"), W.integer_positives(spark, sf_dir), SPECS, sizes(spark, sf_dir)[1], "key", "portable")


def adaptive_replay(spark, sf_dir):
    return A.phase_breakdown(_replay(spark, sf_dir).served)


def adaptive_phase_breakdown(spark, sf_dir):
    """Queries, false positives and cost by phase: 4 for the probe of a negative, 100 for an access."""
    rows = A.phase_breakdown(_replay(spark, sf_dir).served)
    return rows.select("phase", "n_queries", "n_fp", (F.col("n_queries") * 4 + F.col("n_fp") * 100).alias("cost"))


def adaptive_fill_curve(spark, sf_dir):
    p = W.integer_positives(spark, sf_dir)
    return A.fill_curve(mixed(spark, sf_dir).select("seq", "key"), p, A.first_layer(p, SPECS[0], "key", "portable"), sizes(spark, sf_dir)[2])


def adaptive_monitor(spark, sf_dir):
    rows = A.watch(A.windows_of(_replay(spark, sf_dir).served, sizes(spark, sf_dir)[2]), 0.02)
    return rows.select("window_id", "n", "n_fp", F.round("fpr", 9).alias("fpr"), F.round("prev_fpr", 9).alias("prev_fpr"), "alarm")


def _reversed_half(spark, sf_dir):
    """The same draws asked again with popularity turned round: rank r becomes n + 1 - r."""
    ranked = W.integer_negatives(spark, sf_dir)
    n = ranked.count()
    back = ranked.select((F.lit(n + 1) - F.col("rank")).alias("rank"), F.col("key"))
    first = mixed(spark, sf_dir, ranked)
    second = first.drop("key").join(back, "rank").select((F.col("seq") + sizes(spark, sf_dir)[0]).alias("seq"), "key")
    return first.select("seq", "key"), second


#: Bits for each positive when the filter is planned anew.
BUDGET = 10.0


def _episodes(spark, sf_dir) -> list[A.Episode]:
    """Both halves as one log under the monitor. A plan lasts for as many queries as a half has."""
    p = W.integer_positives(spark, sf_dir)
    first, second = _reversed_half(spark, sf_dir)
    n, capacity, every = sizes(spark, sf_dir)
    # Windows too small to judge are put together.
    monitor, every = A.Monitor(), max(1, every)
    every *= -(-monitor.least // every)
    plan = lambda shape: A.quick_plan(shape, p.na.drop().distinct().count(), n, BUDGET, BASES["bloom"])
    return A.watched_replay(first.unionByName(second), p, SPECS, capacity, every, plan, "key", "portable", monitor)


def adaptive_shift_replay(spark, sf_dir):
    """Learn, serve and watch over both halves; the monitor alone says when to learn again, or to plan and build from scratch.

    A phase's name begins with the number of its start from layer 1. What is served after the
    reversal by a stack that was full before it is stale.
    """
    n, parts = sizes(spark, sf_dir)[0], []
    for i, e in enumerate(_episodes(spark, sf_dir)):
        name = F.concat(F.lit(f"{ordinal(i)}_"), "phase")
        if e.activation is not None and e.activation < n:
            name = F.when(F.col("seq") >= n, "stale").otherwise(name)
        parts.append(e.served.select("seq", name.alias("phase"), "is_fp"))
    return reduce(DataFrame.unionByName, parts).groupBy("phase").agg(F.min("seq").alias("first_seq"), F.max("seq").alias("last_seq"), F.sum(F.col("is_fp").cast("long")).alias("n_fp"))


def adaptive_vs_static(spark, sf_dir):
    """False positives of the flat layer alone, of the adaptive filter, and of a stack that knew the workload."""
    p = W.integer_positives(spark, sf_dir)
    log = mixed(spark, sf_dir).select("seq", "key")
    one = A.first_layer(p, SPECS[0], "key", "portable")
    top = W.integer_negatives(spark, sf_dir).where(F.col("rank") <= 20 * sizes(spark, sf_dir)[1]).select("key")
    static = build_layered(p, top, SPECS, "key", "portable")
    fp = lambda name, lf: probe(log, "key", lf).agg(F.lit(name).alias("filter"), F.sum(F.col("accepted").cast("long")).alias("n_fp"))
    adaptive = _replay(spark, sf_dir).served.agg(F.lit("adaptive").alias("filter"), F.sum(F.col("is_fp").cast("long")).alias("n_fp"))
    return fp("flat", one).unionByName(fp("static", static)).unionByName(adaptive)


def adaptive_expected_capture(spark, sf_dir):
    hist = W.join_workload(spark, sf_dir).histogram()
    shape = K.rank_frequency(hist).crossJoin(F.broadcast(K.unseen_mass(hist)))
    psi, size = K.expected_capture(shape, F.col("q"), F.col("unseen"), F.col("n_obs"))
    return shape.crossJoin(F.broadcast(spark.createDataFrame([(n,) for n in (100, 1000, 10000)], "n_obs int"))).groupBy("n_obs").agg(F.round(psi, 9).alias("psi"), F.round(size, 6).alias("n_freq"))


def adaptive_capacity_grid(spark, sf_dir):
    """How many queries the quick strategy watches, its first rate and its expected error, by lifetime."""
    hist = W.join_workload(spark, sf_dir).histogram()
    u = K.unseen_mass(hist).first().unseen
    shape = [(r.cnt, r.n_keys) for r in K.rank_frequency(hist).collect()]
    n = W.join_workload(spark, sf_dir).positives.count()
    rows = []
    for life in (1_000, 10_000, 100_000):
        watched, rates, error = A.quick_capacity(shape, float(u), n, life, 10.0, BASES["bloom"])
        rows.append((life, watched, rates[0], round(error, 9)))
    return spark.createDataFrame(rows, "lifetime long, watched long, first_rate double, error double")


def adaptive_stream(spark, sf_dir):
    """The packet log as a stream of files, one a week: batches, negatives, the stack's layers at the end, whether it was extended while serving."""
    w = W.packet_workload(spark, sf_dir)
    key = (F.col("user_id") * 100 + F.get_json_object("props", "$.k").cast("long")).alias("key")
    ev = W.table(spark, sf_dir, "events")
    base = spark.conf.get("spark.checkpoint.dir", None) or spark.conf.get("spark.sql.warehouse.dir")
    root = f"{base.rstrip('/')}/adaptive-{uuid.uuid4().hex}"
    ev.withColumn("week", F.floor(F.dayofmonth("ts") / 8)).repartition("week").write.partitionBy("week").parquet(f"{root}/events")
    stream = spark.readStream.schema(T.StructType([*ev.schema.fields, T.StructField("week", T.IntegerType())])).option("maxFilesPerTrigger", 1).parquet(f"{root}/events").select(key)
    af = A.AdaptiveFilter(w.positives, "key", SPECS, max(1, ev.count() // 500), (0.02, 0.02), monitor=A.Monitor(least=10**9))
    af.attach(stream, f"{root}/state").awaitTermination()
    h = af.history()
    return h.agg(F.count("*").alias("n_batches"), F.sum("n_negative").alias("n_negative"), F.max("n_layers").alias("n_layers"), (F.sum(F.when(F.col("action") == "extend", 1).otherwise(0)) == 1).alias("extended_once"))


QUERIES = {
    "adaptive_replay": adaptive_replay, "adaptive_phase_breakdown": adaptive_phase_breakdown, "adaptive_fill_curve": adaptive_fill_curve, "adaptive_monitor": adaptive_monitor,
    "adaptive_shift_replay": adaptive_shift_replay, "adaptive_vs_static": adaptive_vs_static, "adaptive_expected_capture": adaptive_expected_capture,
    "adaptive_capacity_grid": adaptive_capacity_grid, "adaptive_stream": adaptive_stream,
}


DRAWS_SQL = zipf_sql("1.0") + """, e AS (SELECT rank, key, round(hi - weight, 12) AS lo, CASE WHEN rank = (SELECT max(rank) FROM w) THEN 1.0 ELSE round(hi, 12) END AS hi FROM (SELECT rank, key, weight, sum(weight) OVER (ORDER BY rank) AS hi FROM w)),
    sz AS (SELECT 12 * count(*) AS n, count(*) // 20 AS cap, 2 * count(*) // 3 AS win FROM customer),
    lg AS (SELECT (i * 7919 + 13) % n AS seq, rank, key FROM (SELECT i, n, (i + 0.5::DOUBLE) / n AS q FROM (SELECT n, unnest(range(n)) AS i FROM sz)) JOIN e ON q > lo AND q <= hi)"""
DRAWS, CAPACITY, EVERY = (f"(SELECT {c} FROM sz)" for c in ("n", "cap", "win"))


def _learn(prefix: str, log: str, p: str = "P", since: int = -1) -> list[str]:
    """CTEs of one collection and the two layers after it, for a log (seq, key) of absent keys."""
    x = prefix
    return [
        f"{x}A AS (SELECT DISTINCT key FROM {log})",
        f"{x}m1 AS (SELECT greatest(64, 8 * count(*)) AS m FROM {p})",
        f"{x}b1 AS (SELECT DISTINCT p FROM ({S.positions_sql(p, 1, 4, x + 'm1')}))",
        f"{x}q1 AS ({S.through_sql(x + 'A', 1, 1, 4, x)})",
        f"{x}first AS (SELECT key, min(seq) AS first FROM {log} WHERE key IN (SELECT key FROM {x}q1) GROUP BY key)",
        f"{x}act AS (SELECT CASE WHEN count(*) = {CAPACITY} THEN max(first) END AS done FROM (SELECT first FROM {x}first ORDER BY first LIMIT {CAPACITY}))",
        f"{x}s2 AS (SELECT key FROM {x}first WHERE first <= (SELECT done FROM {x}act))",
        f"{x}m2 AS (SELECT greatest(64, 6 * count(*)) AS m FROM {x}s2)",
        f"{x}b2 AS (SELECT DISTINCT p FROM ({S.positions_sql(x + 's2', 2, 4, x + 'm2')}))",
        f"{x}s3 AS ({S.through_sql(p, 2, 2, 4, x)})",
        f"{x}m3 AS (SELECT greatest(64, 6 * count(*)) AS m FROM {x}s3)",
        f"{x}b3 AS (SELECT DISTINCT p FROM ({S.positions_sql(x + 's3', 3, 4, x + 'm3')}))",
        f"{x}q2 AS ({S.through_sql(x + 'q1', 2, 2, 4, x)})",
        f"{x}q3 AS ({S.through_sql(x + 'q2', 3, 3, 4, x)})",
        f"{x}served AS (SELECT seq, key, CASE WHEN done IS NULL OR seq <= done THEN 'collect' ELSE 'serve' END AS phase, key IN (SELECT key FROM {x}q1) AND (done IS NULL OR seq <= done OR key NOT IN (SELECT key FROM {x}q2) OR key IN (SELECT key FROM {x}q3)) AS is_fp FROM {log}, {x}act)",
    ]


_P = "P AS (SELECT c_custkey AS key FROM customer)"
_ONE = [DRAWS_SQL, _P, *_learn("r", "lg")]
_FIRSTS = "SELECT i * win AS seq, (SELECT count(*) FROM rfirst WHERE first < i * win) AS n_distinct_fp FROM (SELECT win, unnest(range(1, (SELECT max(seq) FROM lg) // win + 2)) AS i FROM sz)"


def _layer_sql(layer: int, held: str, bits: int) -> list[str]:
    """CTEs of one layer of an episode: size and hashes as specified, or by the planned rate a<layer>; its bits."""
    planned = f"-log2(a{layer}) / ln(2)"
    return [
        f"m{layer} AS (SELECT CASE WHEN a{layer} IS NULL THEN greatest(64, {bits} * n) ELSE greatest(64, CAST(ceil({planned} * n) AS BIGINT)) END AS m, CASE WHEN a{layer} IS NULL THEN 4 ELSE greatest(1, CAST(round_even({planned} * ln(2), 0) AS BIGINT)) END AS h FROM s, (SELECT count(*) AS n FROM {held}))",
        f"b{layer} AS (SELECT DISTINCT p FROM ({_places_sql(held, layer)}))",
    ]


def _places_sql(source: str, layer: int) -> str:
    return f"SELECT key, h, ((d & 1073741823) + i * ((d >> 30) | 1)) % m AS p FROM (SELECT key, d, m, h, unnest(range(h)) AS i FROM (SELECT key, {S.digest_sql('key', layer)} AS d FROM {source}), m{layer})"


def _pass_sql(source: str, layer: int) -> str:
    return f"SELECT key FROM ({_places_sql(source, layer)}) WHERE p IN (SELECT p FROM b{layer}) GROUP BY key HAVING count(*) = any_value(h)"


#: One episode, from the state s: where it starts, alarms in a row, planned rates (null: as specified), capacity, shape.
_EPISODE = [
    "s AS (SELECT * FROM ep WHERE since <= (SELECT max(seq) FROM halves))",
    "l AS (SELECT seq, key FROM halves, s WHERE seq >= since)",
    *_layer_sql(1, "pd", 8),
    f"q1 AS ({_pass_sql('(SELECT DISTINCT key FROM l WHERE key NOT IN (SELECT key FROM pd))', 1)})",
    "fs AS (SELECT key, min(seq) AS first FROM l WHERE key IN (SELECT key FROM q1) GROUP BY key)",
    "act AS (SELECT max(first) AS done FROM (SELECT first, row_number() OVER (ORDER BY first, key) AS i FROM fs), s WHERE i = cap)",
    "s2 AS (SELECT key FROM fs, act WHERE first <= done)",
    *_layer_sql(2, "s2", 6),
    f"s3 AS ({_pass_sql('pd', 2)})",
    *_layer_sql(3, "s3", 6),
    f"q2 AS ({_pass_sql('q1', 2)})",
    f"q3 AS ({_pass_sql('q2', 3)})",
    "v AS (SELECT seq, key, done, done IS NULL OR seq <= done AS collects, key NOT IN (SELECT key FROM pd) AS absent, key IN (SELECT key FROM q1) AND (done IS NULL OR seq <= done OR key NOT IN (SELECT key FROM q2) OR key IN (SELECT key FROM q3)) AS is_fp FROM l, act)",
    "sh AS (SELECT sh.cnt, sh.n FROM (SELECT unnest(shape) AS sh FROM s WHERE shape IS NOT NULL) UNION ALL SELECT cnt, count(*) AS n FROM (SELECT count(*) AS cnt FROM v, s WHERE shape IS NULL AND absent AND seq <= done GROUP BY key) GROUP BY cnt)",
    "fq AS (SELECT n, (1 - u) * cnt / q AS f FROM sh, (SELECT sum(cnt * n) AS q, sum(CASE WHEN cnt = 1 THEN n ELSE 0 END) / sum(cnt * n) AS u FROM sh))",
    "ps AS (SELECT sum(n * f * (1 - (1 - f) ** seen)) AS psi FROM fq, (SELECT count(*) AS seen FROM v WHERE absent AND seq <= done))",
    "rt AS (SELECT ((SELECT count(*) FROM b1) / m1.m) ** m1.h AS r1, ((SELECT count(*) FROM b2) / m2.m) ** m2.h AS r2, ((SELECT count(*) FROM b3) / m3.m) ** m3.h AS r3 FROM m1, m2, m3)",
    "ex AS (SELECT psi * r1 * r3 + (1 - psi) * (r1 * r2 * r3 + r1 * (1 - r2)) AS expected FROM ps, rt)",
    "wd AS (SELECT wid, abs(n_fp / n - expected) > 0.5 * expected AND expected > 0 AS off FROM ex, (SELECT seq // big AS wid, count(*) AS n, sum(CASE WHEN is_fp THEN 1 ELSE 0 END) AS n_fp FROM v, wz WHERE absent AND seq >= (done // big + 1) * big AND seq < (SELECT max(seq) + 1 FROM halves) // big * big GROUP BY 1) WHERE n >= 500)",
    "al AS (SELECT (w0 + 1) * big - 1 AS until, CASE WHEN w0 IS NULL THEN 0 WHEN w0 > (SELECT min(wid) FROM wd) THEN 1 ELSE alarms + 1 END AS rings FROM (SELECT min(wid) AS w0 FROM wd WHERE off), wz, s)",
    # Planned anew: the shape of all that this episode was asked, and the grid of the quick strategy.
    "ns AS (SELECT cnt, count(*) AS n FROM (SELECT count(*) AS cnt FROM v, al WHERE rings > 1 AND absent AND seq <= until GROUP BY key) GROUP BY cnt)",
    "nf AS (SELECT n, u, (1 - u) * cnt / q AS f FROM ns, (SELECT sum(cnt * n) AS q, sum(CASE WHEN cnt = 1 THEN n ELSE 0 END) / sum(cnt * n) AS u FROM ns))",
    f"lf AS (SELECT life, i, greatest(1, CAST(round(pow(life::DOUBLE, i / 40)) AS BIGINT)) AS watched FROM (SELECT {DRAWS} AS life), range(1, 40) t(i))",
    "ob AS (SELECT life, i, watched, sum(n * f * (1 - (1 - f) ** watched)) AS psi, sum(n * (1 - (1 - f) ** watched)) + max(u) * watched AS size FROM lf, nf GROUP BY life, i, watched)",
    "st AS (SELECT k1, k2, k3, pow(2, -k1 / 4) AS a1, pow(2, -k2) AS a2, pow(2, -k3) AS a3 FROM range(2, 60) x(k1), range(1, 13) y(k2), range(1, 13) z(k3))",
    f"er AS (SELECT i, k1, k2, k3, a1, a2, a3, size, watched / life * a1 + (1 - watched / life) * (psi * a1 * a3 + (1 - psi) * (a1 * a2 * a3 + a1 * (1 - a2))) AS error FROM ob, st, (SELECT count(*) AS n_pos FROM pd) WHERE (k1 / 4 + k3 * a2 + size / n_pos * k2 * a1) / ln(2) <= {BUDGET})",
    "pl AS (SELECT * FROM er ORDER BY round(error, 12), i, k1, k2, k3 LIMIT 1)",
    f"ph AS (SELECT CASE WHEN done < {DRAWS} AND seq >= {DRAWS} THEN 'stale' ELSE coalesce({list(ORDINALS)}[k + 1], (k + 1) || '.') || '_' || CASE WHEN collects THEN 'collect' ELSE 'serve' END END AS phase, min(seq) AS first_seq, max(seq) AS last_seq, sum(CASE WHEN is_fp THEN 1 ELSE 0 END)::BIGINT AS n_fp FROM v, al, s WHERE until IS NULL OR seq <= until GROUP BY 1)",
]
_PLANNED = "CASE WHEN rings > 1 THEN (SELECT {0} FROM pl) ELSE s.{0} END AS {0}"
_NEXT = f"""SELECT s.k + 1 AS k, until + 1 AS since, CASE WHEN rings > 1 THEN 0 ELSE rings END AS alarms, {", ".join(_PLANNED.format(a) for a in ("a1", "a2", "a3"))},
    CASE WHEN rings > 1 THEN greatest(1, CAST(round((SELECT a1 * size FROM pl)) AS BIGINT)) ELSE cap END AS cap,
    CASE WHEN rings > 1 THEN (SELECT list({{'cnt': cnt, 'n': n}} ORDER BY cnt) FROM ns) ELSE (SELECT list({{'cnt': cnt, 'n': n}} ORDER BY cnt) FROM sh) END AS shape,
    (SELECT list({{'phase': phase, 'first_seq': first_seq, 'last_seq': last_seq, 'n_fp': n_fp}}) FROM ph) AS rows FROM s, al"""
_SHIFT = [DRAWS_SQL, _P, "pd AS (SELECT DISTINCT key FROM P WHERE key IS NOT NULL)", "wz AS (SELECT greatest(1, win) * CAST(ceil(500 / greatest(1, win)) AS BIGINT) AS big FROM sz)",
          f"halves AS (SELECT seq, key FROM lg UNION ALL SELECT seq + {DRAWS}, r2.key FROM lg JOIN (SELECT (SELECT max(rank) FROM ranked) + 1 - rank AS rank, key FROM ranked) r2 USING (rank))",
          f"ep(k, since, alarms, a1, a2, a3, cap, shape, rows) AS (SELECT 0::BIGINT, min(seq)::BIGINT, 0, NULL::DOUBLE, NULL::DOUBLE, NULL::DOUBLE, {CAPACITY}::BIGINT, NULL::STRUCT(cnt BIGINT, n BIGINT)[], NULL::STRUCT(phase VARCHAR, first_seq BIGINT, last_seq BIGINT, n_fp BIGINT)[] FROM halves UNION ALL SELECT * FROM ({S.with_sql(_EPISODE, _NEXT)}))"]
_BY = "SELECT phase, count(*) AS n_queries, sum(CASE WHEN is_fp THEN 1 ELSE 0 END)::BIGINT AS n_fp FROM rserved GROUP BY phase"
ORACLE_SQL = {
    "adaptive_replay": S.with_sql(_ONE, _BY),
    "adaptive_phase_breakdown": S.with_sql(_ONE, f"SELECT phase, n_queries, n_fp, n_queries * 4 + n_fp * 100 AS cost FROM ({_BY})"),
    "adaptive_fill_curve": S.with_sql(_ONE, _FIRSTS),
    "adaptive_monitor": S.with_sql(_ONE, "SELECT window_id, n, n_fp, round(fpr, 9) AS fpr, round(lag(fpr) OVER (ORDER BY window_id), 9) AS prev_fpr, abs(fpr - 0.02) > 0.5 * 0.02 AS alarm FROM (SELECT seq // (SELECT win FROM sz) AS window_id, count(*) AS n, sum(CASE WHEN is_fp THEN 1 ELSE 0 END)::BIGINT AS n_fp, avg(CASE WHEN is_fp THEN 1.0::DOUBLE ELSE 0.0 END) AS fpr FROM rserved GROUP BY 1)"),
    "adaptive_shift_replay": S.with_sql(_SHIFT, "SELECT r.phase AS phase, min(r.first_seq) AS first_seq, max(r.last_seq) AS last_seq, sum(r.n_fp)::BIGINT AS n_fp FROM (SELECT unnest(rows) AS r FROM ep) GROUP BY r.phase").replace("WITH ", "WITH RECURSIVE ", 1),
    "adaptive_vs_static": S.with_sql([*_ONE, f"tops AS (SELECT key FROM ranked WHERE rank <= 20 * {CAPACITY})", *S.stack_ctes("P", "tops", "rA", (8, 6, 6), [4] * 3, prefix="u")],
        "SELECT 'flat' AS filter, sum(CASE WHEN key IN (SELECT key FROM rq1) THEN 1 ELSE 0 END)::BIGINT AS n_fp FROM lg UNION ALL SELECT 'static', sum(CASE WHEN key IN (SELECT key FROM uq1) AND (key NOT IN (SELECT key FROM uq2) OR key IN (SELECT key FROM uq3)) THEN 1 ELSE 0 END)::BIGINT FROM lg UNION ALL SELECT 'adaptive', sum(CASE WHEN is_fp THEN 1 ELSE 0 END)::BIGINT FROM rserved"),
    "adaptive_stream": S.with_sql(S.PACKET_CTES, "SELECT (SELECT count(DISTINCT day(ts) // 8) FROM events) AS n_batches, count(*) AS n_negative, 3 AS n_layers, true AS extended_once FROM neg"),
    "adaptive_capacity_grid": S.with_sql([*S.JOIN_CTES, "un AS (SELECT sum(cnt) AS q, sum(CASE WHEN cnt = 1 THEN 1 ELSE 0 END) / sum(cnt) AS u FROM hist)",
        "lf AS (SELECT lifetime, i, greatest(1, CAST(round(pow(lifetime::DOUBLE, i / 40)) AS BIGINT)) AS watched FROM (SELECT unnest([1000, 10000, 100000]) AS lifetime), range(1, 40) t(i))",
        "sh AS (SELECT cnt, count(*) AS n, (1 - u) * cnt / q AS f, u FROM hist, un GROUP BY cnt, q, u)",
        "ob AS (SELECT lifetime, i, watched, sum(n * f * (1 - (1 - f) ** watched)) AS psi, (sum(n * (1 - (1 - f) ** watched)) + max(u) * watched) / max(n_pos) AS r FROM lf, sh, (SELECT count(*) AS n_pos FROM P) GROUP BY lifetime, i, watched)",
        "st AS (SELECT k1, k2, k3, pow(2, -k1 / 4) AS a1, pow(2, -k2) AS a2, pow(2, -k3) AS a3 FROM range(2, 60) x(k1), range(1, 13) y(k2), range(1, 13) z(k3))",
        "er AS (SELECT lifetime, i, k1, k2, k3, watched, a1, watched / lifetime * a1 + (1 - watched / lifetime) * (psi * a1 * a3 + (1 - psi) * (a1 * a2 * a3 + a1 * (1 - a2))) AS error FROM ob, st WHERE (k1 / 4 + k3 * a2 + r * k2 * a1) / ln(2) <= 10)"],
        "SELECT lifetime::BIGINT AS lifetime, first(watched ORDER BY round(error, 12), i, k1, k2, k3)::BIGINT AS watched, first(a1 ORDER BY round(error, 12), i, k1, k2, k3) AS first_rate, round(min(error), 9) AS error FROM er GROUP BY lifetime"),
    "adaptive_expected_capture": S.with_sql(S.JOIN_CTES, "SELECT n_obs, round(sum(f * (1 - (1 - f) ** n_obs)), 9) AS psi, round(sum(1 - (1 - f) ** n_obs) + max(u) * n_obs, 6) AS n_freq FROM (SELECT (1 - u) * cnt / q AS f, u FROM hist, (SELECT sum(cnt) AS q, sum(CASE WHEN cnt = 1 THEN 1 ELSE 0 END) / sum(cnt) AS u FROM hist)), (SELECT unnest([100, 1000, 10000]) AS n_obs) GROUP BY n_obs"),
}
