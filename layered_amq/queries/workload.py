"""Queries of the workload model."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..plans import workload as K
from ..sources import workloads as W
from . import sqlgen as S


def _join(spark, sf_dir):
    return W.join_workload(spark, sf_dir)


def negative_log(spark, sf_dir):
    return _join(spark, sf_dir).negatives().groupBy("key").agg(F.count("*").alias("n"))


def workload_histogram(spark, sf_dir):
    return _join(spark, sf_dir).histogram()


def workload_unseen_mass(spark, sf_dir):
    rows = [K.unseen_mass(W.join_workload(spark, sf_dir).histogram()).withColumn("workload", F.lit("join")), K.unseen_mass(W.text_workload(spark, sf_dir).histogram()).withColumn("workload", F.lit("text"))]
    return rows[0].unionByName(rows[1]).select("workload", "q", F.round("unseen", 9).alias("unseen"))


def workload_smoothed(spark, sf_dir):
    return K.smooth(_join(spark, sf_dir).histogram()).select("key", "cnt", F.round("freq", 12).alias("freq"))


def workload_rank_frequency(spark, sf_dir):
    return K.rank_frequency(W.text_workload(spark, sf_dir).histogram())


def workload_psi_curve(spark, sf_dir):
    return K.psi_curve(_join(spark, sf_dir).histogram(), "key").select("rank", "key", "cnt", F.round("psi", 9).alias("psi"))


def workload_top_negatives(spark, sf_dir):
    w = _join(spark, sf_dir)
    return w.frequent(w.positives.count())


def workload_top_at_scale(spark, sf_dir):
    """Counts of the keys that the method without a total order takes: equal to those of the exact order."""
    w = _join(spark, sf_dir)
    hist = w.histogram()
    return K.top_negatives_at_scale(hist, "key", w.positives.count()).join(hist, "key").groupBy("cnt").agg(F.count("*").alias("n_keys"))


def workload_from_popularity(spark, sf_dir):
    w = W.url_workload(spark, sf_dir)
    return K.from_popularity(w.negatives(), "key", F.lit(1)).select("key", F.round("weight", 12).alias("weight"))


def workload_from_sample(spark, sf_dir):
    w = _join(spark, sf_dir)
    return K.from_sample(w.negatives(), "key", 100).agg(F.count("*").alias("n_all"))


def workload_censored(spark, sf_dir):
    curve = K.psi_curve(_join(spark, sf_dir).histogram(), "key").persist()
    rows = [K.censored(curve, s).agg(F.lit(s).alias("share"), F.count("*").alias("n_keys"), F.round(F.max("psi"), 9).alias("psi")) for s in (0.1, 0.2, 0.5, 0.8)]
    return rows[0].unionByName(rows[1]).unionByName(rows[2]).unionByName(rows[3])


def workload_topk_exact_recheck(spark, sf_dir):
    """The most asked keys by sketch, with exact counts; only counts are compared, as ties may fall either way."""
    return K.approximate_top(W.text_workload(spark, sf_dir).negatives(), "key", 20).select("cnt")


def zipf_weights(spark, sf_dir):
    return K.zipf_weights(W.integer_negatives(spark, sf_dir), 0.75).select("rank", "key", F.round("weight", 9).alias("weight"))


def zipf_draws(spark, sf_dir):
    w = K.zipf_weights(W.integer_negatives(spark, sf_dir), 0.75)
    return K.zipf_draws(w.select("rank", "key", "weight"), 20_000).select("seq", "rank", "key")


RANKED = S.RANKED


def zipf_sql(eta: str) -> str:
    return f"{RANKED}, w AS (SELECT rank, key, rank ** (-{eta}) / sum(rank ** (-{eta})) OVER () AS weight FROM ranked)"


QUERIES = {
    "workload_negative_log": negative_log, "workload_histogram": workload_histogram, "workload_unseen_mass": workload_unseen_mass,
    "workload_smoothed": workload_smoothed, "workload_rank_frequency": workload_rank_frequency, "workload_psi_curve": workload_psi_curve,
    "workload_top_negatives": workload_top_negatives, "workload_top_at_scale": workload_top_at_scale, "workload_from_popularity": workload_from_popularity,
    "workload_from_sample": workload_from_sample, "workload_censored": workload_censored, "workload_topk_exact_recheck": workload_topk_exact_recheck,
    "zipf_weights": zipf_weights, "zipf_draws": zipf_draws,
}

_CURVE = "curve AS (SELECT row_number() OVER (ORDER BY cnt DESC, key) AS rank, key, cnt, sum(cnt) OVER (ORDER BY cnt DESC, key) / (SELECT sum(cnt) FROM hist) AS psi FROM hist)"
ORACLE_SQL = {
    "workload_negative_log": S.with_sql(S.JOIN_CTES, "SELECT key, count(*) AS n FROM neg GROUP BY key"),
    "workload_histogram": S.with_sql(S.JOIN_CTES, "SELECT key, cnt FROM hist"),
    "workload_unseen_mass": "SELECT 'join' AS workload, sum(cnt)::BIGINT AS q, round(sum(CASE WHEN cnt = 1 THEN 1 ELSE 0 END) / sum(cnt), 9) AS unseen FROM (" + S.with_sql(S.JOIN_CTES, "SELECT cnt FROM hist") + ") UNION ALL SELECT 'text', sum(cnt)::BIGINT, round(sum(CASE WHEN cnt = 1 THEN 1 ELSE 0 END) / sum(cnt), 9) FROM (" + S.with_sql(S.TEXT_CTES, "SELECT cnt FROM hist") + ")",
    "workload_smoothed": S.with_sql(S.JOIN_CTES, "SELECT key, cnt, round((1 - u) * cnt / q, 12) AS freq FROM hist, (SELECT sum(cnt) AS q, sum(CASE WHEN cnt = 1 THEN 1 ELSE 0 END) / sum(cnt) AS u FROM hist)"),
    "workload_rank_frequency": S.with_sql(S.TEXT_CTES, "SELECT cnt, count(*) AS n_keys FROM hist GROUP BY cnt"),
    "workload_psi_curve": S.with_sql([*S.JOIN_CTES, _CURVE], "SELECT rank, key, cnt, round(psi, 9) AS psi FROM curve"),
    "workload_top_negatives": S.with_sql(S.JOIN_CTES, "SELECT key FROM F"),
    "workload_top_at_scale": S.with_sql(S.JOIN_CTES, "SELECT cnt, count(*) AS n_keys FROM F JOIN hist USING (key) GROUP BY cnt"),
    "workload_from_popularity": S.with_sql(S.URL_CTES, "SELECT key, round(cnt / (SELECT sum(cnt) FROM hist), 12) AS weight FROM hist"),
    "workload_from_sample": S.with_sql(S.JOIN_CTES, "SELECT count(*) AS n_all FROM neg"),
    "workload_censored": S.with_sql([*S.JOIN_CTES, _CURVE], "SELECT share, count(*) AS n_keys, round(max(psi), 9) AS psi FROM curve, (SELECT unnest([0.1, 0.2, 0.5, 0.8])::DOUBLE AS share) WHERE rank <= CAST(floor((SELECT count(*) FROM curve) * share) AS BIGINT) GROUP BY share"),
    "workload_topk_exact_recheck": S.with_sql(S.TEXT_CTES, "SELECT cnt FROM hist ORDER BY cnt DESC, key LIMIT 20"),
    "zipf_weights": "WITH " + zipf_sql("0.75") + " SELECT rank, key, round(weight, 9) AS weight FROM w",
    "zipf_draws": "WITH " + zipf_sql("0.75") + """, e AS (SELECT rank, key, round(hi - weight, 12) AS lo, CASE WHEN rank = (SELECT max(rank) FROM w) THEN 1.0 ELSE round(hi, 12) END AS hi FROM (SELECT rank, key, weight, sum(weight) OVER (ORDER BY rank) AS hi FROM w))
        SELECT i AS seq, rank, key FROM (SELECT i, (i + 0.5::DOUBLE) / 20000 AS q FROM range(20000) t(i)) JOIN e ON q > lo AND q <= hi""",
}
