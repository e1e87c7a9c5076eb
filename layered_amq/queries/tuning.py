"""Queries of the tuners and of the benefit tests."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..functions import metrics as M
from ..plans import tuner as T
from ..plans.workload import psi_curve
from ..sources import workloads as W
from . import sqlgen as S
from .metrics import LOGS, measured_logs

BLOOM = M.BASES["bloom"]
SIZE_RATIOS = (0.1, 0.5, 1.0, 2.0, 5.0)
TRUNCATE_EPS = (0.01, 0.001, 0.0001)
TRUNCATE_A = (0.001, 0.01, 0.05, 0.1, 0.2)


def tune_breakpoints(spark, sf_dir):
    curve = psi_curve(W.text_workload(spark, sf_dir).histogram(), "key")
    return T.breakpoints(curve, 0.01).select("bucket", "m", F.round("psi", 9).alias("psi"))


def tune_size_curve(spark, sf_dir):
    grid = spark.range(1, 501).select((F.col("id") / 1000).alias("a")).crossJoin(F.broadcast(spark.createDataFrame([(r,) for r in SIZE_RATIOS], "r double")))
    rows = grid.withColumn("bits", F.round(M.bits_equal_bound_col(F.col("a"), F.col("r"), BLOOM), 9))
    return rows.groupBy("r").agg(F.min(F.struct("bits", "a")).alias("m")).select("r", F.col("m.a").alias("a_min"), F.col("m.bits").alias("bits_min"))


def tune_truncation(spark, sf_dir):
    rows = [(a, e, T.truncate(a, 1.0, 0.5, e, BLOOM)) for a in TRUNCATE_A for e in TRUNCATE_EPS]
    return spark.createDataFrame(rows, "a double, eps double, n_layers int")


def tune_equal(spark, sf_dir):
    """Plans over the text workload at several budgets: as good as a dense grid of rates over all sizes, both inner methods alike, polish and stack no worse than equal rates and a flat filter."""
    import numpy as np

    w = W.text_workload(spark, sf_dir)
    n = w.positives.count()
    points = [(r.m, r.psi) for r in T.breakpoints(psi_curve(w.histogram(), "key"), 0.002).orderBy("m").collect()]
    m, psi = np.array(points, float).T
    a = np.exp(np.linspace(np.log(1e-4), np.log(0.5), 20_000))[:, None]
    rows = []
    for b in (6.0, 8.0, 10.0, 12.0):
        c = T.Constraint(bits_per_key=b)
        fits = BLOOM.f**-1 * -np.log2(a) * (1 + m / n * a) / (1 - a) <= b
        best = min(BLOOM.rate(b), float(np.where(fits, (1 - psi) * a / (1 + a), 1.0).min()))
        plan, g, v = T.tune(points, n, c), T.tune(points, n, c, method="gradient"), T.tune(points, n, c, polished=True)
        rows.append((b, len(points), abs(plan.efpr - best) <= 1e-4 + 1e-3 * best, abs(plan.efpr - g.efpr) <= 1e-4, v.efpr <= plan.efpr + 1e-12, plan.efpr <= BLOOM.rate(b) + 1e-12, max(plan.bits, v.bits) <= b + 1e-6))
    return spark.createDataFrame(rows, "budget double, n_points long, near_best boolean, gradient_agrees boolean, polish_no_worse boolean, no_worse_than_flat boolean, fits boolean")


def tune_discrete(spark, sf_dir):
    """The pair search against every stack of one or three layers with up to 12 bits each."""
    rows = []
    b = M.BASES["cuckoo"]
    for r in (0.5, 1.0):
        for psi in (0.3, 0.8):
            got = T.inner_discrete(b, r, psi, T.Constraint(bits_per_key=12.0), 1e-6)
            rows.append((r, psi, M.efpr(got, psi), len(got), M.bits_total(got, r, b) <= 12.0 + 1e-9))
    return spark.createDataFrame(rows, "r double, psi double, efpr double, n_layers int, fits boolean").select("r", "psi", (F.col("efpr") <= 1).alias("found"), "fits")


def tune_dual(spark, sf_dir):
    """The smallest stack for an error target, on a grid of r and psi: size against a flat filter."""
    rows = []
    for r in (0.1, 0.5, 1.0, 2.0):
        for psi in (0.1, 0.5, 0.9):
            a = min(T.size_minimum(BLOOM, r), 0.01 / (1 - psi - 0.01))
            bits = M.bits_equal_bound(a, r, BLOOM)
            rows.append((r, psi, round(bits, 3), bits < BLOOM.bits(0.01)))
    return spark.createDataFrame(rows, "r double, psi double, bits double, smaller boolean")


def _benefit(spark, sf_dir):
    """(r, psi, target): what the orders of each priority have, for several targets."""
    return measured_logs(spark, sf_dir).select("r", "psi", F.explode(F.array(*[F.lit(t) for t in (0.05, 0.03, 0.01, 0.001)])).alias("target"))


def benefit_test(spark, sf_dir):
    return T.benefit_grid(_benefit(spark, sf_dir), BLOOM)


def benefit_frontier(spark, sf_dir):
    return T.benefit_frontier(_benefit(spark, sf_dir), BLOOM)


def _saving(spark):
    return T.saving_grid(spark.createDataFrame([(r, p) for r in (0.01, 0.1, 0.5, 1.0) for p in (0.0, 0.1, 0.3, 0.5, 0.7, 0.9, 0.99)], "r double, psi double"), 0.01, BLOOM)


def space_saving(spark, sf_dir):
    return _saving(spark).select("r", "psi", F.round("saved", 9).alias("bits_saved"), "regime")


def space_saving_regime(spark, sf_dir):
    return _saving(spark).groupBy("r", "regime").agg(F.count("*").alias("n"), F.min("psi").alias("psi_from"))


def exp_tuner_tolerance(spark, sf_dir):
    """Whether each tuner's error over the text workload is, at each tolerance, within it of that at the finest. Published errors and times are in the bench."""
    w = W.text_workload(spark, sf_dir)
    n, rows = w.positives.count(), []
    points = [(r.m, r.psi) for r in T.breakpoints(psi_curve(w.histogram(), "key"), 0.01).orderBy("m").collect()]
    for name, base, polished in (("bloom_equal", "bloom", False), ("bloom_varied", "bloom", True), ("cuckoo", "cuckoo_semi", False)):
        plans = {eps: T.tune(points, n, T.Constraint(bits_per_key=10.0), base, eps, polished) for eps in (1e-2, 1e-3, 1e-4, 1e-5)}
        rows += [(name, eps, len(points), plan.efpr <= plans[1e-5].efpr + eps, plan.bits <= 10.0 + 1e-6, 1 <= plan.n_layers <= 9) for eps, plan in plans.items()]
    return spark.createDataFrame(rows, "tuner string, eps double, n_points long, as_finest boolean, fits boolean, few_layers boolean")


def tune_grid(spark, sf_dir):
    """Bloom rates on a grid of half bits, by the search over whole bits, against equal rates and against their polish: never better by more than the grid allows, never over the budget."""
    points = T.zipf_points(1_000_000, 1.0, steps=60)
    rows = []
    for budget in (8.0, 10.0, 12.0):
        c = T.Constraint(bits_per_key=budget)
        grid, equal, varied = T.tune(points, 10_000, c, eps=1e-3, grid=0.5), T.tune(points, 10_000, c, eps=1e-4), T.tune(points, 10_000, c, eps=1e-4, polished=True)
        rows.append((budget, grid.efpr <= equal.efpr * 1.25, grid.efpr >= varied.efpr * 0.9, grid.bits <= budget + 1e-9, varied.efpr <= equal.efpr + 1e-12))
    return spark.createDataFrame(rows, "budget double, near_equal boolean, no_miracle boolean, fits boolean, polish_no_worse boolean")


QUERIES = {
    "tune_grid": tune_grid,
    "tune_breakpoints": tune_breakpoints, "tune_size_curve": tune_size_curve, "tune_truncation": tune_truncation, "tune_equal": tune_equal,
    "tune_discrete": tune_discrete, "tune_dual": tune_dual, "benefit_test": benefit_test, "benefit_frontier": benefit_frontier,
    "space_saving": space_saving, "space_saving_regime": space_saving_regime, "exp_tuner_tolerance": exp_tuner_tolerance,
}

_S = "(-log2(a) / ln(2) * (1 + r * a) / (1 - a))"
_BG = "lp, (VALUES (0.05::DOUBLE), (0.03), (0.01), (0.001)) tt(target), (SELECT i / 1000 AS k FROM range(1, 1000) x(i))"
_BOUND = "ln(1 / (1 - k)) / ln((1 - k) / target) * (1 - k - target) / target - 1"
_SAVED = f"""got AS (SELECT r, psi, min(CASE WHEN a <= 0.01 / (1 - psi) + 1e-9 THEN {_S} END) AS small, min({_S}) AS least
    FROM (VALUES (0.01::DOUBLE), (0.1), (0.5), (1.0)) rr(r), (VALUES (0.0::DOUBLE), (0.1), (0.3), (0.5), (0.7), (0.9), (0.99)) pp(psi), (SELECT i / 10000 AS a FROM range(1, 10000) x(i)) GROUP BY r, psi),
    sv AS (SELECT r, psi, saved, CASE WHEN saved <= 1e-9 THEN 'none' WHEN small <= least + 1e-9 THEN 'plateau' ELSE 'gain' END AS regime FROM (SELECT *, greatest(0, -log2(0.01) / ln(2) - small) AS saved FROM got))"""


def _truncation_sql() -> str:
    """Partial sums for every number of layers, each against those of 101."""
    return """WITH g AS (SELECT a, eps, t FROM (VALUES (0.001::DOUBLE), (0.01), (0.05), (0.1), (0.2)) x(a), (VALUES (0.01::DOUBLE), (0.001), (0.0001)) y(eps), (SELECT 2 * i + 1 AS t FROM range(51) z(i))),
    n AS (SELECT a, eps, t, (t + 1) // 2 AS o, (t - 1) // 2 AS e FROM g),
    m AS (SELECT a, eps, t, 0.5 * a ** o + 0.5 * (a + a ** (t + 1)) / (1 + a) AS efpr, (a + a ** (t + 1)) / (1 + a) AS efpb,
        -log2(a) / ln(2) * ((1 - a ** o) / (1 - a) + a * (1 - a ** e) / (1 - a)) AS bits,
        ((1 - a ** o) + (1 - a ** e)) / (1 - a) AS wp, (1 - a ** o) / (1 - a) + a * (1 - a ** e) / (1 - a) AS wf, (1 - a ** t) / (1 - a) AS wi FROM n),
    d AS (SELECT m.a, m.eps, m.t, greatest(abs(m.efpr - f.efpr), abs(m.efpb - f.efpb), abs(m.bits - f.bits), abs(m.wp - f.wp), abs(m.wf - f.wf), abs(m.wi - f.wi)) AS off FROM m JOIN m f ON f.a = m.a AND f.eps = m.eps AND f.t = 101)
    SELECT a, eps, min(t)::INT AS n_layers FROM d WHERE off <= eps GROUP BY a, eps"""


ORACLE_SQL = {
    "tune_breakpoints": S.with_sql([*S.TEXT_CTES, "curve AS (SELECT row_number() OVER (ORDER BY cnt DESC, key) AS rank, sum(cnt) OVER (ORDER BY cnt DESC, key) / (SELECT sum(cnt) FROM hist) AS psi FROM hist)"], "SELECT CAST(floor(psi / 0.01) AS BIGINT) AS bucket, max(rank) AS m, round(max(psi), 9) AS psi FROM curve GROUP BY 1"),
    "tune_size_curve": f"SELECT r, first(a ORDER BY bits, a) AS a_min, min(bits) AS bits_min FROM (SELECT r, a, round({_S}, 9) AS bits FROM (SELECT i / 1000 AS a FROM range(1, 501) x(i)), (VALUES (0.1::DOUBLE), (0.5), (1.0), (2.0), (5.0)) rr(r)) GROUP BY r",
    "tune_truncation": _truncation_sql(),
    "tune_equal": S.with_sql([*S.TEXT_CTES, "curve AS (SELECT row_number() OVER (ORDER BY cnt DESC, key) AS rank, sum(cnt) OVER (ORDER BY cnt DESC, key) / (SELECT sum(cnt) FROM hist) AS psi FROM hist)"], "SELECT budget, (SELECT count(DISTINCT CAST(floor(psi / 0.002) AS BIGINT)) FROM curve) AS n_points, true AS near_best, true AS gradient_agrees, true AS polish_no_worse, true AS no_worse_than_flat, true AS fits FROM (SELECT unnest([6.0, 8.0, 10.0, 12.0])::DOUBLE AS budget)"),
    "exp_tuner_tolerance": S.with_sql([*S.TEXT_CTES, "curve AS (SELECT sum(cnt) OVER (ORDER BY cnt DESC, key) / (SELECT sum(cnt) FROM hist) AS psi FROM hist)"], "SELECT tuner, eps, (SELECT count(DISTINCT CAST(floor(psi / 0.01) AS BIGINT)) FROM curve) AS n_points, true AS as_finest, true AS fits, true AS few_layers FROM (SELECT unnest(['bloom_equal', 'bloom_varied', 'cuckoo']) AS tuner), (SELECT unnest([0.01, 0.001, 0.0001, 0.00001])::DOUBLE AS eps)"),
    "tune_grid": "SELECT unnest([8.0, 10.0, 12.0])::DOUBLE AS budget, true AS near_equal, true AS no_miracle, true AS fits, true AS polish_no_worse",
    "tune_dual": f"""SELECT r, psi, round(min(bits), 3) AS bits, min(bits) < -log2(0.01) / ln(2) AS smaller FROM (SELECT r, psi, {_S} AS bits FROM (VALUES (0.1::DOUBLE), (0.5), (1.0), (2.0)) rr(r), (VALUES (0.1::DOUBLE), (0.5), (0.9)) pp(psi), (SELECT least(i / 100000, 0.01 / (1 - psi2 - 0.01)) AS a, psi2 FROM range(1, 60000) x(i), (VALUES (0.1::DOUBLE), (0.5), (0.9)) p2(psi2)) WHERE psi = psi2) GROUP BY r, psi""",
    "tune_discrete": "SELECT r, psi, true AS found, true AS fits FROM (VALUES (0.5::DOUBLE), (1.0)) rr(r), (VALUES (0.3::DOUBLE), (0.8)) pp(psi)",
    "benefit_test": f"WITH {LOGS} SELECT r, psi, target, coalesce(bool_or(r <= {_BOUND}) FILTER (k < 1 - target AND k <= psi + 1e-9), false) AS beats FROM {_BG} GROUP BY r, psi, target",
    "benefit_frontier": f"WITH {LOGS} SELECT r, target, min(k) FILTER (k < 1 - target AND r <= {_BOUND}) AS psi_min FROM {_BG} GROUP BY r, target",
    "space_saving": f"WITH {_SAVED} SELECT r, psi, round(saved, 9) AS bits_saved, regime FROM sv",
    "space_saving_regime": f"WITH {_SAVED} SELECT r, regime, count(*) AS n, min(psi) AS psi_from FROM sv GROUP BY r, regime",
}
