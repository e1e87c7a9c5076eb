"""Queries of the metric algebra over small parameter grids."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import metrics as M
from ..plans.workload import negative_log
from ..sources.workloads import join_workload, table
from . import sqlgen as S

RATES = (0.01, 0.05, 0.1, 0.3)
LAYERS = (1, 3, 5, 7)
PSI = (0.0, 0.25, 0.5, 0.75, 1.0)
RATIOS = (0.1, 0.5, 1.0, 2.0)
#: Layer l of a stack with base rate a has rate a * (1 + (l - 1) / 10): unequal, so that layers can't be mixed up.
_VALUES = "(VALUES (0.01::DOUBLE), (0.05), (0.1), (0.3)) ra(a), (VALUES (1), (3), (5), (7)) tl(t)"
STACKS = f"stacks AS (SELECT a, t, l, a * (1 + (l - 1) / 10.0::DOUBLE) AS rate FROM {_VALUES}, range(1, 8) x(l) WHERE l <= t)"
#: Reach of each layer by three products over the layers before it.
REACH = """reach AS (SELECT s.a, s.t, s.l, s.rate,
    coalesce(product(CASE WHEN b.l % 2 = 0 THEN b.rate ELSE 1 END), 1) AS rp,
    coalesce(product(CASE WHEN b.l % 2 = 1 THEN b.rate ELSE 1 END), 1) AS rf,
    coalesce(product(b.rate), 1) AS ri
    FROM stacks s LEFT JOIN stacks b ON b.a = s.a AND b.t = s.t AND b.l < s.l GROUP BY ALL)"""
ERRORS = """errs AS (SELECT a, t, product(CASE WHEN l % 2 = 1 THEN rate ELSE 1 END) AS m1,
    product(rate) + sum(CASE WHEN l % 2 = 0 THEN ri * (1 - rate) ELSE 0 END) AS m2 FROM reach GROUP BY a, t)"""
BLOOM_BITS = "(-log2(rate) / ln(2))"
SIZES = f"""sizes AS (SELECT a, t, sum(CASE WHEN l % 2 = 1 THEN {BLOOM_BITS} * rp ELSE 0 END) AS pos,
    sum(CASE WHEN l % 2 = 0 THEN {BLOOM_BITS} * rf ELSE 0 END) AS neg FROM reach GROUP BY a, t)"""
_PSI = "(SELECT unnest([0.0, 0.25, 0.5, 0.75, 1.0])::DOUBLE AS psi)"
_R = "(SELECT unnest([0.1, 0.5, 1.0, 2.0])::DOUBLE AS r)"


#: Lines of at most so many pieces pass.
SMALL = 5
#: The measured stacks and logs in SQL; relations over them have the year `y` where those of the fixed grid have `a`.
LINES = f"""ln AS (SELECT year(l_shipdate) AS y, l_linenumber AS l, count(*) AS n, count(*) FILTER (l_quantity <= {SMALL}) AS h FROM lineitem WHERE l_shipdate IS NOT NULL GROUP BY ALL),
    lr AS (SELECT y, l, (coalesce(h, 0) + 1) / (coalesce(n, 0) + 2) AS rate FROM (SELECT DISTINCT y FROM ln) CROSS JOIN range(1, 8) x(l) LEFT JOIN ln USING (y, l))"""
MEASURED = LINES + ", stacks AS (SELECT y::INT AS y, t, l, rate FROM lr, (VALUES (1), (3), (5), (7)) tl(t) WHERE l <= t)"
FIRST = LINES + ", ra AS (SELECT y::INT AS y, rate AS a FROM lr WHERE l = 1)"
BY_YEAR = {name: sql.replace("s.a", "s.y").replace("b.a", "b.y").replace("SELECT a,", "SELECT y,").replace("GROUP BY a,", "GROUP BY y,") for name, sql in (("reach", REACH), ("errs", ERRORS), ("sizes", SIZES))}
LOGS = ", ".join([*S.JOIN_CTES, "lp AS (SELECT o_orderpriority AS priority, sum(CASE WHEN o_custkey IN (SELECT key FROM F) THEN 1 ELSE 0 END) / count(*) AS psi, count(DISTINCT CASE WHEN o_custkey IN (SELECT key FROM F) THEN o_custkey END) / (SELECT greatest(1, count(*)) FROM P) AS r FROM orders WHERE o_custkey NOT IN (SELECT key FROM P) GROUP BY 1)"])


def _with(*ctes: str) -> str:
    return "WITH " + ", ".join(ctes) + " "


def stacks(spark: SparkSession) -> DataFrame:
    """(a, t, rates)."""
    rows = [(a, t, [a * (1 + (l - 1) / 10.0) for l in range(1, t + 1)]) for a in RATES for t in LAYERS]
    return spark.createDataFrame(rows, "a double, t int, rates array<double>")


def measured_stacks(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(y, t, rates): for each ship year, the stacks whose layer l lets a key pass as often as the year's lines of number l pass a check for small quantities.

    Shares are (passed + 1) / (lines + 2), so a year with few lines of a number has a rate between 0 and 1 too.
    """
    lines = table(spark, sf_dir, "lineitem").where("l_shipdate IS NOT NULL").select(F.year("l_shipdate").alias("y"), "l_linenumber", (F.col("l_quantity") <= SMALL).alias("passed"))
    n = lambda c: F.coalesce(F.sum(F.when(c, 1).otherwise(0)), F.lit(0))
    share = lambda l: (n((F.col("l_linenumber") == l) & F.col("passed")) + 1) / (n(F.col("l_linenumber") == l) + 2)
    years = lines.groupBy("y").agg(F.array(*[share(l) for l in range(1, max(LAYERS) + 1)]).alias("every"))
    return years.withColumn("t", F.explode(F.array(*[F.lit(t) for t in LAYERS]))).select("y", "t", F.slice("every", F.lit(1), F.col("t")).alias("rates"))


def measured_rates(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(y, a): the first layer's rate of each year."""
    return measured_stacks(spark, sf_dir).where("t = 1").select("y", F.col("rates")[0].alias("a"))


def measured_logs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(priority, psi, r): orders of a priority as a log of the join workload: the share of its absent customers' orders that the most asked ones draw, and how many of these it asks for, to a positive."""
    w = join_workload(spark, sf_dir)
    n = w.positives.count()
    log = table(spark, sf_dir, "orders").select(F.col("o_custkey").alias("key"), F.col("o_orderpriority").alias("priority"))
    rows = negative_log(log, w.positives, "key").join(w.frequent(n).withColumn("f", F.lit(True)), "key", "left")
    return rows.groupBy("priority").agg((F.sum(F.when(F.col("f"), 1).otherwise(0)) / F.count("*")).alias("psi"), (F.countDistinct(F.when(F.col("f"), F.col("key"))) / F.lit(max(1, n))).alias("r"))


def _grid(spark: SparkSession, df: DataFrame, name: str, values) -> DataFrame:
    return df.crossJoin(F.broadcast(spark.createDataFrame([(float(v),) for v in values], f"{name} double")))


def r9(c: Column) -> Column:
    return F.round(c, 9)


BLOOM = M.BASES["bloom"]


def _err(name: str, fn):
    return lambda spark, sf_dir: stacks(spark).select("a", "t", r9(fn(F.col("rates"))).alias(name))


def metric_efpr(spark, sf_dir):
    rows = measured_stacks(spark, sf_dir).crossJoin(F.broadcast(measured_logs(spark, sf_dir)))
    return rows.select("y", "t", "priority", r9(M.efpr_col(F.col("rates"), F.col("psi"))).alias("efpr"))


def metric_efpr_equal(spark, sf_dir):
    layers = F.explode(F.array(*[F.lit(t) for t in LAYERS])).alias("t")
    rows = measured_rates(spark, sf_dir).select("y", "a", layers).crossJoin(F.broadcast(measured_logs(spark, sf_dir)))
    return rows.select("y", "t", "priority", r9(M.efpr_equal_col(F.col("a"), F.col("t"), F.col("psi"))).alias("efpr"))


def metric_efpr_limit(spark, sf_dir):
    g = measured_rates(spark, sf_dir).crossJoin(F.broadcast(measured_logs(spark, sf_dir)))
    return g.select("y", "priority", r9((1 - F.col("psi")) * F.col("a") / (1 + F.col("a"))).alias("efpr"))


def metric_size(spark, sf_dir):
    g = _grid(spark, stacks(spark), "r", RATIOS)
    p, n = M.bits_positive_col(F.col("rates"), BLOOM), M.bits_negative_col(F.col("rates"), F.col("r"), BLOOM)
    return g.select("a", "t", "r", r9(p).alias("pos"), r9(n).alias("neg"), r9(p + n).alias("total"))


def metric_size_equal(spark, sf_dir):
    g = _grid(spark, spark.createDataFrame([(a,) for a in RATES], "a double"), "r", RATIOS)
    return g.select("a", "r", r9(M.bits_equal_bound_col(F.col("a"), F.col("r"), BLOOM)).alias("bits"))


def metric_size_tail(spark, sf_dir):
    rows = [(n, k, r, round(M.size_tail_bound(n, k, lo, hi, r, BLOOM), 12)) for n in (1000, 1_000_000) for k in (0.01, 0.05) for r in RATIOS for lo, hi in ((0.01, 0.01),)]
    return spark.createDataFrame(rows, "n long, k double, r double, bound double")


def metric_efpb(spark, sf_dir):
    a, m2 = F.col("rates")[0], M.err_infrequent_col(F.col("rates"))
    return measured_stacks(spark, sf_dir).select("y", "t", r9(m2).alias("efpb"), r9(a / (1 - a)).alias("printed_limit"), (m2 <= a + 1e-12).alias("within_first"))


def metric_flat(spark, sf_dir):
    return spark.createDataFrame([(a,) for a in RATES], "a double").select("a", F.col("a").alias("efpb"), r9(BLOOM.bits_col(F.col("a"))).alias("bits"))


def metric_shift(spark, sf_dir):
    g = _grid(spark, stacks(spark), "psi", PSI)
    change = (0 - F.col("psi")) * (M.err_frequent_col(F.col("rates")) - M.err_infrequent_col(F.col("rates")))
    return g.select("a", "t", "psi", (r9(change) + F.lit(0.0)).alias("change"))


def metric_break_even(spark, sf_dir):
    """A row for each ship year and order priority: few, so the share is searched for on the driver."""
    logs, rows = measured_logs(spark, sf_dir).collect(), []
    for s in measured_stacks(spark, sf_dir).where("t = 3").collect():
        rows += [(s.y, g.priority, round(M.break_even_loss(s.rates, g.psi, g.r, BLOOM), 9)) for g in logs]
    return spark.createDataFrame(rows, "y int, priority string, loss double")


def metric_build_cost(spark, sf_dir):
    c = M.build_cost_col(F.col("rates"), F.lit(1000.0), F.lit(500.0), 2.0, 1.0)
    a = F.array_max("rates")
    bound = 1000.0 * 3 / (1 - a) + 500.0 + 500.0 * 3 * a / (1 - a)
    return measured_stacks(spark, sf_dir).select("y", "t", r9(c).alias("cost"), r9(bound).alias("bound"))


def metric_probe_cost(spark, sf_dir):
    p, f, i = M.probe_cost_cols(F.col("rates"))
    return stacks(spark).select("a", "t", r9(p).alias("positive"), r9(f).alias("frequent"), r9(i).alias("other"))


def metric_base_size(spark, sf_dir):
    measured = measured_rates(spark, sf_dir).collect()
    rows = [(b.name, m.y, round(b.bits(m.a), 9), round(b.rate(b.bits(m.a)), 9), M.snap_rate(m.a) if b.discrete else round(m.a, 9)) for b in M.BASES.values() for m in measured]
    return spark.createDataFrame(rows, "base string, y int, bits double, back double, usable double")


def metric_frontier(spark, sf_dir):
    rows = [(b.name, float(s), round(e, 15)) for b in M.BASES.values() for s, e in M.frontier(range(6, 15), b)]
    return spark.createDataFrame(rows, "base string, bits double, rate double")


QUERIES = {
    "metric_err_frequent": _err("m1", M.err_frequent_col), "metric_err_infrequent": _err("m2", M.err_infrequent_col),
    "metric_efpr": metric_efpr, "metric_efpr_equal": metric_efpr_equal, "metric_efpr_limit": metric_efpr_limit,
    "metric_size": metric_size, "metric_size_equal": metric_size_equal, "metric_size_tail": metric_size_tail,
    "metric_efpb": metric_efpb, "metric_flat": metric_flat, "metric_shift": metric_shift, "metric_break_even": metric_break_even,
    "metric_build_cost": metric_build_cost, "metric_probe_cost": metric_probe_cost, "metric_base_size": metric_base_size, "metric_frontier": metric_frontier,
}

_BASES = "(VALUES ('bloom', 0.0::DOUBLE, ln(2), false), ('cuckoo', 3.0, 0.95, true), ('cuckoo_semi', 2.0, 0.95, true), ('quotient', 2.125, 0.95, true), ('xor', 0.0, 1 / 1.23::DOUBLE, true), ('bound', 0.0, 1.0, false)) b(base, c, f, d)"
_RA = "(VALUES (0.01::DOUBLE), (0.05), (0.1), (0.3)) ra(a)"
ORACLE_SQL = {
    "metric_err_frequent": _with(STACKS, REACH, ERRORS) + "SELECT a, t, round(m1, 9) AS m1 FROM errs",
    "metric_err_infrequent": _with(STACKS, REACH, ERRORS) + "SELECT a, t, round(m2, 9) AS m2 FROM errs",
    "metric_efpr": _with(MEASURED, BY_YEAR["reach"], BY_YEAR["errs"], LOGS) + "SELECT y, t, priority, round(psi * m1 + (1 - psi) * m2, 9) AS efpr FROM errs, lp",
    "metric_efpr_equal": _with(FIRST, LOGS) + "SELECT y, t, priority, round(psi * a ** ((t + 1) / 2) + (1 - psi) * (a + a ** (t + 1)) / (1 + a), 9) AS efpr FROM ra, lp, (VALUES (1), (3), (5), (7)) tl(t)",
    "metric_efpr_limit": _with(FIRST, LOGS) + "SELECT y, priority, round((1 - psi) * a / (1 + a), 9) AS efpr FROM ra, lp",
    "metric_size": _with(STACKS, REACH, SIZES) + f"SELECT a, t, r, round(pos, 9) AS pos, round(r * neg, 9) AS neg, round(pos + r * neg, 9) AS total FROM sizes, {_R}",
    "metric_size_equal": f"SELECT a, r, round(-log2(a) / ln(2) * (1 / (1 - a) + r * a / (1 - a)), 9) AS bits FROM {_RA}, {_R}",
    "metric_size_tail": f"SELECT n::BIGINT AS n, k, r, round(1.0 / n * 0.01 / k ** 2 * (1 + r) / (1 + r * 0.01) ** 2, 12) AS bound FROM (VALUES (1000::DOUBLE), (1000000)) x(n), (VALUES (0.01::DOUBLE), (0.05)) y(k), {_R}",
    "metric_efpb": _with(MEASURED, BY_YEAR["reach"], BY_YEAR["errs"], "ra AS (SELECT y, rate AS a FROM stacks WHERE t = 1)") + "SELECT y, t, round(m2, 9) AS efpb, round(a / (1 - a), 9) AS printed_limit, m2 <= a + 1e-12 AS within_first FROM errs JOIN ra USING (y)",
    "metric_flat": f"SELECT a, a AS efpb, round(-log2(a) / ln(2), 9) AS bits FROM {_RA}",
    "metric_shift": _with(STACKS, REACH, ERRORS) + f"SELECT a, t, psi, round((0 - psi) * (m1 - m2), 9) + 0.0::DOUBLE AS change FROM errs, {_PSI}",
    "metric_break_even": _with(MEASURED, BY_YEAR["reach"], BY_YEAR["errs"], BY_YEAR["sizes"], LOGS) + """SELECT y, priority, round(CASE WHEN m2 <= flat THEN 1.0 WHEN psi = 0 THEN 0.0 ELSE greatest(0, least(1, 1 - (m2 - flat) / (m2 - m1) / psi)) END, 9)::DOUBLE AS loss
        FROM (SELECT y, priority, m1, m2, psi, 2 ** (-ln(2) * (pos + r * neg)) AS flat FROM errs JOIN sizes USING (y, t), lp WHERE t = 3)""",
    "metric_build_cost": _with(MEASURED, BY_YEAR["reach"]) + """SELECT y, t, round(cost, 9) AS cost, round(3000 / (1 - a) + 500 + 1500 * a / (1 - a), 9) AS bound FROM (
        SELECT y, t, max(rate) AS a, 1000 * sum(CASE WHEN l % 2 = 1 THEN 2 ELSE 1 END * rp) + 500 * sum(CASE WHEN l = t THEN 0 WHEN l % 2 = 1 THEN 1 ELSE 2 END * rf) AS cost FROM reach GROUP BY y, t)""",
    "metric_probe_cost": _with(STACKS, REACH) + "SELECT a, t, round(sum(rp), 9) AS positive, round(sum(rf), 9) AS frequent, round(sum(ri), 9) AS other FROM reach GROUP BY a, t",
    "metric_base_size": _with(FIRST) + f"SELECT base, y, round((c - log2(a)) / f, 9)::DOUBLE AS bits, round(a, 9) AS back, CASE WHEN d THEN 2.0 ** -ceil(-log2(a)) ELSE round(a, 9) END::DOUBLE AS usable FROM {_BASES}, ra",
    "metric_frontier": f"SELECT base, s::DOUBLE AS bits, round(least(1.0, 2.0 ** (c - f * s)), 15)::DOUBLE AS rate FROM {_BASES}, range(6, 15) x(s)",
}
