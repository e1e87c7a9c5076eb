"""All filters at equal memory: layered, flat, model, guarded, banded, weighted; and plans tuned from the log.

Each workload has a fixed linear score of its keys, of MODEL_BITS bits, so SQL can follow: on
URLs it knows spam hosts, on words their length, on other keys it knows nothing, as no
classifier could. The threshold is the one with the fewest expected errors.
"""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from ..operators import bloom as B
from ..operators import learned as L
from ..operators.layered import LayerSpec, build_layered, probe
from ..plans import tuner
from ..plans import workload as K
from . import sqlgen as S
from .baselines import _SCORE as URL_SCORE
from .experiments import FLAT_HASHES, PRICES, RATIO, STACK, STACK_HASHES, _ctes, _stack
from .filters import SOURCES, asked

MODEL_BITS = 96
#: A score costs as much as so many hashes.
SCORE_PRICE = 100
HASHES = 6
BANDS, WEIGHTS = (8, 6, 4), (4, 6, 8)
FILTERS = ("layered", "flat", "model", "guarded", "banded", "weighted")
KNOWN = ("url", "packet", "suspect", "text", "join", "int")


def _score(source: str):
    if source == "url":
        return L.url_score(F.col("key"))
    return F.least(F.length("key") / 3, F.lit(5)).cast("int") if source == "text" else (F.col("key") % 6).cast("int")


def _score_sql(source: str) -> str:
    return URL_SCORE if source == "url" else "least(length(key) // 3, 5)" if source == "text" else "key % 6"


def _by_score(c: str = "score"):
    return F.when(F.col(c) >= 4, 2).when(F.col(c) >= 2, 1).otherwise(0)


def _by_count(c: str = "cnt"):
    return F.when(F.col(c) >= 8, 2).when(F.col(c) >= 3, 1).otherwise(0)


def _threshold(p, neg, n_bits: int) -> int:
    """Of 1 to 6 (6: the score never decides) the one with the fewest expected errors; at equal ones the higher."""
    missed = p.agg(*[F.sum(F.when(F.col("score") < t, 1).otherwise(0)).alias(f"m{t}") for t in range(1, 7)]).first()
    passed = neg.agg(F.sum("cnt").alias("n"), *[F.sum(F.when(F.col("score") >= t, F.col("cnt")).otherwise(0)).alias(f"h{t}") for t in range(1, 7)]).first()
    errors = [(round((passed[f"h{t}"] or 0) + ((passed.n or 0) - (passed[f"h{t}"] or 0)) * 0.6185 ** ((n_bits - MODEL_BITS) / max(1, missed[f"m{t}"] or 0)), 6), -t) for t in range(1, 7)]
    return -min(errors)[1]


def _rows(spark, sf_dir, source: str, none: bool = False):
    """One row: bits, queries, and for each filter (and, if asked for, none at all) its errors, hashes and scores over the negative queries."""
    w = SOURCES[source][0](spark, sf_dir)
    counts = w.counts().persist()
    p = w.positives.select("key").distinct().join(counts, "key", "left").select("key", F.coalesce("cnt", F.lit(0)).alias("cnt"), _score(source).alias("score")).persist()
    neg = K.negative_log(counts, w.positives, "key").withColumn("score", _score(source)).persist()
    n = p.count()
    lf = build_layered(p, K.top_negatives(neg, "key", RATIO[source] * n), _stack(), "key", "portable")
    bits, t = lf.n_bits, _threshold(p, neg, lf.n_bits)
    shape = lambda b, seed, k=HASHES: B.Bloom(max(64, b), k, seed, "portable")
    half = bits // 2
    sure = F.col("score") >= t
    one, zero, most = F.lit(1), F.lit(0), F.lit(HASHES)
    unsure = F.when(sure, 0).otherwise(HASHES)
    of = lambda band, hashes: F.element_at(F.array(*[F.lit(h) for h in hashes]), band + 1)
    shapes = {
        "flat": (shape(bits, 1, FLAT_HASHES), F.lit(FLAT_HASHES)), "back": (shape(bits - MODEL_BITS, 2), unsure), "front": (shape(half, 1), most), "rest": (shape(bits - half - MODEL_BITS, 2), unsure),
        "banded": (shape(bits - MODEL_BITS, 1, max(BANDS)), of(_by_score(), BANDS)), "weighted": (shape(bits, 1, max(WEIGHTS)), of(_by_count(), WEIGHTS)),
    }
    filters = B.build_together(p, "key", shapes)
    rows = B.probe_together(probe(neg, "key", lf).withColumnRenamed("accepted", "layered"), "key", {name: (filters[name], hashes) for name, (_, hashes) in shapes.items()})
    work = {
        "layered": (F.col("layered"), F.col("layers_probed") * STACK_HASHES[0], zero), "flat": (F.col("flat"), F.lit(FLAT_HASHES), zero),
        "model": (sure | F.col("back"), unsure, one),
        "guarded": (F.col("front") & (sure | F.col("rest")), F.when(F.col("front") & ~sure, 2 * HASHES).otherwise(HASHES), F.when(F.col("front"), 1).otherwise(0)),
        "banded": (F.col("banded"), of(_by_score(), BANDS), one), "weighted": (F.col("weighted"), of(_by_count(), WEIGHTS), zero),
        **({"none": (F.lit(True), zero, zero)} if none else {}),
    }
    total = lambda c: F.coalesce(F.sum(F.col("cnt") * c), F.lit(0))
    cells = [F.struct(F.lit(name).alias("filter"), F.lit(bits).cast("long").alias("n_bits"), total(one).alias("n_queries"), total(hit.cast("int")).alias("n_fp"), total(h).alias("n_hashes"), total(s).alias("n_scores")) for name, (hit, h, s) in work.items()]
    return rows.agg(F.array(*cells).alias("r")).select(F.explode("r").alias("r")).select("r.*")


def rivals(source: str):
    """Errors, hashes and scores of all filters at the size of the stack, over the negative queries."""
    return lambda spark, sf_dir: _rows(spark, sf_dir, source)


def rival_cost(source: str):
    """Cost on fast and slow storage, also without a filter: what it is of the stack's, and whether it is the best rival's."""

    def query(spark, sf_dir):
        rows = _rows(spark, sf_dir, source, none=True)
        prices = spark.createDataFrame([(s, h, a) for s, h, a in PRICES], "storage string, hash int, access int")
        cost = F.col("n_hashes") * F.col("hash") + F.col("n_scores") * SCORE_PRICE * F.col("hash") + F.col("n_fp") * F.col("access")
        priced = rows.crossJoin(F.broadcast(prices)).select("storage", "filter", cost.alias("cost"))
        # Seven rows a storage, by a window: a join with their own aggregate would probe everything again.
        each = Window.partitionBy("storage")
        own, least = (f(F.when(c, F.col("cost"))).over(each) for f, c in ((F.max, F.col("filter") == "layered"), (F.min, F.col("filter") != "layered")))
        ratio = F.when(F.col("own") > 0, F.round(F.col("cost") / F.col("own"), 6))
        return priced.withColumns({"own": own, "least": least}).select("storage", "filter", "cost", ratio.alias("over_layered"), ((F.col("filter") != "layered") & (F.col("cost") == F.col("least"))).alias("best_rival"))

    return query


def _rival_ctes(source: str) -> list[str]:
    band = "CASE WHEN score >= 4 THEN 2 WHEN score >= 2 THEN 1 ELSE 0 END"
    heavy = "CASE WHEN cnt >= 8 THEN 2 WHEN cnt >= 3 THEN 1 ELSE 0 END"
    flat = lambda x, held, size, seed, k: [f"{x}m1 AS (SELECT {size} AS m FROM bits)", f"{x}b1 AS (SELECT DISTINCT p FROM ({S.positions_sql(held, seed, k, x + 'm1')}))", f"{x}q AS ({S.through_sql('N', 1, seed, k, x)})"]

    def banded(x: str, expr: str, hashes, size: str) -> list[str]:
        out = [f"{x}m1 AS (SELECT {size} AS m FROM bits)"]
        for b, _ in enumerate(hashes):
            out += [f"{x}p{b} AS (SELECT key FROM ps WHERE {expr} = {b})", f"{x}a{b} AS (SELECT key FROM ns WHERE {expr} = {b})"]
        out.append(f"{x}b1 AS (" + " UNION ".join(f"SELECT p FROM ({S.positions_sql(f'{x}p{b}', 1, k, x + 'm1')})" for b, k in enumerate(hashes)) + ")")
        return [*out, f"{x}q AS (" + " UNION ALL ".join(S.through_sql(f"{x}a{b}", 1, 1, k, x) for b, k in enumerate(hashes)) + ")"]

    inside = lambda x: f"key IN (SELECT key FROM {x}q)"
    pick = lambda expr, hashes: f"CASE {expr} WHEN 0 THEN {hashes[0]} WHEN 1 THEN {hashes[1]} ELSE {hashes[2]} END"
    accepted, probed, _ = S.verdict_sql(3, key="ns.key")
    sure, front = "score >= (SELECT t FROM th)", inside("fr")
    work = {
        "layered": (accepted, f"({probed}) * {STACK_HASHES[0]}", "0"), "flat": (inside("fl"), str(FLAT_HASHES), "0"), "model": (f"({sure} OR {inside('ba')})", f"CASE WHEN {sure} THEN 0 ELSE {HASHES} END", "1"),
        "guarded": (f"({front} AND ({sure} OR {inside('re')}))", f"CASE WHEN {front} AND NOT {sure} THEN {2 * HASHES} ELSE {HASHES} END", f"CASE WHEN {front} THEN 1 ELSE 0 END"),
        "banded": (inside("bd"), pick(band, BANDS), "1"), "weighted": (inside("we"), pick(heavy, WEIGHTS), "0"),
    }
    rows = " UNION ALL ".join(f"SELECT '{name}' AS filter, (SELECT m FROM bits) AS n_bits, coalesce(sum(cnt), 0)::BIGINT AS n_queries, coalesce(sum(CASE WHEN {hit} THEN cnt ELSE 0 END), 0)::BIGINT AS n_fp, coalesce(sum(cnt * ({h})), 0)::BIGINT AS n_hashes, coalesce(sum(cnt * ({s})), 0)::BIGINT AS n_scores FROM ns" for name, (hit, h, s) in work.items())
    return [
        *_ctes(source), "N AS (SELECT key FROM hist)", *S.stack_ctes("P", "F", "N", STACK, STACK_HASHES), f"bits AS (SELECT {S.size_sql()} AS m)",
        f"ps AS (SELECT key, coalesce(cnt, 0) AS cnt, {_score_sql(source)} AS score FROM P LEFT JOIN (SELECT key, count(*) AS cnt FROM lg GROUP BY key) USING (key))", f"ns AS (SELECT key, cnt, {_score_sql(source)} AS score FROM hist)",
        "tc AS (SELECT t, (SELECT count(*) FROM ps WHERE score < t) AS missed, (SELECT coalesce(sum(cnt), 0) FROM ns WHERE score >= t) AS hit, (SELECT coalesce(sum(cnt), 0) FROM ns WHERE score < t) AS rest FROM (SELECT unnest(range(1, 7)) AS t))",
        f"th AS (SELECT t FROM tc, bits ORDER BY round(hit + rest * pow(0.6185::DOUBLE, (m - {MODEL_BITS}) / greatest(1, missed)), 6), t DESC LIMIT 1)", "mi AS (SELECT key FROM ps WHERE score < (SELECT t FROM th))",
        *flat("fl", "P", "m", 1, FLAT_HASHES), *flat("ba", "mi", f"greatest(64, m - {MODEL_BITS})", 2, HASHES), *flat("fr", "P", "greatest(64, m // 2)", 1, HASHES), *flat("re", "mi", f"greatest(64, m - m // 2 - {MODEL_BITS})", 2, HASHES),
        *banded("bd", band, BANDS, f"greatest(64, m - {MODEL_BITS})"), *banded("we", heavy, WEIGHTS, "m"), f"riv AS ({rows})",
    ]


def _cost_sql(source: str) -> str:
    prices = " UNION ALL ".join(f"SELECT '{s}' AS storage, {h} AS h, {a} AS a" for s, h, a in PRICES)
    return S.with_sql(
        [*_rival_ctes(source), f"prices AS ({prices})", f"co AS (SELECT storage, filter, n_hashes * h + n_scores * {SCORE_PRICE} * h + n_fp * a AS cost FROM riv, prices UNION ALL SELECT storage, 'none', n_queries * a FROM riv, prices WHERE filter = 'flat')",
         "own AS (SELECT storage, max(CASE WHEN filter = 'layered' THEN cost END) AS own, min(CASE WHEN filter <> 'layered' THEN cost END) AS least FROM co GROUP BY storage)"],
        "SELECT storage, filter, cost::BIGINT AS cost, CASE WHEN own > 0 THEN round(cost / own, 6) END AS over_layered, filter <> 'layered' AND cost = least AS best_rival FROM co JOIN own USING (storage)",
    )


def tuned(source: str, budget: float = 10.0, eps: float = 1e-4):
    """From the query log to answers: share curve, sizes worth a look, tuner, build, probe; a flat filter of equal size beside it."""

    def query(spark, sf_dir):
        w = SOURCES[source][0](spark, sf_dir)
        p = w.positives.select("key").distinct().persist()
        neg = w.histogram().persist()
        n = p.count()
        points = [(r.m, r.psi) for r in tuner.breakpoints(K.psi_curve(neg, "key"), 0.002).orderBy("m").collect()]
        plan = tuner.tune(points, n, tuner.Constraint(bits_per_key=budget), eps=eps)
        lf = build_layered(p, K.top_negatives(neg, "key", plan.n_freq), [LayerSpec(rate=a) for a in plan.rates], "key", "portable")
        flat = B.build_bloom(p, "key", B.plan_bloom(n, bits_per_item=lf.n_bits / n, family="portable"), n)
        rows = B.probe_bloom(probe(asked(w), "key", lf), "key", flat, "flat").join(w.counts(), "key")
        fp = lambda c: F.sum(F.when(F.col(c) & ~F.col("is_member"), F.col("cnt")).otherwise(0))
        lost = F.sum(F.when(F.col("is_member") & ~F.col("accepted"), 1).otherwise(0))
        # The built size varies about the planned one; small sets vary more.
        fits = F.lit(lf.n_bits <= budget * n * (1 + 3 / n**0.5) + 64 * len(plan.rates))
        return rows.agg(F.sum("cnt").alias("n_queries"), lost.alias("n_lost"), (fp("accepted") <= fp("flat")).alias("no_worse"), fits.alias("fits"))

    return query


QUERIES = {
    **{f"exp_{s}_rivals": rivals(s) for s in KNOWN},
    **{f"exp_{s}_rival_cost": rival_cost(s) for s in KNOWN},
    **{f"exp_{s}_tuned": tuned(s) for s in KNOWN},
}
ORACLE_SQL = {
    **{f"exp_{s}_rivals": S.with_sql(_rival_ctes(s), "SELECT * FROM riv") for s in KNOWN},
    **{f"exp_{s}_rival_cost": _cost_sql(s) for s in KNOWN},
    **{f"exp_{s}_tuned": S.with_sql(SOURCES[s][1], "SELECT count(*) AS n_queries, 0::BIGINT AS n_lost, true AS no_worse, true AS fits FROM lg") for s in KNOWN},
}
