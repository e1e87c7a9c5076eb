"""Experiments: error, work and cost at equal memory, robustness, construction, applications."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..functions import metrics as M
from ..operators import bloom as B
from ..operators.layered import LayerSpec, build_layered, probe
from ..plans import tuner
from ..plans import workload as K
from ..sources import workloads as W
from . import sqlgen as S
from .filters import SOURCES, asked
from .workload import RANKED

#: A stack of 9 bits for each positive and survivor, hashed 6 times, stands beside a flat filter of its size.
STACK, STACK_HASHES = (9, 9, 9), (6, 6, 6)
FLAT_HASHES = 7
#: Frequent negatives for each positive: about what the tuner chooses for 10 bits on each workload.
RATIO = {"join": 4, "text": 6, "url": 8, "packet": 3, "suspect": 6, "int": 6}
BUDGETS = {6: 4, 8: 6, 10: 7}


def _stack(bits=STACK, hashes=STACK_HASHES):
    return [LayerSpec(b, k) for b, k in zip(bits, hashes, strict=True)]


def _ctes(source):
    """The source's relations with as many frequent negatives as the experiments use."""
    return [f"F AS (SELECT key FROM hist ORDER BY cnt DESC, key LIMIT (SELECT {RATIO[source]} * count(*) FROM P))" if c.startswith("F AS") else c for c in SOURCES[source][1]]


def _flat(positives, n_bits, hashes=FLAT_HASHES):
    return B.build_bloom(positives, "key", B.Bloom(n_bits, hashes, 1, "portable"))


def exp_fpr(source: str):
    """Both filters at equal memory, for several budgets: false positives of the negative queries."""

    def query(spark, sf_dir):
        w = SOURCES[source][0](spark, sf_dir)
        p = w.positives.select("key").distinct().persist()
        neg = w.histogram().persist()
        f = w.frequent(RATIO[source] * p.count())
        out = None
        for bits, k in BUDGETS.items():
            lf = build_layered(p, f, _stack((bits, 9, 9), (k, 6, 6)), "key", "portable")
            flat = _flat(p, lf.n_bits, max(1, round(lf.n_bits / max(1, p.count()) * 0.6931471805599453)))
            rows = B.probe_bloom(probe(neg, "key", lf), "key", flat, "flat")
            hit = lambda c: F.sum(F.when(F.col(c), F.col("cnt")).otherwise(0))
            got = rows.agg(F.lit(bits).alias("bits"), F.lit(lf.n_bits).cast("long").alias("n_bits"), F.coalesce(F.sum("cnt"), F.lit(0)).alias("n_queries"), F.coalesce(hit("accepted"), F.lit(0)).alias("fp_layered"), F.coalesce(hit("flat"), F.lit(0)).alias("fp_flat"))
            out = got if out is None else out.unionByName(got)
        return out

    return query


def exp_fpr_sql(source: str) -> str:
    """Hash counts of the flat filters vary with their size, so positions are listed up to the largest and cut."""
    ctes, parts = [*_ctes(source), "N AS (SELECT key FROM hist)"], []
    for bits, k in BUDGETS.items():
        x = f"z{bits}"
        ctes += S.stack_ctes("P", "F", "N", (bits, 9, 9), [k, 6, 6], prefix=x)
        ctes.append(f"{x}fm AS (SELECT {S.size_sql(x)} AS m)")
        ctes.append(f"{x}k AS (SELECT greatest(1, CAST(round(m / greatest(1, (SELECT count(*) FROM P)) * 0.6931471805599453) AS BIGINT)) AS k, m FROM {x}fm)")
        at = lambda rel: f"SELECT key, ((d & 1073741823) + i * ((d >> 30) | 1)) % m AS p, k FROM (SELECT key, {S.digest_sql('key', 1)} AS d FROM {rel}), range(64) t(i), {x}k WHERE i < k"
        ctes.append(f"{x}fb AS (SELECT DISTINCT p FROM ({at('P')}))")
        ctes.append(f"{x}fq AS (SELECT key FROM ({at('N')}) WHERE p IN (SELECT p FROM {x}fb) GROUP BY key HAVING count(*) = max(k))")
        a = S.verdict_sql(3, prefix=x, key="hist.key")[0]
        parts.append(f"SELECT {bits} AS bits, (SELECT m FROM {x}fm) AS n_bits, coalesce(sum(cnt), 0)::BIGINT AS n_queries, coalesce(sum(CASE WHEN {a} THEN cnt ELSE 0 END), 0)::BIGINT AS fp_layered, coalesce(sum(CASE WHEN key IN (SELECT key FROM {x}fq) THEN cnt ELSE 0 END), 0)::BIGINT AS fp_flat FROM hist")
    return S.with_sql(ctes, " UNION ALL ".join(parts))


def _classed(spark, sf_dir, source):
    """(key, cnt, accepted, layers_probed, class...) of the keys asked for, n_bits and the positives: a row stands for all queries of its key."""
    w = SOURCES[source][0](spark, sf_dir)
    f = w.frequent(RATIO[source] * w.positives.select("key").distinct().count())
    lf = build_layered(w.positives, f, _stack(), "key", "portable")
    keys = probe(asked(w), "key", lf).join(f.withColumn("f", F.lit(True)), "key", "left")
    kind = F.when(F.col("is_member"), "positive").when(F.col("f"), "frequent").otherwise("other")
    return keys.withColumn("class", kind).join(w.counts(), "key"), lf.n_bits, w.positives


def exp_work(source: str):
    def query(spark, sf_dir):
        rows, *_ = _classed(spark, sf_dir, source)
        n, layers = F.sum("cnt"), F.sum(F.col("layers_probed") * F.col("cnt"))
        return rows.groupBy("class").agg(n.alias("n"), F.round(layers / n, 9).alias("avg_layers"), F.round(layers * 6 / n, 9).alias("avg_hashes"))

    return query


_A, _N, _D = S.verdict_sql(3, key="lg.key")


def _classed_sql(source: str, select: str, more: tuple[str, ...] = ()) -> str:
    extra = (f"cl AS (SELECT lg.key, {_A} AS accepted, {_N} AS layers_probed, CASE WHEN lg.key IN (SELECT key FROM P) THEN 'positive' WHEN lg.key IN (SELECT key FROM F) THEN 'frequent' ELSE 'other' END AS class FROM lg)",)
    return S.with_sql([*_ctes(source), *S.stack_ctes("P", "F", "A", STACK, STACK_HASHES), *extra, *more], select)


PRICES = (("fast", 1, 100), ("slow", 1, 10_000))


def exp_cost(source: str):
    """hashes * price + accepted * access price, for fast and slow storage; also of a flat filter of equal size, and without any."""

    def query(spark, sf_dir):
        rows, n_bits, positives = _classed(spark, sf_dir, source)
        p = positives.select("key").distinct()
        rows = B.probe_bloom(rows, "key", _flat(p, n_bits), "flat")
        hit = lambda c: F.sum(F.when(F.col(c), F.col("cnt")).otherwise(0))
        sums = rows.agg(F.sum("cnt").alias("n"), (F.sum(F.col("layers_probed") * F.col("cnt")) * 6).alias("hashes"), hit("accepted").alias("layered"), hit("flat").alias("flat"))
        prices = F.array(*[F.struct(F.lit(s).alias("storage"), F.lit(h).alias("hash"), F.lit(a).alias("access")) for s, h, a in PRICES])
        costs = lambda p: F.array(*[F.struct(F.lit(f).alias("filter"), p["storage"].alias("storage"), c.cast("long").alias("cost")) for f, c in (("layered", F.col("hashes") * p["hash"] + F.col("layered") * p["access"]), ("flat", F.col("n") * FLAT_HASHES * p["hash"] + F.col("flat") * p["access"]), ("none", F.col("n") * p["access"]))])
        return sums.select(F.explode(F.flatten(F.transform(prices, costs))).alias("c")).select("c.*")

    return query


def exp_cost_sql(source: str) -> str:
    flat = ("xfm AS (SELECT " + S.size_sql() + " AS m)", f"xfb AS (SELECT DISTINCT p FROM ({S.positions_sql('P', 1, FLAT_HASHES, 'xfm')}))", f"xfq AS (SELECT key FROM ({S.positions_sql('A', 1, FLAT_HASHES, 'xfm')}) WHERE p IN (SELECT p FROM xfb) GROUP BY key HAVING count(*) = {FLAT_HASHES})")
    rows = []
    for s, h, a in PRICES:
        rows += [
            f"SELECT 'layered' AS filter, '{s}' AS storage, sum(layers_probed * 6 * {h} + CASE WHEN accepted THEN {a} ELSE 0 END)::BIGINT AS cost FROM cl",
            f"SELECT 'flat', '{s}', sum({FLAT_HASHES * h} + CASE WHEN key IN (SELECT key FROM xfq) THEN {a} ELSE 0 END)::BIGINT FROM cl", f"SELECT 'none', '{s}', count(*) * {a} FROM cl",
        ]
    return _classed_sql(source, " UNION ALL ".join(rows), flat)


def _int_rows(spark, sf_dir, visible: float | None = None, rotate: float = 0.0, ratio: float = RATIO["int"]):
    """(rank, key, layered, flat) of all integer negatives, and n_bits: the stack of 8 bits and a flat filter of its size."""
    p = W.integer_positives(spark, sf_dir)
    n = p.count()
    ranked = W.integer_negatives(spark, sf_dir).persist()
    total = ranked.count()
    shift = int(total * rotate)
    seen = ranked.withColumn("r", (F.col("rank") - 1 + total - shift) % total + 1) if shift else ranked.withColumn("r", F.col("rank"))
    m = int(ratio * n) if visible is None else min(int(ratio * n), int(total * visible))
    lf = build_layered(p, seen.where(F.col("r") <= m).select("key"), _stack(), "key", "portable")
    flat = _flat(p, lf.n_bits)
    return B.probe_bloom(probe(ranked, "key", lf), "key", flat, "flat").select("rank", "key", F.col("accepted").alias("layered"), "flat"), lf.n_bits


def _weighted(rows, eta: float):
    w = K.zipf_weights(rows, eta)
    share = lambda c: F.round(F.sum(F.when(F.col(c), F.col("weight")).otherwise(0.0)), 9)
    return w.agg(share("layered").alias("fpr_layered"), share("flat").alias("fpr_flat"))


def exp_int_fpr(spark, sf_dir):
    rows, n_bits = _int_rows(spark, sf_dir)
    rows = rows.persist()
    out = None
    for eta in (0.5, 0.75, 1.0, 1.25):
        got = _weighted(rows, eta).select(F.lit(eta).alias("eta"), F.lit(n_bits).cast("long").alias("n_bits"), "fpr_layered", "fpr_flat")
        out = got if out is None else out.unionByName(got)
    return out


def _int_ctes(x: str, frequent: str) -> list[str]:
    return [f"{x}F AS ({frequent})", *S.stack_ctes("P", f"{x}F", "N", STACK, STACK_HASHES, prefix=x), f"{x}fm AS (SELECT {S.size_sql(x)} AS m)", f"{x}fb AS (SELECT DISTINCT p FROM ({S.positions_sql('P', 1, FLAT_HASHES, x + 'fm')}))",
            f"{x}fq AS (SELECT key FROM ({S.positions_sql('N', 1, FLAT_HASHES, x + 'fm')}) WHERE p IN (SELECT p FROM {x}fb) GROUP BY key HAVING count(*) = {FLAT_HASHES})",
            f"{x}rows AS (SELECT rank, key, {S.verdict_sql(3, prefix=x, key='ranked.key')[0]} AS layered, key IN (SELECT key FROM {x}fq) AS flat FROM ranked)"]


_INT = [RANKED, "P AS (SELECT c_custkey AS key FROM customer)", "N AS (SELECT key FROM ranked)"]
_TOP = f"SELECT key FROM ranked WHERE rank <= (SELECT {RATIO['int']} * count(*) FROM P)"


def _share_sql(x: str, eta: float, column: str) -> str:
    return f"(SELECT round(sum(CASE WHEN {column} THEN rank ** -{eta}::DOUBLE ELSE 0 END) / sum(rank ** -{eta}::DOUBLE), 9) FROM {x}rows)"


KNOWN = (0.01, 0.1, 0.2, 0.5, 0.8)


def exp_knowledge_share(spark, sf_dir):
    """Frequent negatives come from the visible part only: that share of the most popular."""
    out = None
    for share in KNOWN:
        rows, _ = _int_rows(spark, sf_dir, visible=share)
        got = _weighted(rows, 0.75).select(F.lit(share).alias("share"), "fpr_layered", "fpr_flat")
        out = got if out is None else out.unionByName(got)
    return out


SKEWS = (0.5, 0.75, 1.0, 1.25)


def exp_shift(spark, sf_dir):
    """The frequent set keeps a share of its queries; the rest spreads over the other negatives in proportion. For several skews."""
    rows, _ = _int_rows(spark, sf_dir)
    n = W.integer_positives(spark, sf_dir).count()
    etas = F.explode(F.array(*[F.lit(e) for e in SKEWS])).alias("eta")
    raw = rows.select("rank", "layered", "flat", etas).withColumn("w", F.pow(F.col("rank").cast("double"), -F.col("eta")))
    f = F.col("rank") <= RATIO["int"] * n
    sums = raw.groupBy("eta").agg(F.sum("w").alias("w"), *[F.sum(F.when(c, F.col("w")).otherwise(0.0)).alias(a) for a, c in (("psi", f), ("lf", f & F.col("layered")), ("li", ~f & F.col("layered")), ("ff", f & F.col("flat")), ("fi", ~f & F.col("flat")))])
    part = sums.select("eta", *[(F.col(c) / F.col("w")).alias(c) for c in ("psi", "lf", "li", "ff", "fi")])
    kept = spark.createDataFrame([(k,) for k in (1.0, 0.8, 0.6, 0.4, 0.2, 0.0)], "kept double")
    grown = (1 - F.col("psi") * F.col("kept")) / (1 - F.col("psi"))
    return part.crossJoin(F.broadcast(kept)).select("eta", "kept", F.round(F.col("lf") * F.col("kept") + F.col("li") * grown, 9).alias("fpr_layered"), F.round(F.col("ff") * F.col("kept") + F.col("fi") * grown, 9).alias("fpr_flat"))


def _modelled(eta: float) -> float:
    """Frequent negatives for each positive that the tuner chooses at 10 bits if it takes queries for Zipf with this skew, 30 negatives to a positive."""
    return round(tuner.tune(tuner.zipf_points(45_000, eta, steps=400), 1_500, tuner.Constraint(bits_per_key=10.0), eps=1e-4).n_freq / 1_500, 2)


#: (modelled skew, frequent negatives for each positive).
MODELLED = tuple((eta, _modelled(eta)) for eta in (0.15, 0.45, 0.75, 1.05, 1.35))


def exp_misspecified(spark, sf_dir):
    """Plans for a wrong skew: the order of keys is right, the size of the frequent set isn't; queries are Zipf .75."""
    out = None
    for eta, ratio in MODELLED:
        rows, _ = _int_rows(spark, sf_dir, ratio=ratio)
        got = _weighted(rows, 0.75).select(F.lit(eta).alias("eta_model"), "fpr_layered", "fpr_flat")
        out = got if out is None else out.unionByName(got)
    return out


def exp_rotation(spark, sf_dir):
    """What was believed popular is off by a share of all ranks: far off, the stack is the worse one."""
    out = None
    for rotation in (0.0, 0.002, 0.01, 0.1):
        rows, _ = _int_rows(spark, sf_dir, rotate=rotation)
        got = _weighted(rows, 0.75).select(F.lit(rotation).alias("rotation"), "fpr_layered", "fpr_flat")
        out = got if out is None else out.unionByName(got)
    return out


def exp_uniform(spark, sf_dir):
    """Uniform negatives, ratio times as many as there are customers, all of them in the frequent set; a flat filter of the size that takes."""
    out, n = None, W.integer_positives(spark, sf_dir).count()
    for ratio in (1, 2, 5, 10, 25):
        w = W.uniform_workload(spark, n, ratio)
        neg = w.log
        lf = build_layered(w.positives, neg, _stack(), "key", "portable")
        rows = B.probe_bloom(probe(neg, "key", lf), "key", _flat(w.positives, lf.n_bits), "flat")
        got = rows.agg(F.lit(ratio).alias("ratio"), F.round(F.avg(F.col("accepted").cast("int")), 9).alias("fpr_layered"), F.round(F.avg(F.col("flat").cast("int")), 9).alias("fpr_flat"))
        out = got if out is None else out.unionByName(got)
    return out


def _uniform_sql() -> str:
    ctes, parts = ["P AS (SELECT unnest(range(n)) AS key FROM (SELECT count(*) AS n FROM customer))", "every AS (SELECT unnest(range(n, 26 * n)) AS key FROM (SELECT count(*) AS n FROM customer))"], []
    for ratio in (1, 2, 5, 10, 25):
        x = f"u{ratio}"
        ctes += [f"{x}N AS (SELECT key FROM every WHERE key < {ratio + 1} * (SELECT count(*) FROM P))", f"{x}F AS (SELECT key FROM {x}N)"]
        ctes += S.stack_ctes("P", f"{x}F", f"{x}N", STACK, STACK_HASHES, prefix=x)
        ctes += [f"{x}fm AS (SELECT {S.size_sql(x)} AS m)", f"{x}fb AS (SELECT DISTINCT p FROM ({S.positions_sql('P', 1, FLAT_HASHES, x + 'fm')}))",
                 f"{x}fq AS (SELECT key FROM ({S.positions_sql(x + 'N', 1, FLAT_HASHES, x + 'fm')}) WHERE p IN (SELECT p FROM {x}fb) GROUP BY key HAVING count(*) = {FLAT_HASHES})"]
        a = S.verdict_sql(3, prefix=x, key=f"{x}N.key")[0]
        parts.append(f"SELECT {ratio} AS ratio, round(avg(CASE WHEN {a} THEN 1.0::DOUBLE ELSE 0.0 END), 9) AS fpr_layered, round(avg(CASE WHEN key IN (SELECT key FROM {x}fq) THEN 1.0::DOUBLE ELSE 0.0 END), 9) AS fpr_flat FROM {x}N")
    return S.with_sql(ctes, " UNION ALL ".join(parts))


def exp_build_cost(spark, sf_dir):
    """Inserts and queries counted over a real build, for growing frequent sets."""
    w = W.join_workload(spark, sf_dir)
    n, out = w.positives.count(), []
    for share in (0, 25, 50, 100):
        m = n * share // 100
        if m == 0:
            out.append((share, n, 0))
            continue
        lf = build_layered(w.positives, w.frequent(m), _stack(), "key", "portable")
        items = [f.n_items for f in lf.layers]
        # Layer 1 is asked for the frequent set, layer 2 for the positives, and so on.
        out.append((share, sum(items), m + n))
    return spark.createDataFrame(out, "share int, n_inserts long, n_probes long")


_BUILD_PARTS = []
_BUILD_CTES = list(S.JOIN_CTES)
for _s in (25, 50, 100):
    _BUILD_CTES.append(f"F{_s} AS (SELECT key FROM hist ORDER BY cnt DESC, key LIMIT (SELECT count(*) * {_s} // 100 FROM P))")
    _BUILD_CTES += S.stack_ctes("P", f"F{_s}", "P", STACK, STACK_HASHES, prefix=f"c{_s}")
    _BUILD_PARTS.append(f"SELECT {_s} AS share, (SELECT count(*) FROM c{_s}s1) + (SELECT count(*) FROM c{_s}s2) + (SELECT count(*) FROM c{_s}s3) AS n_inserts, (SELECT count(*) FROM F{_s}) + (SELECT count(*) FROM P) AS n_probes")
BUILD_SQL = S.with_sql(_BUILD_CTES, "SELECT 0 AS share, (SELECT count(*) FROM P) AS n_inserts, 0::BIGINT AS n_probes UNION ALL " + " UNION ALL ".join(_BUILD_PARTS))


QUOTIENT = (18, 18, 16)
CUCKOO = (6, 8, 10)


def _by_skew(rows, **more):
    """The shares of false positives for each skew."""
    rows = rows.persist()
    out = None
    for eta in SKEWS:
        got = _weighted(rows, eta).select(*[F.lit(v).alias(k) for k, v in more.items()], F.lit(eta).alias("eta"), "fpr_layered", "fpr_flat")
        out = got if out is None else out.unionByName(got)
    return out


def exp_int_quotient_fpr(spark, sf_dir):
    """Quotient layers against a single one of the first layer's fingerprints, for several skews."""
    from ..operators import fingerprints as P

    p = W.integer_positives(spark, sf_dir)
    ranked = W.integer_negatives(spark, sf_dir)
    stack = P.build_quotient_stack(p, ranked.where(F.col("rank") <= RATIO["int"] * p.count()).select("key"), QUOTIENT, "key", "portable")
    one = P.build_quotient_stack(p, p.limit(0), (QUOTIENT[0],), "key", "portable")
    rows = P.probe_quotient_stack(ranked, "key", stack).select("rank", "key", F.col("accepted").alias("layered"))
    rows = P.probe_quotient_stack(rows, "key", one).select("rank", "layered", F.col("accepted").alias("flat"))
    return _by_skew(rows)


def exp_int_cuckoo_fpr(spark, sf_dir):
    """Stored stacks of cuckoo tables against one table of the first layer's fingerprints, for several lengths of these and several skews."""
    from ..operators import fingerprints as P

    p = W.integer_positives(spark, sf_dir)
    ranked = W.integer_negatives(spark, sf_dir)
    hot = ranked.where(F.col("rank") <= RATIO["int"] * p.count()).select("key")
    out = None
    for bits in CUCKOO:
        asked = lambda frequent, b: P.probe_stack(ranked, "key", P.build_stack(p, frequent, "key", "cuckoo", b, 1, "portable"), "cuckoo", b, 1, "portable").select("key", "accepted")
        rows = ranked.join(asked(hot, (bits, 8, 8)).withColumnRenamed("accepted", "layered"), "key").join(asked(hot.limit(0), (bits,)).withColumnRenamed("accepted", "flat"), "key")
        got = _by_skew(rows, bits=bits)
        out = got if out is None else out.unionByName(got)
    return out


_M = [(1 << b) - 1 for b in QUOTIENT]
QUOTIENT_SQL = S.with_sql(
    [*_INT, f"F AS ({_TOP})",
     f"w1 AS (SELECT DISTINCT {S.digest_sql('key', 1)} & {_M[0]} AS fp FROM P)", f"f2 AS (SELECT key FROM F WHERE ({S.digest_sql('key', 1)} & {_M[0]}) IN (SELECT fp FROM w1))",
     f"w2 AS (SELECT DISTINCT {S.digest_sql('key', 2)} & {_M[1]} AS fp FROM f2)", f"w3 AS (SELECT DISTINCT {S.digest_sql('key', 3)} & {_M[2]} AS fp FROM P WHERE ({S.digest_sql('key', 2)} & {_M[1]}) IN (SELECT fp FROM w2))",
     f"w0 AS (SELECT DISTINCT {S.digest_sql('key', 1)} & {_M[0]} AS fp FROM P)",
     f"xrows AS (SELECT rank, CASE WHEN ({S.digest_sql('key', 1)} & {_M[0]}) NOT IN (SELECT fp FROM w1) THEN false WHEN ({S.digest_sql('key', 2)} & {_M[1]}) NOT IN (SELECT fp FROM w2) THEN true ELSE ({S.digest_sql('key', 3)} & {_M[2]}) IN (SELECT fp FROM w3) END AS layered, ({S.digest_sql('key', 1)} & {_M[0]}) IN (SELECT fp FROM w0) AS flat FROM ranked)"],
    " UNION ALL ".join(f"SELECT {e}::DOUBLE AS eta, {_share_sql('x', e, 'layered')} AS fpr_layered, {_share_sql('x', e, 'flat')} AS fpr_flat" for e in SKEWS),
)


def _cuckoo_sql() -> str:
    from .baselines import _cuckoo_ctes

    ctes, parts = [*_INT, f"F AS ({_TOP})"], []
    for bits in CUCKOO:
        x, y = f"k{bits}", f"l{bits}"
        ctes += [*_cuckoo_ctes((bits, 8, 8), 3, x, asked="N"), *_cuckoo_ctes((bits,), 1, y, asked="N")]
        ctes.append(f"{x}rows AS (SELECT rank, {S.verdict_sql(3, prefix=x, key='ranked.key', stops=False)[0]} AS layered, key IN (SELECT key FROM {y}q1) AS flat FROM ranked)")
        parts += [f"SELECT {bits} AS bits, {e}::DOUBLE AS eta, {_share_sql(x, e, 'layered')} AS fpr_layered, {_share_sql(x, e, 'flat')} AS fpr_flat" for e in SKEWS]
    return S.with_sql(ctes, " UNION ALL ".join(parts))


def cost_storage(spark, sf_dir):
    """Expected cost of a negative query by access price: no filter, a flat one, and a stack for the share that the join workload's frequent set draws."""
    w = W.join_workload(spark, sf_dir)
    hist = w.histogram().persist()
    f = w.frequent(RATIO["join"] * w.positives.count())
    psi = hist.join(f.withColumn("f", F.lit(True)), "key", "left").agg((F.sum(F.when(F.col("f"), F.col("cnt")).otherwise(0)) / F.sum("cnt")).alias("psi"))
    rates = F.lit([0.011] * 5)
    work_f, work_i = M.probe_cost_cols(rates)[1:]
    stack = psi.select(F.lit("layered").alias("filter"), M.efpr_col(rates, F.col("psi")).alias("rate"), (F.col("psi") * work_f + (1 - F.col("psi")) * work_i).alias("work"))
    flat = spark.createDataFrame([("none", 1.0, 0.0), ("flat", 0.01, 1.0)], "filter string, rate double, work double")
    prices = F.explode(F.array(*[F.lit(a) for a in (1, 100, 10_000)]))
    return stack.unionByName(flat).withColumn("access", prices).select("filter", "access", F.round(F.col("work") + F.col("rate") * F.col("access"), 9).alias("cost"))


QUERIES = {
    "exp_url_fpr": exp_fpr("url"), "exp_packet_fpr": exp_fpr("packet"), "exp_suspect_fpr": exp_fpr("suspect"), "exp_text_fpr": exp_fpr("text"), "exp_join_fpr": exp_fpr("join"),
    "exp_url_probe_work": exp_work("url"), "exp_packet_probe_work": exp_work("packet"), "exp_text_probe_work": exp_work("text"), "exp_join_probe_work": exp_work("join"), "exp_int_probe_work": exp_work("int"),
    "exp_url_total_cost": exp_cost("url"), "exp_packet_total_cost": exp_cost("packet"), "exp_text_total_cost": exp_cost("text"), "exp_join_total_cost": exp_cost("join"), "exp_int_total_cost": exp_cost("int"),
    "exp_int_fpr": exp_int_fpr, "exp_knowledge_share": exp_knowledge_share, "exp_shift": exp_shift, "exp_misspecified": exp_misspecified, "exp_rotation": exp_rotation, "exp_uniform": exp_uniform,
    "exp_build_cost": exp_build_cost, "exp_int_quotient_fpr": exp_int_quotient_fpr, "exp_int_cuckoo_fpr": exp_int_cuckoo_fpr, "cost_storage": cost_storage,
}

_WORK = "SELECT class, count(*) AS n, round(avg(layers_probed), 9) AS avg_layers, round(avg(layers_probed * 6), 9) AS avg_hashes FROM cl GROUP BY class"
_ETAS = " UNION ALL ".join(f"SELECT {e}::DOUBLE AS eta, (SELECT m FROM xfm) AS n_bits, {_share_sql('x', e, 'layered')} AS fpr_layered, {_share_sql('x', e, 'flat')} AS fpr_flat" for e in (0.5, 0.75, 1.0, 1.25))
_KNOW, _KNOW_PARTS = list(_INT), []
for _i, _k in enumerate(KNOWN):
    _KNOW += _int_ctes(f"k{_i}", f"SELECT key FROM ranked WHERE rank <= least((SELECT {RATIO['int']} * count(*) FROM P), CAST(floor((SELECT count(*) FROM ranked) * {_k}::DOUBLE) AS BIGINT))")
    _KNOW_PARTS.append(f"SELECT {_k}::DOUBLE AS share, {_share_sql(f'k{_i}', 0.75, 'layered')} AS fpr_layered, {_share_sql(f'k{_i}', 0.75, 'flat')} AS fpr_flat")
_ROT, _ROT_PARTS = list(_INT), []
for _i, _k in enumerate((0.0, 0.002, 0.01, 0.1)):
    _ROT += _int_ctes(f"t{_i}", f"SELECT key FROM (SELECT key, (rank - 1 + n - CAST(floor(n * {_k}::DOUBLE) AS BIGINT)) % n + 1 AS r FROM ranked, (SELECT count(*) AS n FROM ranked)) WHERE r <= (SELECT {RATIO['int']} * count(*) FROM P)")
    _ROT_PARTS.append(f"SELECT {_k}::DOUBLE AS rotation, {_share_sql(f't{_i}', 0.75, 'layered')} AS fpr_layered, {_share_sql(f't{_i}', 0.75, 'flat')} AS fpr_flat")
_MOD, _MOD_PARTS = list(_INT), []
for _i, (_eta, _ratio) in enumerate(MODELLED):
    _MOD += _int_ctes(f"e{_i}", f"SELECT key FROM ranked WHERE rank <= CAST(floor((SELECT count(*) FROM P) * {_ratio}::DOUBLE) AS BIGINT)")
    _MOD_PARTS.append(f"SELECT {_eta}::DOUBLE AS eta_model, {_share_sql(f'e{_i}', 0.75, 'layered')} AS fpr_layered, {_share_sql(f'e{_i}', 0.75, 'flat')} AS fpr_flat")
_X = [*_INT, *_int_ctes("x", _TOP)]
ORACLE_SQL = {
    **{f"exp_{s}_fpr": exp_fpr_sql(s) for s in ("url", "packet", "suspect", "text", "join")},
    **{f"exp_{s}_probe_work": _classed_sql(s, _WORK) for s in ("url", "packet", "text", "join", "int")},
    **{f"exp_{s}_total_cost": exp_cost_sql(s) for s in ("url", "packet", "text", "join", "int")},
    "exp_int_fpr": S.with_sql(_X, _ETAS),
    "exp_knowledge_share": S.with_sql(_KNOW, " UNION ALL ".join(_KNOW_PARTS)),
    "exp_misspecified": S.with_sql(_MOD, " UNION ALL ".join(_MOD_PARTS)),
    "exp_rotation": S.with_sql(_ROT, " UNION ALL ".join(_ROT_PARTS)),
    "exp_shift": S.with_sql([*_X, f"ww AS (SELECT *, rank ** -eta AS weight, rank <= (SELECT {RATIO['int']} * count(*) FROM P) AS f FROM xrows, (SELECT unnest({list(SKEWS)})::DOUBLE AS eta))",
        "pt AS (SELECT eta, sum(CASE WHEN f THEN weight ELSE 0 END) / sum(weight) AS psi, sum(CASE WHEN f AND layered THEN weight ELSE 0 END) / sum(weight) AS lf, sum(CASE WHEN NOT f AND layered THEN weight ELSE 0 END) / sum(weight) AS li, sum(CASE WHEN f AND flat THEN weight ELSE 0 END) / sum(weight) AS ff, sum(CASE WHEN NOT f AND flat THEN weight ELSE 0 END) / sum(weight) AS fi FROM ww GROUP BY eta)"],
        "SELECT eta, kept, round(lf * kept + li * (1 - psi * kept) / (1 - psi), 9) AS fpr_layered, round(ff * kept + fi * (1 - psi * kept) / (1 - psi), 9) AS fpr_flat FROM pt, (SELECT unnest([1.0, 0.8, 0.6, 0.4, 0.2, 0.0])::DOUBLE AS kept)"),
    "exp_uniform": _uniform_sql(),
    "exp_build_cost": BUILD_SQL,
    "exp_int_quotient_fpr": QUOTIENT_SQL,
    "exp_int_cuckoo_fpr": _cuckoo_sql(),
    "cost_storage": S.with_sql([*_ctes("join"), "ps AS (SELECT sum(CASE WHEN key IN (SELECT key FROM F) THEN cnt ELSE 0 END) / sum(cnt) AS psi FROM hist)", "ra AS (SELECT 0.011::DOUBLE AS a)"], """SELECT filter, access, round(work + rate * access, 9) AS cost FROM (VALUES (1), (100), (10000)) x(access), (
        SELECT 'none' AS filter, 1.0::DOUBLE AS rate, 0.0::DOUBLE AS work UNION ALL SELECT 'flat', 0.01, 1.0
        UNION ALL SELECT 'layered', psi * a ** 3 + (1 - psi) * (a + a ** 6) / (1 + a), psi * ((1 - a ** 3) / (1 - a) + a * (1 - a ** 2) / (1 - a)) + (1 - psi) * (1 - a ** 5) / (1 - a) FROM ra, ps)"""),
}
