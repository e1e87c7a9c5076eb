"""Filters: no member is lost, partitioning doesn't matter, edges are defined, strategies agree."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from layered_amq.functions import metrics as M
from layered_amq.operators import bloom as B
from layered_amq.operators import fingerprints as P
from layered_amq.operators import relational as R
from layered_amq.operators.layered import LayerSpec, build_layered, counting_layered, delete, freeze, insert, probe
from layered_amq.operators.sharded import build_sharded, probe_sharded_stack
from layered_amq.sources import store


def keys(spark, lo, hi, kind="long"):
    return spark.range(lo, hi).select(F.col("id").cast(kind).alias("key"))


RATES = [LayerSpec(rate=a) for a in (0.05, 0.1, 0.05, 0.1, 0.05)]


@pytest.mark.parametrize("family", ["fast", "portable"])
@pytest.mark.parametrize("layers", [1, 3, 5])
def test_members_stay_and_rates_follow(spark, family, layers):
    p, f = keys(spark, 0, 4000), keys(spark, 10_000, 14_000)
    specs = RATES[:layers]
    lf = build_layered(p, f, specs, "key", family)
    assert probe(p, "key", lf).where("not accepted").count() == 0
    rates = lf.rates
    other = probe(keys(spark, 50_000, 90_000), "key", lf).where("accepted").count() / 40_000
    expected = M.err_infrequent(rates)
    assert abs(other - expected) < 5 * (expected / 40_000) ** 0.5 + 1e-3
    frequent = probe(f, "key", lf).where("accepted").count() / 4_000
    assert frequent <= M.err_frequent(rates) + 5 * (M.err_frequent(rates) / 4_000) ** 0.5 + 1e-3


def test_partitioning_doesnt_matter(spark):
    p, f = keys(spark, 0, 500), keys(spark, 1000, 1500)
    a = build_layered(p.repartition(7), f.repartition(3), RATES[:3], "key")
    b = build_layered(p.coalesce(1), f.coalesce(1), RATES[:3], "key")
    assert a == b


def test_layers_are_independent(spark):
    """Layers of equal size with seeds of their own: passing the first says nothing of the third."""
    p = keys(spark, 0, 2000)
    shapes = [B.Bloom(10_000, 3, s) for s in (1, 3)]
    built = [B.build_bloom(p, "key", s) for s in shapes]
    rows = B.probe_bloom(B.probe_bloom(keys(spark, 10_000, 60_000), "key", built[0], "one"), "key", built[1], "three")
    n, one, three, both = rows.agg(F.count("*"), *[F.sum(c.cast("int")) for c in (F.col("one"), F.col("three"), F.col("one") & F.col("three"))]).first()
    assert abs(both / n - one / n * three / n) < 5 * (one / n * three / n / n) ** 0.5


@pytest.mark.parametrize("kind", ["int", "long", "string", "decimal(12,2)", "date", "timestamp", "boolean"])
def test_key_types(spark, kind):
    base = spark.range(40)
    made = F.date_add(F.lit("2024-01-01"), F.col("id").cast("int")) if kind in ("date", "timestamp") else F.col("id") % 2 if kind == "boolean" else F.col("id")
    p = base.select(made.cast(kind).alias("key"))
    lf = build_layered(p, p.limit(0), [LayerSpec(rate=0.01)], "key")
    assert probe(p, "key", lf).where("not accepted").count() == 0


def test_struct_and_array_keys(spark):
    p = spark.range(30).select(F.struct("id", F.lit("é")).alias("key"))
    assert probe(p, "key", build_layered(p, p.limit(0), [LayerSpec(rate=0.01)], "key")).where("not accepted").count() == 0
    q = spark.range(30).select(F.array(F.col("id").cast("float")).alias("key"))
    assert probe(q, "key", build_layered(q, q.limit(0), [LayerSpec(rate=0.01)], "key")).where("not accepted").count() == 0


def test_edges(spark):
    none, some = keys(spark, 0, 0), keys(spark, 0, 10)
    assert probe(some, "key", build_layered(none, some, RATES[:3], "key")).where("accepted").count() == 0
    assert len(build_layered(some, none, RATES[:3], "key").layers) == 1
    doubled = some.unionByName(some).unionByName(spark.createDataFrame([(None,)], "key long"))
    assert build_layered(doubled, none, RATES[:1], "key") == build_layered(some, none, RATES[:1], "key")
    row = probe(spark.createDataFrame([(None,)], "key long"), "key", build_layered(some, none, RATES[:1], "key")).first()
    assert (row.accepted, row.layers_probed, row.decided_by) == (False, 0, 0)
    overlap = build_layered(some, keys(spark, 5, 20), RATES[:3], "key")
    assert probe(some, "key", overlap).where("not accepted").count() == 0
    with pytest.raises(ValueError):
        build_layered(some, none, RATES[:2], "key")


def test_strategies_agree(spark):
    p, f = keys(spark, 0, 800), keys(spark, 5000, 5800)
    lf = build_layered(p, f, RATES[:3], "key")
    q = keys(spark, 0, 9000).unionByName(spark.createDataFrame([(None,)], "key long"))
    got = [sorted(map(tuple, probe(q, "key", lf, s).collect()), key=str) for s in ("literal", "broadcast", "arrow")]
    assert got[0] == got[1] == got[2]


def test_insert_and_delete(spark):
    p, f = keys(spark, 0, 600), keys(spark, 5000, 5600)
    lf = build_layered(p.where("key % 2 = 0"), f, RATES[:3], "key")
    more = insert(lf, p.where("key % 2 = 1").unionByName(keys(spark, 5000, 5010)), "key")
    assert probe(p.unionByName(keys(spark, 5000, 5010)), "key", more).where("not accepted").count() == 0
    full = build_layered(p, f, RATES[:3], "key")
    left = freeze(delete(counting_layered(full, p, "key"), p.where("key % 2 = 1"), "key"))
    assert probe(p.where("key % 2 = 0"), "key", left).where("not accepted").count() == 0
    assert probe(p.where("key % 2 = 1"), "key", left).where("accepted").count() < 120


def test_sharded_stack(spark):
    p, f = keys(spark, 0, 3000), keys(spark, 10_000, 13_000)
    specs = [LayerSpec(8, 5), LayerSpec(6, 4), LayerSpec(6, 4)]
    layers = build_sharded(p, f, specs, "key", 5).persist()
    assert layers.count() == 15
    assert probe_sharded_stack(p, "key", layers, specs, 5).where("not accepted").count() == 0
    assert probe_sharded_stack(f, "key", layers, specs, 5).where("accepted").count() < 60
    assert probe_sharded_stack(p, "key", layers.where("shard < 0"), specs, 5).where("accepted").count() == 0


def test_cuckoo_and_xor():
    rng = np.random.default_rng(3)
    held, other = rng.integers(0, 1 << 60, 3000), rng.integers(0, 1 << 60, 30_000)
    table = P.build_cuckoo(held, 10)
    assert table.contains(held).all() and not table.stash and table.load > 0.8
    assert table.contains(other).mean() < 3 * 8 / 1024
    for d in held[:1000]:
        assert table.delete(int(d))
    assert table.contains(held[1000:]).all()
    x = P.XorTable(held, 10)
    assert x.contains(held).all() and x.contains(other).mean() < 3 / 1024
    assert not P.XorTable(np.zeros(0, np.int64), 8).contains(other[:100]).all()


def test_quotient_counts(spark):
    p = keys(spark, 0, 100).unionByName(keys(spark, 0, 50))
    table = P.build_quotient(p, "key", 20, 8)
    left = P.update_quotient(table, P.build_quotient(keys(spark, 0, 100), "key", 20, 8, sign=-1))
    got = P.probe_quotient(keys(spark, 0, 100), "key", left, 20, 8)
    assert got.where("key < 50 and not accepted").count() == 0
    assert got.where("key >= 50 and accepted").count() < 5


def test_pruned_join_is_the_join(spark):
    left = spark.range(5000).select((F.col("id") % 700).alias("k"), "id")
    right = keys(spark, 0, 100)
    lf = build_layered(right, keys(spark, 100, 300), RATES[:3], "key")
    a = R.prune_join(left, right, "k", "key", lf)
    b = left.join(right, F.col("k") == F.col("key"))
    assert sorted(map(tuple, a.collect())) == sorted(map(tuple, b.collect()))
    with pytest.raises(ValueError):
        R.prune_join(left, right, "k", "key", lf, "left_outer")


def test_store(spark, tmp_path):
    lf = build_layered(keys(spark, 0, 100), keys(spark, 200, 300), RATES[:3], "key")
    store.save(spark, lf, str(tmp_path / "f"), "a")
    store.save(spark, lf, str(tmp_path / "f"), "b")
    assert store.load(spark, str(tmp_path / "f"), "a") == lf
    assert store.catalog(spark, str(tmp_path / "f")).count() == 2
    assert "a rejection is no" in lf.describe()


def test_merge_needs_one_shape(spark):
    with pytest.raises(ValueError):
        B.merge(B.Bloom(64, 1, 1), B.Bloom(128, 1, 1))


@pytest.mark.parametrize("kind", P.KINDS)
@pytest.mark.parametrize("shards", [1, 4])
def test_stored_fingerprint_stacks(spark, kind, shards):
    p, f, bits = keys(spark, 0, 3000), keys(spark, 10_000, 14_000), (16, 14, 14) if kind == "quotient" else (9, 8, 8)
    stack = P.build_stack(p, f, "key", kind, bits, shards).persist()
    assert stack.count() == 3 * shards
    got = P.probe_stack(p.unionByName(f).unionByName(keys(spark, 50_000, 80_000)), "key", stack, kind, bits, shards).persist()
    assert got.where("key < 3000 and not accepted").count() == 0
    first = P.probe_stack(f, "key", P.build_stack(p, f.limit(0), "key", kind, bits[:1], shards), kind, bits[:1], shards).where("accepted").count()
    assert got.where("key between 10000 and 13999 and accepted").count() < max(10, first / 2)
    assert got.where("key >= 50000 and accepted").count() < 30_000 * 0.15
    assert P.probe_stack(p, "key", stack.where("shard < 0"), kind, bits, shards).where("accepted").count() == 0
    with pytest.raises(ValueError):
        P.build_stack(p, f, "key", "cuckoo2", bits)


def test_vectorised_insertion_fills_tables(spark):
    rng = np.random.default_rng(8)
    for n in (0, 1, 3, 17, 200, 5000):
        held = rng.integers(0, 1 << 60, n)
        table = P.build_cuckoo(held, 12)
        assert table.m == P.cuckoo_buckets(n) and (table.slots >= 0).sum() == n and table.contains(held).all()


def test_strategies_agree(spark):
    p, f = keys(spark, 0, 2000), keys(spark, 10_000, 13_000)
    asked = keys(spark, 0, 20_000).unionByName(spark.createDataFrame([(None,)], "key long"))
    for family in ("fast", "portable"):
        lf = build_layered(p, f, RATES, "key", family)
        rows = [sorted(map(str, probe(asked, "key", lf, s).collect())) for s in ("literal", "broadcast", "arrow")]
        assert rows[0] == rows[1] == rows[2]
        assert probe(asked, "key", lf).where("accepted and key < 2000").count() == 2000


def test_building_here_or_there_is_the_same(spark, monkeypatch):
    from layered_amq.operators import layered as Y

    p, f = keys(spark, 0, 3000), keys(spark, 10_000, 16_000)
    for allocation in ("actual", "expected"):
        for specs in (RATES, [LayerSpec(4, 3), LayerSpec(6, 4), LayerSpec(6, 4)]):
            monkeypatch.setattr(Y, "LOCAL_KEYS", 100_000)
            here = build_layered(p, f, specs, "key", "portable", allocation)
            monkeypatch.setattr(Y, "LOCAL_KEYS", -1)
            assert build_layered(p, f, specs, "key", "portable", allocation) == here


def test_large_filters_arent_literals(spark):
    big = B.build_bloom(keys(spark, 0, 1000), "key", B.Bloom(B.LITERAL_BYTES * 8 + 64, 3, 1))
    with pytest.raises(ValueError):
        B.words_literal(big)
    assert B.probe_bloom(keys(spark, 0, 1000), "key", big).where("not accepted").count() == 0
    from layered_amq.operators.layered import LayeredFilter

    with pytest.raises(ValueError):
        R.register_sql(spark, "too_large", LayeredFilter((big,)))


def test_grouped_filters(spark):
    rows = keys(spark, 0, 900).withColumn("g", F.col("key") % 3)
    filters = B.build_grouped(rows, "g", "key", 10, 7)
    got = B.probe_grouped(keys(spark, 0, 900), "key", filters, "g", 7)
    assert got.count() == 2700 and got.where("key % 3 = g and not accepted").count() == 0
    for g in range(3):
        alone = B.build_bloom(rows.where(F.col("g") == g).select("key"), "key", B.Bloom(3000, 7, 1))
        held = filters.where(F.col("g") == g).first()
        assert (tuple(held.words), held.n_items, held.n_bits) == (alone.words, 300, 3000)


def test_engine_filter_loses_no_member(spark):
    p = keys(spark, 0, 5000)
    held = R.engine_bloom(p, "key", 50_000)
    asked = keys(spark, 0, 50_000).unionByName(spark.createDataFrame([(None,)], "key long"))
    got = R.probe_engine_bloom(asked, "key", held)
    assert got.where("key < 5000 and not accepted").count() == 0 and got.where("key is null and accepted").count() == 0
    assert got.where("key >= 5000 and accepted").count() < 45_000 * 0.02


def test_colocated_probe_has_no_exchange(spark):
    from layered_amq.functions.hashing import shard_of
    from layered_amq.operators.sharded import probe_colocated

    p, f, specs = keys(spark, 0, 2000), keys(spark, 10_000, 12_000), [LayerSpec(8, 5), LayerSpec(6, 4), LayerSpec(6, 4)]
    layers = store.bucketed(build_sharded(p, f, specs, "key", 4), "colocated_layers", "shard", 4)
    log = store.bucketed(keys(spark, 0, 5000).withColumn("shard", shard_of(F.col("key"), 4)), "colocated_log", "shard", 4)
    got = probe_colocated(log, "key", layers, specs)
    assert "Exchange" not in got._jdf.queryExecution().executedPlan().toString()
    assert sorted(map(tuple, got.select("key", "accepted").collect())) == sorted(map(tuple, probe_sharded_stack(keys(spark, 0, 5000), "key", layers, specs, 4).select("key", "accepted").collect()))


def test_top_negatives_with_and_without_an_order_are_the_same(spark, monkeypatch):
    from layered_amq.plans import workload as K

    hist = spark.range(3000).select(F.col("id").alias("key"), (F.lit(1) + F.col("id") % 7 % 4).alias("cnt")).persist()
    for m in (0, 1, 500, 1700, 3000, 9000):
        a = {r.key for r in K.top_negatives(hist, "key", m).collect()}
        assert a == {r.key for r in K.top_negatives_at_scale(hist, "key", m).collect()} and len(a) == min(m, 3000)
