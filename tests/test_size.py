"""What must not depend on the size of the input: where rows are held, and how much work a row takes."""

import pytest

import __spark_entry__ as entry
from layered_amq.queries import relational as Q

SF = "/root/testdata/sf0.001"


def test_streamed_answers_are_files(spark):
    got = Q.stream_probe(spark, SF)
    assert got.inputFiles() and got.count() == spark.read.parquet(f"{SF}/events.parquet").count()


def test_closed_sessions_are_files(spark):
    got = Q.stream_session_users(spark, SF)
    assert got.inputFiles() and got.columns == ["user_id", "start", "n"]


def test_sessions_keep_their_state_on_disk(spark, monkeypatch, tmp_path):
    """State of a stream is files of its checkpoint and a bounded cache; the session's own settings stay as they were."""
    monkeypatch.setattr(Q, "_scratch", lambda spark: str(tmp_path / "s"))
    before = {k: spark.conf.get(k, None) for k in Q.STATE_ON_DISK}
    assert Q.stream_session_users(spark, SF).count() > 0
    kinds = {p.suffix for p in (tmp_path / "s" / "state" / "state").rglob("*") if p.is_file() and not p.name.startswith(".")}
    assert kinds & {".zip", ".changelog"} and ".delta" not in kinds
    assert before == {k: spark.conf.get(k, None) for k in Q.STATE_ON_DISK}


def test_draws_take_work_in_proportion_to_ranks_and_draws(spark):
    """No join that compares draws with ranks; popular ranks are dealt in blocks, and every draw falls where its edges say."""
    import bisect

    from layered_amq.plans import workload as K

    n = 3 * K.DRAW_BLOCK + 17
    for eta in (0.75, 1.25):
        w = K.zipf_weights(spark.range(1, 400).selectExpr("id AS rank", "id * 10 AS key"), eta).select("rank", "key", "weight")
        got = K.zipf_draws(w, n)
        plan = got._jdf.queryExecution().optimizedPlan().toString()
        assert "_slot" not in plan and "_q" not in plan
        edges, total = [], 0.0
        for r in w.orderBy("rank").collect():
            total += r.weight
            edges.append(round(total, 12))
        edges[-1] = 1.0
        want = [(i, 1 + bisect.bisect_left(edges, (i + 0.5) / n)) for i in range(n)]
        assert sorted(map(tuple, got.select("seq", "rank").collect())) == want


def test_ranks_and_counts_are_kept_along_partitions(spark):
    """Ranks, running sums and counts of draws, from rows in any order and with copies, against plain Python; uses sort nothing again."""
    import hashlib

    from pyspark.sql import functions as F

    from layered_amq.plans import workload as K

    keys = [(k * 7919) % 3001 for k in range(5000)]
    ranked = K.ranked_by_digest(spark.createDataFrame([(k,) for k in [*keys, None]], "key long").repartition(3), "key")
    order = sorted(set(keys), key=lambda k: (int(hashlib.md5(f"{k}:0".encode()).hexdigest()[:15], 16), k))
    assert sorted(map(tuple, ranked.collect())) == list(enumerate(order, 1))
    plan = ranked._jdf.queryExecution().optimizedPlan().toString()
    assert "Window" not in plan and "Aggregate" not in plan
    w = K.zipf_weights(ranked, 0.75).select("rank", "key", "weight")
    for rows in (w, w.repartition(5, "key")):
        counts = {r.rank: r.cnt for r in K.zipf_counts(rows, 20_000).collect()}
        draws = {r.rank: r["count"] for r in K.zipf_draws(rows, 20_000).groupBy("rank").count().collect()}
        assert counts == draws and sum(counts.values()) == 20_000
    got = K.running(ranked.repartition(7), [F.desc("rank")], F.col("rank"), "s", "at").orderBy("at").collect()
    n = len(order)
    assert [(r.rank, r["at"], r.s) for r in got] == [(n - i, i + 1, sum(range(n - i, n + 1))) for i in range(n)]


def test_integer_queries_are_counted_not_made(spark):
    from collections import Counter

    from layered_amq.sources import workloads as W

    w = W.integer_workload(spark, SF)
    assert "Generate" not in w.counts()._jdf.queryExecution().logical().toString()
    assert {r.key: r.cnt for r in w.counts().collect()} == Counter(r.key for r in w.log.collect())


def _large(spark):
    """A stack of three layers, too large for literals, its keys and keys that it may reject."""
    from pyspark.sql import functions as F

    from layered_amq.operators.layered import LayerSpec, build_layered, fits_literal

    ids = lambda a, b: spark.range(a, b).select(F.col("id").alias("key"))
    lf = build_layered(ids(0, 70_000), ids(100_000, 160_000), [LayerSpec(7, 2), LayerSpec(6, 4), LayerSpec(6, 4)], "key", "portable")
    assert not fits_literal(lf) and len(lf.layers) == 3
    return lf, ids(60_000, 170_000).unionByName(spark.createDataFrame([(None,)], "key long"))


def test_a_large_filter_is_a_predicate(spark):
    from layered_amq.operators import relational as R
    from layered_amq.operators.layered import probe

    lf, asked = _large(spark)
    got = R.filter_where(asked, "key", lf)
    assert got.columns == ["key"]
    assert sorted(r.key for r in got.collect()) == sorted(r.key for r in probe(asked, "key", lf).where("accepted").collect())


def test_a_large_filter_is_traced(spark):
    from pyspark.sql import functions as F

    from layered_amq.operators import relational as R
    from layered_amq.operators.layered import probe

    lf, asked = _large(spark)
    got = R.layer_trace(asked, "key", lf).groupBy("key").agg(F.max("layer").alias("n"), F.count("*").alias("rows"), F.sum(F.when(F.col("hit"), 0).otherwise(1)).alias("miss"))
    want = probe(asked, "key", lf).where("key is not null").select("key", "layers_probed", "layers_probed", F.when(F.col("decided_by") == 0, 0).otherwise(1))
    assert sorted(map(tuple, got.collect())) == sorted(map(tuple, want.collect()))


def test_a_large_filter_is_a_sql_function(spark):
    from layered_amq.operators import relational as R
    from layered_amq.operators.layered import probe

    lf, asked = _large(spark)
    R.register_sql(spark, "large_filter", lf, held="large_filter_words")
    asked.createOrReplaceTempView("large_filter_keys")
    got = spark.sql("SELECT key, large_filter(key) AS accepted FROM large_filter_keys")
    assert sorted(map(tuple, got.collect()), key=repr) == sorted(map(tuple, probe(asked, "key", lf).select("key", "accepted").collect()), key=repr)


def test_grouped_filters_look_no_word_up_and_move_no_words_with_rows(spark):
    from pyspark.sql import functions as F

    from layered_amq.operators import bloom as B

    rows = spark.range(3000).select(F.col("id").alias("key"), (F.col("id") % 3).cast("int").alias("g"))
    filters = B.build_grouped(rows, "g", "key", 10, 7)
    assert "map_from_entries" not in filters._jdf.queryExecution().optimizedPlan().toString()
    asked = spark.range(6000).select(F.col("id").alias("key")).unionByName(spark.createDataFrame([(None,)], "key long"))
    got = B.probe_grouped(asked, "key", filters, "g", 7)
    assert "_words" not in got._jdf.queryExecution().optimizedPlan().toString() and got.columns == ["key", "g", "accepted"]
    assert got.count() == 3 * 6001 and got.where("key is null and accepted").count() == 0
    assert got.where("key < 3000 and key % 3 = g and not accepted").count() == 0
    for f in filters.collect():
        alone = B.Bloom(f.n_bits, 7, 1, "fast", f.n_items, tuple(f.words))
        assert {r.key for r in got.where((F.col("g") == f.g) & F.col("accepted")).collect()} == {r.key for r in B.probe_bloom(asked, "key", alone).where("accepted").collect()}
    assert B.probe_grouped(asked, "key", filters.limit(0), "g", 7).count() == 0


def test_filters_built_and_probed_together_are_the_single_ones(spark, monkeypatch):
    """One pass for filters of several sizes and seeds, with hashes that differ by row, none among them, and in lots; keys may be null."""
    from pyspark.sql import functions as F

    from layered_amq.operators import bloom as B

    rows = spark.range(3000).select(F.when(F.col("id") % 100 != 7, F.col("id")).alias("key"), (F.col("id") % 4).cast("int").alias("k")).repartition(3)
    asked = spark.range(9000).select(F.when(F.col("id") % 100 != 7, F.col("id")).alias("key"), (F.col("id") % 4).cast("int").alias("k"))
    shapes = {"all": (B.Bloom(30_000, 7, 1, "portable"), F.lit(7)), "some": (B.Bloom(9001, 3, 2, "portable"), F.col("k")), "small": (B.Bloom(64, 2, 1), F.when(F.col("k") == 1, 2))}
    one = B.build_together(rows, "key", shapes)
    assert one["all"].words == B.build_bloom(rows, "key", shapes["all"][0]).words
    monkeypatch.setattr(B, "MAX_BYTES", 4000)
    assert len(B._lots(shapes)) == 2 and B.build_together(rows, "key", shapes) == one
    got = B.probe_together(asked, "key", {name: (one[name], hashes) for name, (_, hashes) in shapes.items()})
    assert got.columns == ["key", "k", *shapes] and "_words" not in got._jdf.queryExecution().optimizedPlan().toString()
    want = B.probe_bloom(asked.select("key"), "key", one["all"])
    assert sorted(map(tuple, got.select("key", "all").collect()), key=repr) == sorted(map(tuple, want.collect()), key=repr)
    for k in (1, 2, 3):
        words = [0] * one["some"].n_words
        for j in (1, 2, 3):
            for r in B.bit_rows(rows.where(F.col("k") == j), "key", B.Bloom(9001, j, 2, "portable")).collect():
                words[r.word] |= r.bits
        assert one["some"].words == tuple(words)
        alone = B.probe_bloom(asked.where(F.col("k") == k), "key", B.Bloom(9001, k, 2, "portable", 0, tuple(words)))
        assert sorted(map(tuple, got.where(F.col("k") == k).select("key", "some").collect()), key=repr) == sorted(map(tuple, alone.select("key", "accepted").collect()), key=repr)
    assert got.where("(key is null or k = 0) and some or (key is null or k <> 1) and small or key is null and all").count() == 0
    with pytest.raises(ValueError, match="sharded"):
        B.build_together(rows, "key", {"large": (B.Bloom(32_001, 7, 1), F.lit(7))})


def test_rivals_move_no_words_with_rows_and_are_probed_once(spark, monkeypatch):
    """Filters too large for literals stand beside the rows, not in them; costs come from one pass over the negative queries."""
    from layered_amq.operators import bloom, layered

    for module in (bloom, layered):
        monkeypatch.setattr(module, "LITERAL_BYTES", 0)
    for name in ("exp_packet_rivals", "exp_packet_rival_cost"):
        plan = entry.queries()[name](spark, SF)._jdf.queryExecution().optimizedPlan().toString()
        # Numpy tests the stack, then all other filters.
        assert "_words" not in plan and plan.count("ArrowEvalPython") == 2


#: Queries that made their data up on the driver.
READ = ["array_reach_vectors", "benefit_frontier", "benefit_test", "bloom_plan", "exp_tuner_tolerance", "metric_base_size", "metric_break_even", "metric_build_cost", "metric_efpb", "metric_efpr", "metric_efpr_equal", "metric_efpr_limit"]


@pytest.mark.parametrize("name", READ)
def test_a_table_is_read(spark, name):
    with pytest.raises(Exception, match="PATH_NOT_FOUND"):
        entry.queries()[name](spark, "/nowhere").collect()


def test_a_cuckoo_table_keeps_its_size_if_there_is_a_way(spark):
    """Short fingerprints leave random moves wandering at a load of .95; chains of moves place the last ones."""
    import hashlib

    import numpy as np

    from layered_amq.operators import fingerprints as P

    for n in (45_000, 90_000):
        held = np.array([int(hashlib.md5(f"{k}:1".encode()).hexdigest()[:15], 16) for k in range(n)])
        table = P.build_cuckoo(np.sort(held), 6)
        assert table.m == P.cuckoo_buckets(n) and (table.slots >= 0).sum() == n and table.contains(held).all()
    # Nine copies of one fingerprint can't be in two buckets.
    assert not P.CuckooTable(100, 6).fill(np.full(9, held[0]))
