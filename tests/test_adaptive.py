"""The adaptive filter: batches and replay agree, rebuilds fire, restarts don't learn twice."""

from pyspark.sql import functions as F

from layered_amq.operators.layered import LayerSpec, probe
from layered_amq.streaming import adaptive as A

SPECS = (LayerSpec(4, 3), LayerSpec(10, 7), LayerSpec(10, 7))


def log_of(spark, n, base):
    """Keys base + x where small x come again and again."""
    return spark.range(n).select(F.col("id").alias("seq"), (F.lit(base) + F.floor(F.pow(F.pmod(F.xxhash64("id"), F.lit(1000)) / 100.0, 3))).cast("long").alias("key"))


def test_batches_equal_replay(spark):
    p = spark.range(500).select(F.col("id").alias("key"))
    log = log_of(spark, 4000, 10_000).persist()
    r = A.replay(log, p, SPECS, 30)
    assert r.activation is not None
    af = A.AdaptiveFilter(p, "key", SPECS, 30, (0.1, 0.1), monitor=A.Monitor(least=10**9))
    af.process(log.where(F.col("seq") <= r.activation).select("key"))
    assert af.filter == r.filter
    served = af.process(log.where(F.col("seq") > r.activation).select("key")).where("accepted").count()
    assert served == r.served.where("phase = 'serve' and is_fp").count()
    assert probe(p, "key", af.filter).where("not accepted").count() == 0


def test_rebuild_and_restart(spark):
    p = spark.range(500).select(F.col("id").alias("key"))
    af = A.AdaptiveFilter(p, "key", SPECS, 20, (0.1, 1e-6), monitor=A.Monitor(least=100))
    first = log_of(spark, 3000, 10_000).select("key")
    af.process(first, 0)
    assert len(af.filter.layers) == 3
    af.process(first, 0)
    assert len(af.log) == 1
    af.process(log_of(spark, 3000, 90_000).select("key"), 1)
    assert [x[4] for x in af.log] == ["extend", "rebuild"]
    assert len(af.filter.layers) == 1
    assert af.history().count() == 2


def test_watching_longer_pays_for_longer_lives():
    from layered_amq.functions.metrics import BASES

    shape = [(c, n) for c, n in ((500, 2), (100, 10), (20, 60), (3, 500), (1, 1500))]
    got = [A.quick_capacity(shape, 0.2, 2000, life, 10.0, BASES["bloom"]) for life in (1_000, 100_000)]
    assert got[0][0] <= got[1][0]
    assert got[1][2] <= got[0][2] + 1e-9


def test_only_accepted_keys_are_looked_up(spark):
    p = spark.range(500).select(F.col("id").alias("key"))
    log = log_of(spark, 3000, 0)
    one = A.first_layer(p, SPECS[0], "key")
    got = A.checked(log, p, one, "key").collect()
    members = set(range(500))
    accepted = {r.key for r in probe(log, "key", one).where("accepted").collect()}
    assert len(got) == 3000 and all(r._fp == (r.key in accepted and r.key not in members) for r in got)


def test_second_alarm_remodels(spark):
    from layered_amq.functions import metrics as M

    p = spark.range(500).select(F.col("id").alias("key"))
    asked = []
    inner = A.quick_remodel(500, 50_000, 10.0, M.BASES["bloom"])

    def remodel(recent):
        asked.append(recent.count())
        return inner(recent)

    af = A.AdaptiveFilter(p, "key", SPECS, 20, (0.1, 1e-6), monitor=A.Monitor(least=100), on_remodel=remodel)
    for i in range(12):
        af.process(log_of(spark, 3000, 10_000 + 40 * i).select("key"))
    actions = [r[4] for r in af.log]
    assert actions.count("rebuild") >= 1 and "remodel" in actions and asked and min(asked) > 1000
    assert af.capacity != 20 and 0 < af.expected[1] < af.expected[0] < 1
    assert probe(p, "key", af.filter).where("not accepted").count() == 0


def test_monitor_finds_the_shift_wherever_it_is(spark):
    """The values change after 9,000 or 13,000 queries, the shape stays: learnt anew soon after, and never before."""
    p = spark.range(2000).select(F.col("id").alias("key"))
    for shift in (9000, 13_000):
        base = F.when(F.col("id") < shift, 10_000).otherwise(90_000)
        log = spark.range(16_000).select(F.col("id").alias("seq"), (base + F.floor(F.pow(F.pmod(F.xxhash64("id"), F.lit(1000)) / 100.0, 3))).cast("long").alias("key"))
        eps = A.watched_replay(log, p, SPECS, 40, 1000)
        assert [e.cause for e in eps][:2] == ["start", "rebuild"] and shift <= eps[0].until < shift + 3000
        assert sorted(r.seq for e in eps for r in e.served.select("seq").collect()) == list(range(16_000))


def test_shape_of_queries_gives_the_expected_rate(spark):
    log = spark.createDataFrame([(1,)] * 6 + [(2,)] * 3 + [(3,)], "key long")
    shape = A.shape_of(log, "key")
    assert shape == A.Shape(((1, 1), (3, 1), (6, 1)), 0.1)
    f = [0.09, 0.27, 0.54]
    psi, size = shape.captured(5)
    assert abs(psi - sum(x * (1 - (1 - x) ** 5) for x in f)) < 1e-12
    assert abs(size - sum(1 - (1 - x) ** 5 for x in f) - 0.5) < 1e-12


def test_rebuild_that_does_not_help_is_followed_by_a_new_plan(spark):
    """After the shift keys hardly come again: dropping the upper layers can't help, so the shape is measured anew."""
    p = spark.range(2000).select(F.col("id").alias("key"))
    hot = F.lit(10_000) + F.floor(F.pow(F.pmod(F.xxhash64("id"), F.lit(1000)) / 100.0, 3))
    log = spark.range(30_000).select(F.col("id").alias("seq"), F.when(F.col("id") < 9000, hot).otherwise(F.lit(1_000_000) + F.col("id")).cast("long").alias("key"))
    asked = []

    def plan(shape):
        asked.append(shape)
        return (LayerSpec(rate=0.01), LayerSpec(rate=0.1), LayerSpec(rate=0.1)), 30

    eps = A.watched_replay(log, p, SPECS, 40, 1000, plan)
    assert [e.cause for e in eps][:3] == ["start", "rebuild", "remodel"]
    assert len(asked) == 1 and asked[0].unseen == 1.0
    # Built from scratch: the first layer has the planned rate, so fewer queries get through while it collects.
    share = [e.served.where("phase = 'collect'").agg(F.avg(F.col("is_fp").cast("double"))).first()[0] for e in eps]
    assert share[2] < 0.3 * share[1]
    assert eps[0].until >= 9000 and eps[1].until > eps[0].until


def test_shift_replay_rebuilds_by_the_monitor(spark):
    """Where the reversal is noticed follows from the rates: not one window after it, at this size."""
    from layered_amq.queries import adaptive as Q

    sf = "/root/testdata/sf0.01"
    eps = Q._episodes(spark, sf)
    n, _, every = Q.sizes(spark, sf)
    assert [e.cause for e in eps] == ["start", "rebuild", "remodel"]
    for e in eps[:2]:
        windows = A.windows_of(e.served.where("phase = 'serve' and not is_member"), every).collect()
        off = sorted(w.window_id for w in windows if w.window_id > e.activation // every and abs(w.n_fp / w.n - e.expected) > 0.5 * e.expected)
        assert off == [e.until // every]
    assert eps[0].until >= n


def test_watched_replay_of_nothing_and_of_few(spark):
    p = spark.range(10).select(F.col("id").alias("key"))
    none = spark.createDataFrame([], "seq long, key long")
    assert [e.served.count() for e in A.watched_replay(none, p, SPECS, 1, 100)] == [0]
    few = spark.range(50).select(F.col("id").alias("seq"), (F.col("id") % 20).alias("key"))
    # No capacity: nothing is ever full, and all are served by the first layer.
    (e,) = A.watched_replay(few, p, SPECS, 0, 100)
    assert e.served.count() == 50 and e.activation is None and e.served.where("is_member").count() == 30
