"""Adaptive layered filters: built while queries are served, watched, and rebuilt on drift.

Layer 1 serves from the start. Its verified false positives are gathered; once the next
negative layer would be full, it is built from them, the positives that it accepts make the
next positive layer, and serving goes on with the longer stack. A negative layer that is
still filling never changes an answer, so only the moments of activation matter: batches may
be of any size, and a replay over a stored log gives what a stream gives for the same cuts.
"""

from __future__ import annotations

import uuid
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery

from ..functions import metrics as M
from ..operators.bloom import build_bloom
from ..operators.layered import LayeredFilter, LayerSpec, build_layered, probe, surviving
from ..plans import workload as K


@dataclass
class Monitor:
    """Calls for a rebuild when the observed rate leaves the expected one by more than a share.

    Windows with fewer than `least` negatives don't count: their rates are noise.
    """

    tolerance: float = 0.5
    least: int = 500

    def off(self, n_negative: int, n_fp: int, expected: float) -> bool:
        return n_negative >= self.least and expected > 0 and abs(n_fp / n_negative - expected) > self.tolerance * expected


def first_layer(positives: DataFrame, spec: LayerSpec, key: str, family: str = "fast") -> LayeredFilter:
    return build_layered(positives, positives.limit(0), [spec], key, family)


def extend(lf: LayeredFilter, captured: DataFrame, positives: DataFrame, specs: tuple[LayerSpec, LayerSpec], key: str, family: str = "fast") -> LayeredFilter:
    """Adds a negative layer of captured false positives, and a positive one of the positives that reach it."""
    layers = list(lf.layers)
    rest = captured.select(key).distinct()
    n = rest.count()
    negative = build_bloom(rest, key, specs[0].shape(n, len(layers) + 1, family), n)
    reached = positives.select(key).distinct()
    for f in [*layers[1::2], negative]:
        reached = surviving(reached, key, f)
    m = reached.count()
    positive = build_bloom(reached, key, specs[1].shape(m, len(layers) + 2, family), m)
    return LayeredFilter((*layers, negative, positive))


def rebuild_same_shape(lf: LayeredFilter) -> LayeredFilter:
    """Drops all layers but the first; the next ones are learned anew."""
    return LayeredFilter(lf.layers[:1])


def stored(df: DataFrame, folder: str | None = None) -> DataFrame:
    """Written once to a shared folder and read from there, so what was captured outlives its batch."""
    spark = df.sparkSession
    base = folder or spark.conf.get("spark.checkpoint.dir", None) or spark.conf.get("spark.sql.warehouse.dir")
    path = f"{base.rstrip('/')}/captured-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def checked(log: DataFrame, positives: DataFrame, lf: LayeredFilter, key: str) -> DataFrame:
    """The log with _fp: accepted and not a member. Only accepted keys are joined with the members."""
    return answered(log, positives, lf, key).drop("_member")


def answered(log: DataFrame, positives: DataFrame, lf: LayeredFilter, key: str) -> DataFrame:
    """As checked, with _member: a member is always accepted, so only accepted keys are looked up."""
    out = probe(log, key, lf).drop("layers_probed", "decided_by")
    hits = out.where("accepted").join(positives.select(key, F.lit(True).alias("_member")).distinct(), key, "left")
    rejected = out.where("not accepted").withColumn("_fp", F.lit(False)).withColumn("_member", F.lit(False))
    found = hits.withColumn("_fp", F.col("_member").isNull()).withColumn("_member", F.col("_member").isNotNull())
    return rejected.unionByName(found).drop("accepted")


@dataclass
class AdaptiveFilter:
    """positives (key) is static; `capacity` distinct false positives fill the next negative layer.

    expected is the rate foreseen while collecting and afterwards. A second alarm in a row asks
    for remodelling: on_remodel(recent negative log) returns a new capacity and expectation, as
    `quick_remodel` does. Captured keys are kept as a table under `folder`, by default in the
    shared folder that the session names.
    """

    positives: DataFrame
    key: str
    specs: tuple[LayerSpec, ...]
    capacity: int
    expected: tuple[float, float]
    family: str = "fast"
    monitor: Monitor = field(default_factory=Monitor)
    on_remodel: object = None
    folder: str | None = None

    def __post_init__(self):
        M.check_layers(len(self.specs))
        self.start = first_layer(self.positives, self.specs[0], self.key, self.family)
        self.filter, self.pool, self.batch, self.log, self.alarms = self.start, None, 0, [], 0

    def process(self, batch: DataFrame, batch_id: int | None = None) -> DataFrame:
        """Answers a batch: its columns with accepted, layers_probed, decided_by; then learns from it.

        A batch that was processed before (a restart) is answered and not learned from again.
        """
        key = self.key
        number = self.batch if batch_id is None else batch_id
        out = probe(batch, key, self.filter)
        if number < self.batch:
            return out
        out = out.persist()
        # What the filter rejects is surely absent, so only accepted keys are looked up.
        wrong = out.where("accepted").select(key).join(self.positives.select(key).distinct(), key, "left_anti").persist()
        fp = wrong.count()
        n = out.where("not accepted").count() + fp
        collecting, action = len(self.filter.layers) < len(self.specs), "serve"
        if collecting:
            fresh = wrong.distinct()
            self.pool = stored(fresh if self.pool is None else self.pool.unionByName(fresh).distinct(), self.folder)
            action = "collect"
            if self.pool.count() >= self.capacity:
                i = len(self.filter.layers)
                self.filter = extend(self.filter, self.pool, self.positives, self.specs[i : i + 2], key, self.family)
                self.pool, action = None, "extend"
        elif self.monitor.off(n, fp, self.expected[1]):
            self.alarms += 1
            self.filter, self.pool, action = rebuild_same_shape(self.filter), None, "rebuild"
            if self.alarms > 1 and self.on_remodel is not None:
                self.capacity, self.expected = self.on_remodel(out.where("not accepted").select(key).unionByName(wrong))
                action = "remodel"
        else:
            self.alarms = 0
        self.log.append((number, len(self.filter.layers), n, fp, action))
        self.batch = number + 1
        wrong.unpersist()
        out.unpersist()
        return out

    def attach(self, stream: DataFrame, checkpoint: str, sink=None) -> StreamingQuery:
        """Serves a stream batch by batch; sink(answers, batch_id) takes the answers."""

        def step(batch: DataFrame, batch_id: int) -> None:
            answers = self.process(batch, batch_id)
            if sink is not None:
                sink(answers, batch_id)

        return stream.writeStream.foreachBatch(step).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()

    def history(self) -> DataFrame:
        return self.positives.sparkSession.createDataFrame(self.log, "batch_id int, n_layers int, n_negative long, n_fp long, action string")


@dataclass(frozen=True)
class Replay:
    """A log replayed: `served` has every query with its phase and whether it was a false positive or a member."""

    served: DataFrame
    activation: int | None
    filter: LayeredFilter
    captured: DataFrame | None


def replay(log: DataFrame, positives: DataFrame, specs: tuple[LayerSpec, ...], capacity: int, key: str = "key", family: str = "fast", start: LayeredFilter | None = None, seen: DataFrame | None = None) -> Replay:
    """Replays (seq, key): one collection of `capacity` distinct false positives, then three layers.

    The position of the last one captured is found from first occurrences, of which there are
    at most as many as false positives; the log itself is never put in one order. `seen` is the log as
    layer 1 answered it, if it is stored already: then only what that layer lets through is probed again.
    """
    one = start or first_layer(positives, specs[0], key, family)
    rows = lambda df, phase: df.select("seq", key, F.lit(phase).alias("phase"), F.col("_fp").alias("is_fp"), F.col("_member").alias("is_member"))
    known = seen is not None
    seen = seen if known else answered(log, positives, one, key)
    firsts = seen.where("_fp").groupBy(key).agg(F.min("seq").alias("first"))
    filled = firsts.orderBy("first", key).limit(capacity).agg(F.max("first").alias("at"), F.count("*").alias("n")).first()
    if filled.at is None or filled.n < capacity:
        return Replay(rows(seen, "collect"), None, one, None)
    at = filled.at
    captured = firsts.where(F.col("first") <= at).select(key)
    three = extend(one, captured, positives, specs[1:3], key, family)
    if known:
        after = seen.where(F.col("seq") > at)
        again = probe(after.where("_fp"), key, three).withColumn("_fp", F.col("accepted")).select(*seen.columns)
        later = after.where("not _fp").unionByName(again)
    else:
        later = answered(log.where(F.col("seq") > at), positives, three, key)
    return Replay(rows(seen.where(F.col("seq") <= at), "collect").unionByName(rows(later, "serve")), at, three, captured)


@dataclass(frozen=True)
class Shape:
    """A workload without its values: (cnt, n_keys) of past queries, and the share that asks for unseen keys."""

    counts: tuple[tuple[int, int], ...]
    unseen: float

    def captured(self, n_obs: int) -> tuple[float, float]:
        """The expected share and number of the keys met in n_obs queries."""
        q = sum(c * n for c, n in self.counts)
        psi = size = 0.0
        for c, n in self.counts:
            f = (1 - self.unseen) * c / q
            met = 1 - (1 - f) ** n_obs
            psi, size = psi + n * f * met, size + n * met
        return psi, size + self.unseen * n_obs


def shape_of(log: DataFrame, key: str) -> Shape:
    """The shape of a log of absent keys; the counts of counts alone come to the driver."""
    counts = tuple(sorted((r.cnt, r.n_keys) for r in K.rank_frequency(K.histogram(log, key)).collect()))
    q = sum(c * n for c, n in counts)
    return Shape(counts, dict(counts).get(1, 0) / q if q else 1.0)


def quick_plan(shape: Shape, n_pos: int, lifetime: int, budget: float, base: M.Base) -> tuple[tuple[LayerSpec, ...], int]:
    """Layers optimised anew for a shape, and the distinct false positives that layer 1 is to meet while it watches."""
    watched, rates, _ = quick_capacity(list(shape.counts), shape.unseen, n_pos, lifetime, budget, base)
    return tuple(LayerSpec(rate=a) for a in rates), max(1, round(rates[0] * shape.captured(watched)[1]))


@dataclass(frozen=True)
class Episode:
    """What a watched filter served between two starts from layer 1.

    cause is start, rebuild (the upper layers were dropped) or remodel (all was planned and built anew); `expected` is
    the rate foreseen of the full stack, `until` the end of the window whose rate left it, if one did.
    """

    cause: str
    served: DataFrame
    activation: int | None
    expected: float | None
    until: int | None


def watched_replay(log: DataFrame, positives: DataFrame, specs: tuple[LayerSpec, ...], capacity: int, every: int, plan=None, key: str = "key", family: str = "fast", monitor: Monitor | None = None, folder: str | None = None) -> list[Episode]:
    """Replays (seq, key) under the monitor, with as many rebuilds as it calls for.

    The rate expected of a full stack comes from its layers and from the share that its collection should have
    captured, by the shape of the queries first watched. Each window of `every` queries that the stack served
    whole is held to it. An alarm drops the upper layers: they are learned anew, and the shape is kept. If the next
    window judged is off again, the queries since that rebuild give a new shape, plan(shape) new layers and a new
    capacity, and the filter is built from scratch. The answers of each first layer are stored once, as they
    hold until that layer is built anew.
    """
    monitor = monitor or Monitor()
    one = first_layer(positives, specs[0], key, family)
    seen = stored(answered(log.select("seq", key), positives, one, key), folder)
    ends = seen.agg(F.min("seq").alias("a"), F.max("seq").alias("z")).first()
    if ends.a is None:
        return [Episode("start", replay(seen, positives, specs, capacity, key, family, one, seen).served, None, None, None)]
    since, out, shape, alarms, cause = ends.a, [], None, 0, "start"
    while since <= ends.z:
        r = replay(seen, positives, specs, capacity, key, family, one, seen)
        if r.activation is None:
            out.append(Episode(cause, r.served, None, None, None))
            break
        asked = r.served.where("not is_member")
        watched = asked.where(F.col("seq") <= r.activation)
        shape = shape or shape_of(watched, key)
        expected = M.efpr(r.filter.rates, shape.captured(watched.count())[0])
        until, whole = None, (r.activation // every + 1) * every
        windows = windows_of(asked.where((F.col("seq") >= whole) & (F.col("seq") < (ends.z + 1) // every * every)), every)
        for w in windows.orderBy("window_id").collect():
            if w.n < monitor.least:
                continue
            if monitor.off(w.n, w.n_fp, expected):
                until, alarms = (w.window_id + 1) * every - 1, alarms + 1
                break
            alarms = 0
        out.append(Episode(cause, r.served if until is None else r.served.where(F.col("seq") <= until), r.activation, expected, until))
        if until is None:
            break
        one, cause, since = rebuild_same_shape(r.filter), "rebuild", until + 1
        seen = seen.where(F.col("seq") >= since)
        if alarms > 1 and plan is not None and since <= ends.z:
            shape = shape_of(asked.where(F.col("seq") <= until), key)
            specs, capacity = plan(shape)
            one, cause, alarms = first_layer(positives, specs[0], key, family), "remodel", 0
            seen = stored(answered(seen.select("seq", key), positives, one, key), folder)
    return out


def phase_breakdown(served: DataFrame) -> DataFrame:
    return served.groupBy("phase").agg(F.count("*").alias("n_queries"), F.sum(F.col("is_fp").cast("long")).alias("n_fp"))


def fill_curve(log: DataFrame, positives: DataFrame, one: LayeredFilter, every: int, key: str = "key") -> DataFrame:
    """(seq, n_distinct_fp) at each multiple of `every` queries."""
    fp = probe(log, key, one).where("accepted").join(positives.select(key).distinct(), key, "left_anti")
    firsts = fp.groupBy(key).agg(F.min("seq").alias("first"))
    per = firsts.groupBy((F.floor(F.col("first") / every) + 1).alias("w")).agg(F.count("*").alias("n"))
    last = log.agg(F.max("seq").alias("m")).first().m
    windows = log.sparkSession.range(1, last // every + 2).select(F.col("id").alias("w"))
    # One row for each window, so a single ordered window is small.
    run = Window.orderBy("w").rowsBetween(Window.unboundedPreceding, 0)
    return windows.join(per, "w", "left").select((F.col("w") * every).alias("seq"), F.sum(F.coalesce("n", F.lit(0))).over(run).alias("n_distinct_fp"))


def windows_of(served: DataFrame, every: int) -> DataFrame:
    """(window_id, n, n_fp) of a replay."""
    return served.groupBy(F.floor(F.col("seq") / every).alias("window_id")).agg(F.count("*").alias("n"), F.sum(F.col("is_fp").cast("long")).alias("n_fp"))


def watch(windows: DataFrame, expected: float, tolerance: float = 0.5) -> DataFrame:
    """Adds fpr, prev_fpr and alarm, one row a window."""
    order = Window.orderBy("window_id")
    rate = F.col("n_fp") / F.col("n")
    return windows.withColumn("fpr", rate).withColumn("prev_fpr", F.lag(rate).over(order)).withColumn("alarm", F.abs(rate - expected) > tolerance * expected)


def quick_capacity(shape: list[tuple[int, int]], unseen: float, n_pos: int, lifetime: int, budget: float, base: M.Base, grid: int = 40) -> tuple[int, tuple[float, ...], float]:
    """For three layers: how many queries to watch, and the rates, weighing both phases over a lifetime.

    shape is (cnt, n_keys). Returns (queries watched, rates, expected error over the lifetime).
    """
    q = sum(c * n for c, n in shape)
    best = None
    for i in range(1, grid):
        watched = max(1, round(lifetime ** (i / grid)))
        psi = size = 0.0
        for c, n in shape:
            f = (1 - unseen) * c / q
            met = 1 - (1 - f) ** watched
            psi, size = psi + n * f * met, size + n * met
        r = (size + unseen * watched) / n_pos
        for k1 in range(2, 60):
            a1 = 2.0 ** (-k1 / 4)
            for k2 in range(1, 13):
                for k3 in range(1, 13):
                    rates = (a1, 2.0**-k2, 2.0**-k3)
                    if M.bits_total(rates, r, base) > budget:
                        continue
                    share = watched / lifetime
                    error = share * a1 + (1 - share) * M.efpr(rates, psi)
                    if best is None or error < best[2]:
                        best = (watched, rates, error)
    if best is None:
        raise ValueError("no three layers fit the budget")
    return best


def quick_remodel(n_pos: int, lifetime: int, budget: float, base: M.Base):
    """on_remodel: the recent negatives' rank-frequency shape gives the queries to watch, and so a new capacity and new rates."""

    def remodel(recent: DataFrame) -> tuple[int, tuple[float, float]]:
        hist = K.histogram(recent, recent.columns[0])
        mass = K.unseen_mass(hist).first()
        shape = [(r.cnt, r.n_keys) for r in K.rank_frequency(hist).collect()]
        watched, rates, error = quick_capacity(shape, float(mass.unseen), n_pos, lifetime, budget, base)
        return max(1, round(rates[0] * watched)), (rates[0], error)

    return remodel
