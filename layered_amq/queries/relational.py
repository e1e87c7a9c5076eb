"""Queries of the relational surface: joins, reports, windows, sets, functions, streams, applications."""

from __future__ import annotations

import uuid

import pandas as pd
from pyspark.sql import Window
from pyspark.sql import functions as F

from ..functions.hashing import digest, shard_of, url_key
from ..operators import bloom as B
from ..operators import relational as R
from ..operators.layered import LayerSpec, build_layered, insert, probe
from ..operators.sharded import build_sharded, probe_colocated
from ..plans import workload as K
from ..sources import store
from ..sources import workloads as W
from . import sqlgen as S
from .baselines import ORACLE_SQL as BASE_SQL
from .filters import THREE, _insert_ctes, asked, built, specs, stack_sql


def _scratch(spark) -> str:
    base = spark.conf.get("spark.checkpoint.dir", None) or spark.conf.get("spark.sql.warehouse.dir")
    return f"{base.rstrip('/')}/filters-{uuid.uuid4().hex}"


def scan_parquet_prune(spark, sf_dir):
    return W.table(spark, sf_dir, "lineitem").where("l_quantity >= 45 AND l_returnflag = 'R'").select("l_orderkey", "l_partkey")


def scan_formats(spark, sf_dir):
    """Positives and log stored as ORC, CSV and JSON, read again, and a filter built over the one and asked by the other."""
    w, out = W.join_workload(spark, sf_dir), None
    for kind in store.FORMATS[1:]:
        path = _scratch(spark)
        store.write_table(w.positives, f"{path}/p", kind)
        store.write_table(w.log, f"{path}/q", kind)
        p, q = (store.read_table(spark, f"{path}/{x}", kind, "key BIGINT") for x in "pq")
        f = B.build_bloom(p, "key", B.Bloom(max(64, 10 * p.count()), 7, 1, "portable"))
        got = B.probe_bloom(q, "key", f).agg(F.lit(kind).alias("format"), F.count("*").alias("n"), F.sum(F.col("accepted").cast("long")).alias("n_accepted"))
        out = got if out is None else out.unionByName(got)
    return out


def filter_store_roundtrip(spark, sf_dir):
    """Two filters saved, one of them loaded again, and asked."""
    w = W.join_workload(spark, sf_dir)
    path = _scratch(spark)
    store.save(spark, built(w), path, "three")
    store.save(spark, built(w, (10,)), path, "flat")
    return probe(asked(w), "key", store.load(spark, path, "three"))


def filter_catalog(spark, sf_dir):
    w = W.join_workload(spark, sf_dir)
    path = _scratch(spark)
    store.save(spark, built(w), path, "three")
    store.save(spark, built(w, (10,)), path, "flat")
    return store.catalog(spark, path)


def project_key_digest(spark, sf_dir):
    return W.table(spark, sf_dir, "orders").select("o_orderkey", digest(F.col("o_custkey"), 1, "portable").alias("d"))


def filter_probe_predicate(spark, sf_dir):
    w = W.join_workload(spark, sf_dir)
    return R.filter_where(W.table(spark, sf_dir, "orders"), "o_custkey", built(w)).select("o_orderkey")


def join_broadcast_members(spark, sf_dir):
    w = W.join_workload(spark, sf_dir)
    return w.log.join(F.broadcast(w.positives), "key").groupBy("key").agg(F.count("*").alias("n"))


def join_sort_merge_members(spark, sf_dir):
    w = W.join_workload(spark, sf_dir)
    return w.log.join(w.positives.hint("merge"), "key").groupBy("key").agg(F.count("*").alias("n"))


def join_pruned_orders(spark, sf_dir):
    """Orders of the segment's customers by status: the exact join, and the rows that enter it."""
    w = W.join_workload(spark, sf_dir)
    lf = built(w)
    orders = W.table(spark, sf_dir, "orders").select("o_custkey", "o_orderstatus", "o_totalprice")
    kept = probe(orders, "o_custkey", lf).where("accepted")
    entering = kept.groupBy("o_orderstatus").agg(F.count("*").alias("n_probe_rows"))
    joined = R.prune_join(orders, w.positives, "o_custkey", "key", lf).groupBy("o_orderstatus").agg(F.count("*").alias("n"), F.round(F.sum(F.col("o_totalprice").cast("decimal(20,2)")).cast("double"), 2).alias("total"))
    return joined.join(entering, "o_orderstatus")


def join_pruned_star(spark, sf_dir):
    """Lines of cheap small parts, in orders of one segment, by flag; two filters prune before the joins."""
    parts = W.table(spark, sf_dir, "part").where("p_size <= 10").select(F.col("p_partkey").alias("key"))
    buyers = W.join_workload(spark, sf_dir)
    lp = build_layered(parts, parts.limit(0), [LayerSpec(8, 4)], "key", "portable")
    orders = R.prune_join(W.table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey"), buyers.positives.withColumnRenamed("key", "ck"), "o_custkey", "ck", built(buyers), "left_semi")
    lines = W.table(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey", "l_returnflag", "l_quantity")
    lines = R.prune_join(lines, parts, "l_partkey", "key", lp, "left_semi")
    return lines.join(orders, F.col("l_orderkey") == F.col("o_orderkey")).groupBy("l_returnflag").agg(F.count("*").alias("n"), F.sum("l_quantity").alias("total"))


def asof_filter_version(spark, sf_dir):
    """Each error event with the filter version (one a day, at midnight) that was current."""
    ev = W.table(spark, sf_dir, "events").where("event_type = 'error'").select("event_id", "ts")
    versions = ev.select(F.date_trunc("DAY", "ts").alias("ts")).distinct().select("ts", F.date_format("ts", "yyyyMMdd").alias("version"))
    rows = versions.select("ts", F.lit(None).cast("long").alias("event_id"), "version").unionByName(ev.withColumn("version", F.lit(None).cast("string")))
    # The latest version at or before an event; partitions by week keep windows small, and versions are daily.
    order = Window.partitionBy(F.date_trunc("DAY", "ts")).orderBy("ts", F.col("event_id").asc_nulls_first()).rowsBetween(Window.unboundedPreceding, 0)
    return rows.withColumn("version", F.last("version", ignorenulls=True).over(order)).where("event_id is not null").select("event_id", "version")


def interval_fp_context(spark, sf_dir):
    """Events of a user within 10 minutes before an error of theirs, by an equality join on time buckets."""
    ev = W.table(spark, sf_dir, "events").select("event_id", "user_id", F.unix_micros(F.col("ts").cast("timestamp")).alias("t"), "event_type")
    bad = ev.where("event_type = 'error'").select("user_id", F.col("event_id").alias("error_id"), F.col("t").alias("et"))
    width = 600_000_000
    left = bad.withColumn("slot", F.explode(F.array(F.floor(F.col("et") / width), F.floor(F.col("et") / width) - 1)))
    right = ev.withColumn("slot", F.floor(F.col("t") / width))
    return left.join(right, ["user_id", "slot"]).where((F.col("t") < F.col("et")) & (F.col("t") >= F.col("et") - width)).groupBy("error_id").agg(F.count("*").alias("n"))


def agg_distinct_keys(spark, sf_dir):
    return W.table(spark, sf_dir, "orders").groupBy("o_orderstatus").agg(F.countDistinct("o_custkey").alias("n_keys"), F.count("*").alias("n"), F.min("o_custkey").alias("least"), F.max("o_custkey").alias("most"), F.bit_xor("o_custkey").alias("mix"))


def _report(spark, sf_dir):
    w = W.join_workload(spark, sf_dir)
    keys = probe(asked(w), "key", built(w))
    orders = W.table(spark, sf_dir, "orders").select(F.col("o_custkey").alias("key"), "o_orderstatus", "o_orderpriority")
    return orders.join(keys, "key").where("not is_member")


def _rates(grouped):
    return grouped.agg(F.count("*").alias("n"), F.sum(F.col("accepted").cast("long")).alias("n_fp"))


def report_rollup(spark, sf_dir):
    return _rates(_report(spark, sf_dir).rollup("o_orderstatus", "o_orderpriority"))


def report_cube(spark, sf_dir):
    return _rates(_report(spark, sf_dir).cube("o_orderstatus", "o_orderpriority"))


def report_grouping_sets(spark, sf_dir):
    view = f"report_{uuid.uuid4().hex}"
    _report(spark, sf_dir).createOrReplaceTempView(view)
    return spark.sql(f"SELECT o_orderstatus, o_orderpriority, count(*) AS n, sum(CASE WHEN accepted THEN 1 ELSE 0 END) AS n_fp FROM {view} GROUP BY GROUPING SETS ((o_orderstatus), (o_orderpriority), ())")


def report_pivot(spark, sf_dir):
    return _report(spark, sf_dir).groupBy("o_orderpriority").pivot("o_orderstatus", ["F", "O", "P"]).agg(F.sum(F.col("accepted").cast("long")))


def window_rank_frequency(spark, sf_dir):
    """Counts with their dense rank: a window over the shape, which has one row for each count."""
    shape = K.rank_frequency(W.join_workload(spark, sf_dir).histogram())
    return shape.withColumn("level", F.dense_rank().over(Window.orderBy(F.desc("cnt"))))


def window_fpr_delta(spark, sf_dir):
    rows = _report(spark, sf_dir).groupBy("o_orderpriority").agg(F.sum(F.col("accepted").cast("long")).alias("n_fp"))
    return rows.withColumn("change", F.col("n_fp") - F.lag("n_fp").over(Window.orderBy("o_orderpriority")))


def topk_negatives_per_group(spark, sf_dir):
    w = W.join_workload(spark, sf_dir)
    orders = K.negative_log(W.table(spark, sf_dir, "orders").select(F.col("o_custkey").alias("key"), "o_orderstatus"), w.positives, "key")
    counts = orders.groupBy("o_orderstatus", "key").agg(F.count("*").alias("cnt"))
    best = Window.partitionBy("o_orderstatus").orderBy(F.desc("cnt"), "key")
    return counts.withColumn("rank", F.row_number().over(best)).where("rank <= 5")


def set_union_logs(spark, sf_dir):
    a = W.table(spark, sf_dir, "orders").where("o_orderstatus = 'F'").select(F.col("o_custkey").alias("key"))
    return a.unionByName(W.table(spark, sf_dir, "orders").where("o_orderpriority = '1-URGENT'").select(F.col("o_custkey").alias("key"))).groupBy("key").agg(F.count("*").alias("n"))


def set_intersect_keys(spark, sf_dir):
    w = W.join_workload(spark, sf_dir)
    return w.log.select("key").intersect(w.positives)


def set_except_negatives(spark, sf_dir):
    w = W.join_workload(spark, sf_dir)
    return w.log.select("key").distinct().exceptAll(w.positives.join(w.log, "key", "left_semi"))


def url_normalise(spark, sf_dir):
    return W.table(spark, sf_dir, "pages").select("page_id", url_key(F.col("url")).alias("key"))


def text_vocabulary(spark, sf_dir):
    return W.words(W.table(spark, sf_dir, "benchmark")).groupBy("key").agg(F.count("*").alias("n"))


def log_by_day(spark, sf_dir):
    return W.table(spark, sf_dir, "events").groupBy(F.to_date("ts").alias("day")).agg(F.count("*").alias("n"), F.countDistinct("user_id").alias("n_users"))


def bit_ops(spark, sf_dir):
    d = digest(F.col("c_custkey"), 3, "portable")
    return W.table(spark, sf_dir, "customer").select("c_custkey", F.bit_count(d).cast("int").alias("ones"), F.shiftright(d, 30).alias("high"), d.bitwiseAND(F.lit((1 << 30) - 1)).alias("low"), d.bitwiseXOR(F.col("c_custkey")).alias("mixed"))


def array_reach_vectors(spark, sf_dir):
    from .metrics import measured_stacks

    rates = F.col("rates")
    upto = F.transform(rates, lambda a, i: F.aggregate(F.slice(rates, F.lit(1), i), F.lit(1.0), lambda s, x: s * x))
    return measured_stacks(spark, sf_dir).select("y", "t", F.posexplode(upto).alias("l", "reach")).select("y", "t", (F.col("l") + 1).alias("l"), F.round("reach", 12).alias("reach"))


def filter_params_map(spark, sf_dir):
    lf = built(W.join_workload(spark, sf_dir))
    rows = [(i, f.n_bits, f.n_hashes) for i, f in enumerate(lf.layers, 1)]
    df = spark.createDataFrame(rows, "layer int, n_bits long, n_hashes int")
    m = F.map_concat(F.create_map(F.lit("bits"), F.col("n_bits")), F.create_map(F.lit("hashes"), F.col("n_hashes").cast("long")))
    return df.select("layer", F.element_at(m, "bits").alias("bits"), F.element_at(m, "hashes").alias("hashes"), F.size(m).alias("n_params"))


def json_packet_key(spark, sf_dir):
    ev = W.table(spark, sf_dir, "events")
    return ev.select("event_id", (F.col("user_id") * 100 + F.from_json("props", "k long")["k"]).alias("key"))


def sketch_distinct_sizing(spark, sf_dir):
    """Distinct negatives by a sketch, beside the exact number: within five percent."""
    neg = W.text_workload(spark, sf_dir).negatives()
    got = neg.agg(F.hll_sketch_estimate(F.hll_sketch_agg("key", F.lit(14))).alias("estimate"), F.countDistinct("key").alias("exact"))
    return got.select((F.abs(F.col("estimate") / F.col("exact") - 1) < 0.05).alias("close"), "exact")


def sql_function_probe(spark, sf_dir):
    w = W.join_workload(spark, sf_dir)
    name = f"lf_contains_{uuid.uuid4().hex}"
    R.register_sql(spark, name, built(w), held=f"words_{name}")
    w.log.select("key").distinct().createOrReplaceTempView(f"keys_{name}")
    return spark.sql(f"SELECT key, {name}(key) AS accepted FROM keys_{name}")


def udtf_layer_trace(spark, sf_dir):
    w = W.join_workload(spark, sf_dir)
    name = f"trace_{uuid.uuid4().hex}"
    R.trace_udtf(spark, name, built(w))
    w.log.select("key").distinct().createOrReplaceTempView(f"keys_{name}")
    return spark.sql(f"SELECT k.key, t.layer, t.hit FROM keys_{name} k, LATERAL {name}(k.key) t")


def layer_trace(spark, sf_dir):
    w = W.join_workload(spark, sf_dir)
    return R.layer_trace(w.log.select("key").distinct(), "key", built(w))


def udaf_build(spark, sf_dir):
    """A Bloom blob for each order status by a grouped aggregate over Arrow: its bytes and set bits."""
    shape = B.Bloom(4096, 4, 1, "portable")
    at = F.explode(F.array(*B.positions(F.col("o_custkey"), shape.n_bits, shape.n_hashes, shape.seed, shape.family)))

    @F.pandas_udf("binary")
    def blob(p: pd.Series) -> bytes:
        import numpy as np

        bits = np.zeros(4096, np.uint8)
        bits[p.to_numpy()] = 1
        return np.packbits(bits).tobytes()

    # Distinct positions: at most 4096 a group, whatever the input.
    rows = W.table(spark, sf_dir, "orders").select("o_orderstatus", at.alias("p")).distinct()
    got = rows.groupBy("o_orderstatus").agg(blob("p").alias("words"))
    digits = F.transform(F.split(F.hex("words"), ""), lambda c: F.bit_count(F.conv(c, 16, 10).cast("int")))
    return got.select("o_orderstatus", F.length("words").alias("n_bytes"), F.aggregate(digits, F.lit(0), lambda a, x: a + x).alias("n_set"))


def _event_stream(spark, sf_dir):
    schema = W.table(spark, sf_dir, "events").schema
    stream = spark.readStream.schema(schema).option("pathGlobFilter", "events.parquet").parquet(sf_dir)
    return stream.withColumn("ts", F.col("ts").cast("timestamp"))


#: A stream whose state grows with its input keeps it in files and bounded buffers, not in maps on the heap.
STATE_ON_DISK = {
    "spark.sql.streaming.stateStore.providerClass": "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider",
    "spark.sql.streaming.stateStore.rocksdb.boundedMemoryUsage": "true", "spark.sql.streaming.stateStore.rocksdb.maxMemoryUsageMB": "256",
}


def _started(spark, writer):
    """The query of a stream with its state on disk; a query takes its settings when it starts, so the session's are put back then."""
    before = {k: spark.conf.get(k, None) for k in STATE_ON_DISK}
    try:
        for k, v in STATE_ON_DISK.items():
            spark.conf.set(k, v)
        return writer.start()
    finally:
        for k, v in before.items():
            spark.conf.unset(k) if v is None else spark.conf.set(k, v)


def _run(spark, df, mode: str):
    """What a stream gives, once its input is used up. Appended rows grow with the input, so they go to files, as the state does; a complete result has a row for each window."""
    if mode == "append":
        root = _scratch(spark)
        _started(spark, df.writeStream.format("parquet").option("path", f"{root}/rows").outputMode(mode).option("checkpointLocation", f"{root}/state").trigger(availableNow=True)).awaitTermination()
        return spark.read.schema(df.schema).parquet(f"{root}/rows")
    name = f"stream_{uuid.uuid4().hex}"
    df.writeStream.format("memory").queryName(name).outputMode(mode).option("checkpointLocation", f"{_scratch(spark)}/state").trigger(availableNow=True).start().awaitTermination()
    return spark.table(name)


def _packet_filter(spark, sf_dir):
    return built(W.packet_workload(spark, sf_dir))


def _probed_stream(spark, sf_dir):
    key = (F.col("user_id") * 100 + F.get_json_object("props", "$.k").cast("long")).alias("key")
    return probe(_event_stream(spark, sf_dir).select("event_id", "ts", key), "key", _packet_filter(spark, sf_dir))


def stream_probe(spark, sf_dir):
    return _run(spark, _probed_stream(spark, sf_dir).select("event_id", "accepted"), "append")


def _windowed(spark, sf_dir, length: str, slide: str | None):
    rows = _probed_stream(spark, sf_dir).withWatermark("ts", "1 day")
    w = F.window("ts", length, slide) if slide else F.window("ts", length)
    out = rows.groupBy(w).agg(F.count("*").alias("n"), F.sum(F.col("accepted").cast("long")).alias("n_accepted"))
    return _run(spark, out, "complete").select(F.col("window.start").cast("timestamp_ntz").alias("start"), "n", "n_accepted")


def stream_tumbling_fpr(spark, sf_dir):
    return _windowed(spark, sf_dir, "1 day", None)


def stream_sliding_fpr(spark, sf_dir):
    return _windowed(spark, sf_dir, "2 days", "1 day")


def stream_session_users(spark, sf_dir):
    """Closed sessions of a user's events, six hours apart at most."""
    rows = _event_stream(spark, sf_dir).withWatermark("ts", "1 day")
    out = rows.groupBy(F.session_window("ts", "6 hours"), "user_id").agg(F.count("*").alias("n"))
    return _run(spark, out, "append").select("user_id", F.col("session_window.start").cast("timestamp_ntz").alias("start"), "n")


def stream_late_dropped(spark, sf_dir):
    """Files of the 16th to the 25th, of the rest of January, and of its first days: the last comes too late.

    A batch drops rows by the watermark of the batch before the last, so the third file is the first that can be late.
    """
    root = _scratch(spark)
    ev = W.table(spark, sf_dir, "events").select("event_id", F.col("ts").cast("timestamp").alias("ts"))
    for i, when in enumerate(("ts >= '2024-01-16' AND ts < '2024-01-26'", "ts >= '2024-01-26'", "ts < '2024-01-10'"), 1):
        ev.where(when).coalesce(1).write.parquet(f"{root}/in/part={i}")
    from pyspark.sql import types as T

    schema = T.StructType([*ev.schema.fields, T.StructField("part", T.IntegerType())])
    rows = spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).parquet(f"{root}/in").withWatermark("ts", "1 day")
    out = rows.groupBy(F.window("ts", "1 day")).agg(F.count("*").alias("n"))
    return _run(spark, out, "append").select(F.col("window.start").cast("timestamp_ntz").alias("start"), "n")


def cache_admission(spark, sf_dir):
    """A key is admitted if a filter of the day before has it: admissions by day, and those of new keys."""
    ev = W.table(spark, sf_dir, "events").select((F.col("user_id") * 100 + F.get_json_object("props", "$.k").cast("long")).alias("key"), F.dayofmonth("ts").alias("day"))
    keys = ev.distinct()
    before = keys.select("key", (F.col("day") + 1).alias("day"))
    sizes = before.groupBy("day").agg(F.greatest(F.lit(64), F.count("*") * 8).alias("m"))
    bits = before.join(sizes, "day").select("day", "m", F.explode(F.array(*B.positions(F.col("key"), F.col("m"), 4, 1, "portable"))).alias("p")).distinct()
    asks = keys.join(sizes, "day").select("key", "day", F.explode(F.array_distinct(F.array(*B.positions(F.col("key"), F.col("m"), 4, 1, "portable")))).alias("p"))
    hit = asks.join(bits.select("day", "p", F.lit(1).alias("h")), ["day", "p"], "left").groupBy("day", "key").agg((F.count("h") == F.count("*")).alias("admitted"))
    seen = before.withColumn("seen", F.lit(True))
    return hit.join(seen, ["day", "key"], "left").groupBy("day").agg(F.sum(F.col("admitted").cast("long")).alias("n_admitted"), F.sum(F.when(F.col("admitted") & F.col("seen").isNull(), 1).otherwise(0)).alias("n_new"))


def prefix_membership(spark, sf_dir):
    """Hosts, and hosts with a first path part, of spam pages: one filter for each prefix length."""
    w = W.url_workload(spark, sf_dir)
    out = None
    for length, pattern in ((1, "^[^/]*"), (2, "^[^/]*(/[^/]*)?")):
        cut = F.regexp_extract("key", pattern, 0).alias("key")
        p = w.positives.select(cut).distinct()
        rest = K.negative_log(w.log.select(cut), p, "key")
        lf = build_layered(p, K.top_negatives(K.histogram(rest, "key"), "key", p.count()), specs(THREE), "key", "portable")
        got = probe(w.log.select(cut).distinct(), "key", lf).agg(F.lit(length).alias("length"), F.count("*").alias("n"), F.sum(F.col("accepted").cast("long")).alias("n_accepted"))
        out = got if out is None else out.unionByName(got)
    return out


def kmer_language_score(spark, sf_dir):
    """Character 5-grams of all French texts in a filter; the share that the texts of each language have of them."""
    docs = W.table(spark, sf_dir, "documents").where("text is not null").select("lang", F.lower("text").alias("t"))
    # Neighbours that don't overlap, from each of five starts: every place once, in time linear in the text.
    cut = F.concat(*[F.regexp_extract_all(F.substring("t", k, 2**31 - 1), F.lit("(?s).{5}"), F.lit(0)) for k in range(1, 6)])
    grams = docs.select("lang", F.explode(cut).alias("key")).groupBy("lang", "key").agg(F.count("*").alias("c")).persist()
    p = grams.where("lang = 'fr'").select("key")
    f = B.build_bloom(p, "key", B.Bloom(max(64, 10 * p.count()), 7, 1, "portable"))
    return B.probe_bloom(grams, "key", f).groupBy("lang").agg(F.sum("c").alias("n"), F.sum(F.when(F.col("accepted"), F.col("c")).otherwise(0)).alias("n_accepted"))


def verify_orders(spark, sf_dir):
    o = W.table(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("key"))
    f = B.build_bloom(o, "key", B.Bloom(max(64, 10 * o.count()), 7, 1, "portable"))
    rows = B.probe_bloom(W.table(spark, sf_dir, "lineitem").select(F.col("l_orderkey").alias("key")), "key", f)
    return rows.agg(F.count("*").alias("n"), F.sum(F.col("accepted").cast("long")).alias("n_accepted"))


def lsm_runs_skipped(spark, sf_dir):
    """One flat filter for each year's run of orders; every line looks its order up in every run.

    All filters are built in one grouped pass and asked in one: a run's words are a row, broadcast below their checked size.
    """
    o = W.table(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("key"), F.year("o_orderdate").alias("run_year"))
    filters = B.build_grouped(o, "run_year", "key", 10, 7, 1, "portable")
    lookups = W.table(spark, sf_dir, "lineitem").select(F.col("l_orderkey").alias("key")).groupBy("key").agg(F.count("*").alias("c"))
    total = lambda c: F.sum(F.when(c, F.col("c")).otherwise(0))
    asked = B.probe_grouped(lookups, "key", filters, "run_year", 7, 1, "portable").groupBy("run_year").agg(F.sum("c").alias("n"), total(F.col("accepted")).alias("hit"))
    # Hits come from a join by order alone. An order that stands in a run more than once, where it is surely accepted, counts as often.
    there = lookups.join(o.groupBy("key", "run_year").agg(F.count("*").alias("m")), "key").groupBy("run_year").agg(F.sum(F.col("c") * F.col("m")).alias("n_hits"), F.sum(F.col("c") * (F.col("m") - 1)).alias("again"))
    again = F.coalesce("again", F.lit(0))
    return asked.join(F.broadcast(there), "run_year", "left").select("run_year", (F.col("n") + again).alias("n_lookups"), (F.col("hit") + again).alias("n_accepted"), F.coalesce("n_hits", F.lit(0)).alias("n_hits"))


def bulk_rebuild(spark, sf_dir):
    """Positives of the even half, then all: keys that an incremental insert and a bulk rebuild accept, and members that either loses."""
    w = W.join_workload(spark, sf_dir)
    f = w.frequent(w.positives.count())
    half = build_layered(w.positives.where("key % 2 = 0"), f, specs(THREE), "key", "portable")
    rows = probe(probe(asked(w), "key", insert(half, w.positives, "key")).select("key", "is_member", F.col("accepted").alias("inserted")), "key", built(w))
    n = lambda c: F.sum(F.when(c, 1).otherwise(0))
    return rows.agg(F.count("*").alias("n"), n(F.col("accepted")).alias("n_rebuilt"), n(F.col("inserted")).alias("n_inserted"), n(F.col("is_member") & ~(F.col("accepted") & F.col("inserted"))).alias("n_lost"))


def colocated_probe(spark, sf_dir):
    """Layers and the log as tables bucketed by shard: the join of a recurring probe moves neither."""
    w = W.join_workload(spark, sf_dir)
    layers = build_sharded(w.positives, w.frequent(w.positives.count()), specs((4, 6, 6)), "key", 2, "portable")
    name = uuid.uuid4().hex
    held, log = store.bucketed(layers, f"layers_{name}", "shard", 2), store.bucketed(w.log.select("key").distinct().withColumn("shard", shard_of(F.col("key"), 2, "portable")), f"log_{name}", "shard", 2)
    return probe_colocated(log, "key", held, specs((4, 6, 6)), "portable").select("key", "accepted", "layers_probed", "decided_by")


def engine_bloom_probe(spark, sf_dir):
    """The engine's own flat filter at ten bits a key: members it loses, and whether its rate is what ten bits give."""
    w = W.join_workload(spark, sf_dir)
    rows = R.probe_engine_bloom(asked(w), "key", R.engine_bloom(w.positives, "key", 10 * w.positives.count()))
    n = lambda c: F.sum(F.when(c, 1).otherwise(0))
    rate = n(~F.col("is_member") & F.col("accepted")) / n(~F.col("is_member"))
    return rows.agg(n(F.col("is_member")).alias("n_members"), n(F.col("is_member") & ~F.col("accepted")).alias("n_false_neg"), (rate < 0.03).alias("rate_ok"))


QUERIES = {
    n: globals()[n]
    for n in """scan_parquet_prune scan_formats filter_store_roundtrip filter_catalog project_key_digest filter_probe_predicate join_broadcast_members join_sort_merge_members
    join_pruned_orders join_pruned_star asof_filter_version interval_fp_context agg_distinct_keys report_rollup report_cube report_grouping_sets report_pivot
    window_rank_frequency window_fpr_delta topk_negatives_per_group set_union_logs set_intersect_keys set_except_negatives url_normalise text_vocabulary log_by_day
    bit_ops array_reach_vectors filter_params_map json_packet_key sketch_distinct_sizing sql_function_probe udtf_layer_trace layer_trace udaf_build
    stream_probe stream_tumbling_fpr stream_sliding_fpr stream_session_users stream_late_dropped
    cache_admission prefix_membership kmer_language_score verify_orders lsm_runs_skipped bulk_rebuild colocated_probe engine_bloom_probe""".split()
}

_ACC, _PRO, _DEC = S.verdict_sql(3)
_LG = S.verdict_sql(3, key="o.o_custkey")[0]
_REPORT = f"rp AS (SELECT o_orderstatus, o_orderpriority, {_LG} AS accepted FROM orders o WHERE o_custkey NOT IN (SELECT key FROM P))"
_RATES = "count(*) AS n, sum(CASE WHEN accepted THEN 1 ELSE 0 END)::BIGINT AS n_fp FROM rp"


def _report_sql(select: str) -> str:
    return stack_sql("join", THREE, select, extra=(_REPORT,))


def _flat_ctes(source: str, asked_sql: str, seed: int = 1, bits: int = 10, hashes: int = 7, x: str = "") -> list[str]:
    return [f"{x}P AS ({source})", f"{x}A AS ({asked_sql})", f"{x}m1 AS (SELECT greatest(64, {bits} * count(*)) AS m FROM {x}P)", f"{x}b1 AS (SELECT DISTINCT p FROM ({S.positions_sql(x + 'P', seed, hashes, x + 'm1')}))", f"{x}q1 AS ({S.through_sql(x + 'A', 1, seed, hashes, x)})"]


def _trace_sql(where: str = "") -> str:
    return stack_sql("join", THREE, f"""SELECT key, 1 AS layer, key IN (SELECT key FROM q1) AS hit FROM A {where} UNION ALL SELECT key, 2, key IN (SELECT key FROM q2) FROM q1 {where} UNION ALL SELECT key, 3, key IN (SELECT key FROM q3) FROM q2 {where}""")


def _packet_stream(select: str) -> str:
    a = S.verdict_sql(3, key="e.key")[0]
    e = "es AS (SELECT event_id, ts, user_id * 100 + CAST(json_extract_string(props, '$.k') AS BIGINT) AS key FROM events)"
    return stack_sql("packet", THREE, select, extra=(e, f"pe AS (SELECT event_id, ts, {a} AS accepted FROM es e)"))


def _prefix_sql() -> str:
    ctes, parts = [*S.URL_CTES], []
    for length, pattern in ((1, "^[^/]*"), (2, "^[^/]*(/[^/]*)?")):
        x = f"x{length}"
        cut = f"regexp_extract(key, '{pattern}')"
        ctes += [f"{x}P AS (SELECT DISTINCT {cut} AS key FROM P)", f"{x}lg AS (SELECT {cut} AS key FROM lg)", f"{x}A AS (SELECT DISTINCT key FROM {x}lg)",
                 f"{x}F AS (SELECT key FROM {x}lg WHERE key NOT IN (SELECT key FROM {x}P) GROUP BY key ORDER BY count(*) DESC, key LIMIT (SELECT count(*) FROM {x}P))"]
        ctes += S.stack_ctes(f"{x}P", f"{x}F", f"{x}A", THREE, [4] * 3, prefix=x)
        a = S.verdict_sql(3, prefix=x, key=f"{x}A.key")[0]
        parts.append(f"SELECT {length} AS length, count(*) AS n, sum(CASE WHEN {a} THEN 1 ELSE 0 END)::BIGINT AS n_accepted FROM {x}A")
    return S.with_sql(ctes, " UNION ALL ".join(parts))


def _admission_sql() -> str:
    d = S.digest_sql("key", 1)
    pos = f"((d & 1073741823) + i * ((d >> 30) | 1)) % m"
    return f"""WITH k AS (SELECT DISTINCT user_id * 100 + CAST(json_extract_string(props, '$.k') AS BIGINT) AS key, day(ts) AS day FROM events),
    pv AS (SELECT key, day + 1 AS day FROM k), sz AS (SELECT day, greatest(64, 8 * count(*)) AS m FROM pv GROUP BY day),
    bt AS (SELECT DISTINCT day, {pos} AS p FROM (SELECT day, m, {d} AS d FROM pv JOIN sz USING (day)), range(4) t(i)),
    ask AS (SELECT key, day, {pos} AS p FROM (SELECT key, day, m, {d} AS d FROM k JOIN sz USING (day)), range(4) t(i)),
    hit AS (SELECT a.day, a.key, count(b.p) = count(*) AS admitted FROM ask a LEFT JOIN bt b ON a.day = b.day AND a.p = b.p GROUP BY a.day, a.key)
    SELECT h.day::INT AS day, sum(CASE WHEN admitted THEN 1 ELSE 0 END)::BIGINT AS n_admitted, sum(CASE WHEN admitted AND pv.key IS NULL THEN 1 ELSE 0 END)::BIGINT AS n_new FROM hit h LEFT JOIN pv ON pv.key = h.key AND pv.day = h.day GROUP BY h.day"""


def _lsm_sql() -> str:
    """All runs at once: positions by year and size."""
    d = S.digest_sql("key", 1)
    pos = "((d & 1073741823) + i * ((d >> 30) | 1)) % m"
    return f"""WITH o AS (SELECT o_orderkey AS key, year(o_orderdate) AS y FROM orders), sz AS (SELECT y, greatest(64, 10 * count(*)) AS m FROM o GROUP BY y),
    bt AS (SELECT DISTINCT y, {pos} AS p FROM (SELECT y, m, {d} AS d FROM o JOIN sz USING (y)), range(7) t(i)),
    lk AS (SELECT l_orderkey AS key, count(*) AS c FROM lineitem GROUP BY 1),
    hit AS (SELECT a.y, a.key FROM (SELECT y, key, {pos} AS p FROM (SELECT y, m, key, {d} AS d FROM lk, sz), range(7) t(i)) a JOIN bt b ON a.y = b.y AND a.p = b.p GROUP BY a.y, a.key HAVING count(*) = 7)
    SELECT sz.y::INT AS run_year, sum(c)::BIGINT AS n_lookups, sum(CASE WHEN hit.key IS NOT NULL THEN c ELSE 0 END)::BIGINT AS n_accepted, sum(CASE WHEN o.key IS NOT NULL THEN c ELSE 0 END)::BIGINT AS n_hits
    FROM sz CROSS JOIN lk LEFT JOIN hit ON hit.y = sz.y AND hit.key = lk.key LEFT JOIN o ON o.y = sz.y AND o.key = lk.key GROUP BY sz.y"""


_STAR = [*S.JOIN_CTES]
ORACLE_SQL = {
    "scan_parquet_prune": "SELECT l_orderkey, l_partkey FROM lineitem WHERE l_quantity >= 45 AND l_returnflag = 'R'",
    "filter_store_roundtrip": stack_sql("join", THREE, f"SELECT a.key, a.key IN (SELECT key FROM P) AS is_member, {_ACC} AS accepted, {_PRO} AS layers_probed, {_DEC} AS decided_by FROM A a"),
    "filter_catalog": stack_sql("join", THREE, "SELECT 'three' AS filter_id, 3 AS n_layers, (SELECT count(*) FROM P) AS n_pos, (SELECT m FROM m1) + (SELECT m FROM m2) + (SELECT m FROM m3) AS n_bits UNION ALL SELECT 'flat', 1, (SELECT count(*) FROM P), (SELECT greatest(64, 10 * count(*)) FROM P)"),
    "project_key_digest": f"SELECT o_orderkey, {S.digest_sql('o_custkey', 1)} AS d FROM orders",
    "filter_probe_predicate": stack_sql("join", THREE, f"SELECT o_orderkey FROM orders o WHERE {_LG}"),
    "join_broadcast_members": S.with_sql(S.JOIN_CTES, "SELECT key, count(*) AS n FROM lg JOIN P USING (key) GROUP BY key"),
    "join_sort_merge_members": S.with_sql(S.JOIN_CTES, "SELECT key, count(*) AS n FROM lg JOIN P USING (key) GROUP BY key"),
    "join_pruned_orders": stack_sql("join", THREE, f"SELECT o_orderstatus, count(*) FILTER (o_custkey IN (SELECT key FROM P)) AS n, round(sum(CASE WHEN o_custkey IN (SELECT key FROM P) THEN o_totalprice::DECIMAL(20,2) END)::DOUBLE, 2) AS total, count(*) FILTER ({_LG}) AS n_probe_rows FROM orders o GROUP BY o_orderstatus"),
    "join_pruned_star": S.with_sql(S.JOIN_CTES, "SELECT l_returnflag, count(*) AS n, sum(l_quantity) AS total FROM lineitem JOIN orders ON l_orderkey = o_orderkey WHERE o_custkey IN (SELECT key FROM P) AND l_partkey IN (SELECT p_partkey FROM part WHERE p_size <= 10) GROUP BY l_returnflag"),
    "asof_filter_version": "SELECT event_id, strftime(ts, '%Y%m%d') AS version FROM events WHERE event_type = 'error'",
    "interval_fp_context": "SELECT b.event_id AS error_id, count(*) AS n FROM events b JOIN events e ON e.user_id = b.user_id AND e.ts < b.ts AND e.ts >= b.ts - INTERVAL 10 MINUTE WHERE b.event_type = 'error' GROUP BY b.event_id",
    "agg_distinct_keys": "SELECT o_orderstatus, count(DISTINCT o_custkey) AS n_keys, count(*) AS n, min(o_custkey) AS least, max(o_custkey) AS most, bit_xor(o_custkey) AS mix FROM orders GROUP BY o_orderstatus",
    "report_rollup": _report_sql(f"SELECT o_orderstatus, o_orderpriority, {_RATES} GROUP BY ROLLUP (o_orderstatus, o_orderpriority)"),
    "report_cube": _report_sql(f"SELECT o_orderstatus, o_orderpriority, {_RATES} GROUP BY CUBE (o_orderstatus, o_orderpriority)"),
    "report_grouping_sets": _report_sql(f"SELECT o_orderstatus, o_orderpriority, {_RATES} GROUP BY GROUPING SETS ((o_orderstatus), (o_orderpriority), ())"),
    "report_pivot": _report_sql("SELECT o_orderpriority, " + ", ".join(f"sum(CASE WHEN accepted THEN 1 ELSE 0 END) FILTER (o_orderstatus = '{s}')::BIGINT AS \"{s}\"" for s in "FOP") + " FROM rp GROUP BY o_orderpriority"),
    "window_rank_frequency": S.with_sql(S.JOIN_CTES, "SELECT cnt, count(*) AS n_keys, (dense_rank() OVER (ORDER BY cnt DESC))::INT AS level FROM hist GROUP BY cnt"),
    "window_fpr_delta": _report_sql("SELECT o_orderpriority, n_fp, n_fp - lag(n_fp) OVER (ORDER BY o_orderpriority) AS change FROM (SELECT o_orderpriority, sum(CASE WHEN accepted THEN 1 ELSE 0 END)::BIGINT AS n_fp FROM rp GROUP BY o_orderpriority)"),
    "topk_negatives_per_group": S.with_sql(S.JOIN_CTES, "SELECT * FROM (SELECT o_orderstatus, key, cnt, (row_number() OVER (PARTITION BY o_orderstatus ORDER BY cnt DESC, key))::INT AS rank FROM (SELECT o_orderstatus, o_custkey AS key, count(*) AS cnt FROM orders WHERE o_custkey NOT IN (SELECT key FROM P) GROUP BY ALL)) WHERE rank <= 5"),
    "set_union_logs": "SELECT key, count(*) AS n FROM (SELECT o_custkey AS key FROM orders WHERE o_orderstatus = 'F' UNION ALL SELECT o_custkey FROM orders WHERE o_orderpriority = '1-URGENT') GROUP BY key",
    "set_intersect_keys": S.with_sql(S.JOIN_CTES, "SELECT key FROM lg INTERSECT SELECT key FROM P"),
    "set_except_negatives": S.with_sql(S.JOIN_CTES, "SELECT key FROM A EXCEPT SELECT key FROM P"),
    "url_normalise": f"SELECT page_id, {S.URL_KEY} AS key FROM (SELECT page_id, regexp_replace(regexp_replace(url, '^[A-Za-z][A-Za-z0-9+.-]*://', ''), '[?#].*$', '') AS bare FROM pages)",
    "text_vocabulary": "SELECT key, count(*) AS n FROM (SELECT unnest(regexp_extract_all(lower(text), '[a-z]+')) AS key FROM benchmark) GROUP BY key",
    "log_by_day": "SELECT ts::DATE AS day, count(*) AS n, count(DISTINCT user_id) AS n_users FROM events GROUP BY 1",
    "bit_ops": f"SELECT c_custkey, bit_count(d)::INT AS ones, d >> 30 AS high, d & 1073741823 AS low, xor(d, c_custkey) AS mixed FROM (SELECT c_custkey, {S.digest_sql('c_custkey', 3)} AS d FROM customer)",
    "filter_params_map": stack_sql("join", THREE, " UNION ALL ".join(f"SELECT {i} AS layer, (SELECT m FROM m{i}) AS bits, 4::BIGINT AS hashes, 2 AS n_params" for i in (1, 2, 3))),
    "json_packet_key": "SELECT event_id, user_id * 100 + CAST(json_extract_string(props, '$.k') AS BIGINT) AS key FROM events",
    "sql_function_probe": stack_sql("join", THREE, f"SELECT a.key, {_ACC} AS accepted FROM A a"),
    "udtf_layer_trace": _trace_sql(),
    "layer_trace": _trace_sql(),
    "stream_probe": _packet_stream("SELECT event_id, accepted FROM pe"),
    "stream_tumbling_fpr": _packet_stream("SELECT date_trunc('day', ts)::TIMESTAMP AS start, count(*) AS n, sum(CASE WHEN accepted THEN 1 ELSE 0 END)::BIGINT AS n_accepted FROM pe GROUP BY 1"),
    "stream_sliding_fpr": _packet_stream("SELECT start, count(*) AS n, sum(CASE WHEN accepted THEN 1 ELSE 0 END)::BIGINT AS n_accepted FROM (SELECT date_trunc('day', ts)::TIMESTAMP AS start, accepted FROM pe UNION ALL SELECT date_trunc('day', ts)::TIMESTAMP - INTERVAL 1 DAY, accepted FROM pe) GROUP BY 1"),
    "stream_session_users": """WITH g AS (SELECT user_id, ts, CASE WHEN ts < lag(ts) OVER w + INTERVAL 6 HOUR THEN 0 ELSE 1 END AS new FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)),
        s AS (SELECT user_id, ts, sum(new) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS sid FROM g)
        SELECT user_id, min(ts) AS start, count(*) AS n FROM s GROUP BY user_id, sid HAVING max(ts) + INTERVAL 6 HOUR <= (SELECT date_trunc('milliseconds', max(ts)) FROM events) - INTERVAL 1 DAY""",
    "stream_late_dropped": "SELECT date_trunc('day', ts)::TIMESTAMP AS start, count(*) AS n FROM events WHERE ts >= '2024-01-16' GROUP BY 1 HAVING date_trunc('day', min(ts))::TIMESTAMP + INTERVAL 1 DAY <= (SELECT max(ts) FROM events) - INTERVAL 1 DAY",
    "cache_admission": _admission_sql(),
    "prefix_membership": _prefix_sql(),
    # Texts are cut into overlapping parts first: taking characters from far inside a long text is slow.
    "kmer_language_score": S.with_sql(["d AS (SELECT lang, lower(text) AS t FROM documents WHERE length(text) >= 5)", "c AS (SELECT lang, substr(t, 256 * k + 1, 260) AS part FROM (SELECT lang, t, unnest(range((length(t) - 5) // 256 + 1)) AS k FROM d))",
        "g AS (SELECT lang, key, count(*) AS c FROM (SELECT lang, substr(part, i, 5) AS key FROM (SELECT lang, part, unnest(range(1, least(256, length(part) - 4) + 1)) AS i FROM c)) GROUP BY ALL)",
        *_flat_ctes("SELECT DISTINCT key FROM g WHERE lang = 'fr'", "SELECT DISTINCT key FROM g")], "SELECT lang, sum(c)::BIGINT AS n, sum(CASE WHEN key IN (SELECT key FROM q1) THEN c ELSE 0 END)::BIGINT AS n_accepted FROM g GROUP BY lang"),
    "verify_orders": S.with_sql(_flat_ctes("SELECT o_orderkey AS key FROM orders", "SELECT DISTINCT l_orderkey AS key FROM lineitem"), "SELECT count(*) AS n, sum(CASE WHEN l_orderkey IN (SELECT key FROM q1) THEN 1 ELSE 0 END)::BIGINT AS n_accepted FROM lineitem"),
    "lsm_runs_skipped": _lsm_sql(),
    "bulk_rebuild": S.with_sql([*_insert_ctes(), *S.stack_ctes("P", "F", "A", THREE, [4] * 3, prefix="w")], f"SELECT count(*) AS n, sum(CASE WHEN {S.verdict_sql(3, prefix='w')[0]} THEN 1 ELSE 0 END)::BIGINT AS n_rebuilt, sum(CASE WHEN {_ACC} THEN 1 ELSE 0 END)::BIGINT AS n_inserted, 0::BIGINT AS n_lost FROM A a"),
    "udaf_build": f"SELECT o_orderstatus, 512 AS n_bytes, count(DISTINCT p)::INT AS n_set FROM (SELECT o_orderstatus, ((d & 1073741823) + i * ((d >> 30) | 1)) % 4096 AS p FROM (SELECT o_orderstatus, {S.digest_sql('o_custkey', 1)} AS d FROM orders), range(4) t(i)) GROUP BY o_orderstatus",
    "sketch_distinct_sizing": S.with_sql(S.TEXT_CTES, "SELECT true AS close, count(*) AS exact FROM hist"),
    "scan_formats": S.with_sql([*S.JOIN_CTES, *S.stack_ctes("P", "F", "A", [10], [7])], "SELECT format, count(*) AS n, sum(CASE WHEN key IN (SELECT key FROM q1) THEN 1 ELSE 0 END)::BIGINT AS n_accepted FROM lg, (SELECT unnest(['orc', 'csv', 'json']) AS format) GROUP BY format"),
    "colocated_probe": BASE_SQL["layered_sharded_probe"],
    "engine_bloom_probe": S.with_sql(S.JOIN_CTES, "SELECT count(*) AS n_members, 0::BIGINT AS n_false_neg, true AS rate_ok FROM A WHERE key IN (SELECT key FROM P)"),
}


def _reach_sql() -> str:
    from .metrics import BY_YEAR, MEASURED

    return f"WITH {MEASURED}, {BY_YEAR['reach']} SELECT y, t, l::INT AS l, round(ri, 12) AS reach FROM reach"


ORACLE_SQL["array_reach_vectors"] = _reach_sql()
