"""What is known of past queries: negative logs, histograms, unseen mass, shares of the most asked.

A log is a frame with a key column and, optionally, a weight. All measures are aggregates with
partial sums; running sums go over range partitions, so no task sees the whole order.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..functions.hashing import digest


def negative_log(queries: DataFrame, positives: DataFrame, key: str, positive_key: str | None = None) -> DataFrame:
    """Queries for absent keys. Null keys can't be members and are left out."""
    members = positives.select(F.col(positive_key or key).alias(key)).where(F.col(key).isNotNull()).distinct()
    return queries.where(F.col(key).isNotNull()).join(members, key, "left_anti")


def histogram(log: DataFrame, key: str) -> DataFrame:
    """(key, cnt)."""
    return log.groupBy(key).agg(F.count("*").alias("cnt"))


def unseen_mass(hist: DataFrame) -> DataFrame:
    """One row (q, unseen): the share of queries whose key no other query has.

    Leaving out a query leaves its key unseen exactly if it is a singleton, so no subsets are looped over.
    """
    q = F.coalesce(F.sum("cnt"), F.lit(0))
    once = F.coalesce(F.sum(F.when(F.col("cnt") == 1, 1).otherwise(0)), F.lit(0))
    return hist.agg(q.alias("q"), F.when(q > 0, once / q).otherwise(F.lit(1.0)).alias("unseen"))


def smooth(hist: DataFrame) -> DataFrame:
    """Adds freq: (1 - unseen) * cnt / q."""
    return hist.crossJoin(F.broadcast(unseen_mass(hist))).withColumn("freq", (1 - F.col("unseen")) * F.col("cnt") / F.col("q")).drop("q", "unseen")


def rank_frequency(hist: DataFrame) -> DataFrame:
    """(cnt, n_keys): the shape of a workload without its values; at most about sqrt(2q) rows."""
    return hist.groupBy("cnt").agg(F.count("*").alias("n_keys"))


def running(df: DataFrame, order: list[Column], value: Column, out: str, rank: str | None = None, dealt: str | None = None) -> DataFrame:
    """Running sum of a whole or double `value` (and rank from 1) in a total order, over range partitions.

    Each partition needs only the sums of those before it: one row for each partition. Partitions are kept
    in their order, so every use of the result adds along them and sorts nothing again. `dealt` names a column
    by whose order the rows may lie in partitions already, as ranked_by_digest leaves them: if so, they aren't shuffled.
    """
    valued = df.withColumn("_value", value)
    whole = valued.schema["_value"].dataType.simpleString() != "double"
    valued = valued.withColumn("_value", F.col("_value").cast("long" if whole else "double"))
    kept = lambda rows: rows.sortWithinPartitions(*order).withColumn("_part", F.spark_partition_id()).persist()
    ends = [F.min(dealt).alias("a"), F.max(dealt).alias("z")] if dealt else []
    held = kept(valued if dealt else valued.repartitionByRange(*order))
    sums = {r._part: r for r in held.groupBy("_part").agg(F.sum("_value").alias("s"), F.count("*").alias("n"), *ends).collect()}
    if dealt and any(sums[a].z >= sums[b].a for a, b in zip(sorted(sums), sorted(sums)[1:])):  # noqa: B905
        held.unpersist()
        return running(df, order, value, out, rank)
    before, total, count = {}, 0 if whole else 0.0, 0
    for part in sorted(sums):
        before[part] = (total, count)
        total, count = total + (sums[part].s or 0), count + sums[part].n
    added = T.StructType([*df.schema.fields, T.StructField(out, T.LongType() if whole else T.DoubleType()), *([T.StructField(rank, T.LongType())] if rank else [])])

    def along(batches):
        at = {}
        for batch in batches:
            if not batch.num_rows:
                continue
            part = batch.column("_part")[0].as_py()
            (base, first), (inside, n) = before[part], at.get(part, (0, 0))
            values = batch.column("_value").to_numpy(zero_copy_only=False).copy()
            values[0] += inside
            summed = np.cumsum(values)
            at[part] = (summed[-1], n + len(summed))
            columns = [*[batch.column(c) for c in names], pa.array(summed + base)]
            if ranked:
                columns.append(pa.array(np.arange(first + n + 1, first + n + 1 + len(summed), dtype=np.int64)))
            yield pa.RecordBatch.from_arrays(columns, fields)

    names, ranked = df.columns, rank is not None
    fields = added.names
    return held.mapInArrow(along, added)


def psi_curve(hist: DataFrame, key: str) -> DataFrame:
    """(rank, key, cnt, psi): share of negative queries that the most asked keys draw; ties by key."""
    total = hist.agg(F.sum("cnt").alias("q"))
    ordered = running(hist, [F.desc("cnt"), F.asc(key)], F.col("cnt"), "_sum", "rank")
    return ordered.crossJoin(F.broadcast(total)).select("rank", key, "cnt", (F.col("_sum") / F.col("q")).alias("psi"))


#: Keys up to which a bounded heap for each task finds the most asked ones.
HEAP_KEYS = 200_000


def top_negatives(hist: DataFrame, key: str, m: int) -> DataFrame:
    """The m most asked keys, ties by key: by a heap for each task, or for many keys without any order of all."""
    if m > HEAP_KEYS:
        return top_negatives_at_scale(hist, key, m)
    return hist.orderBy(F.desc("cnt"), F.asc(key)).limit(m).select(key)


def top_negatives_at_scale(hist: DataFrame, key: str, m: int) -> DataFrame:
    """As top_negatives, without an order over all keys: the cut-off count comes from the shape.

    Only keys of the cut-off count are ordered, over range partitions, to break ties.
    """
    taken, cut = 0, None
    for row in rank_frequency(hist).orderBy(F.desc("cnt")).collect():
        if taken + row.n_keys > m:
            cut = row.cnt
            break
        taken += row.n_keys
    if cut is None:
        return hist.select(key)
    ties = running(hist.where(F.col("cnt") == cut), [F.asc(key)], F.lit(1).cast("long"), "_at").where(F.col("_at") <= m - taken)
    return hist.where(F.col("cnt") > cut).select(key).unionByName(ties.select(key))


def from_popularity(df: DataFrame, key: str, weight: Column) -> DataFrame:
    """(key, weight) with weights that sum to 1, from any published popularity."""
    rows = df.groupBy(key).agg(F.sum(weight).cast("double").alias("w"))
    return rows.crossJoin(F.broadcast(rows.agg(F.sum("w").alias("_all")))).select(key, (F.col("w") / F.col("_all")).alias("weight"))


def from_sample(log: DataFrame, key: str, percent: int) -> DataFrame:
    """A sample by system choice: queries of a share of keys, the same at any partitioning."""
    return log.where(F.pmod(digest(F.col(key), 101), F.lit(100)) < percent)


def censored(curve: DataFrame, share: float) -> DataFrame:
    """The most popular part of what is known: ranks up to a share of all; curve has `rank`."""
    n = curve.count()
    return curve.where(F.col("rank") <= F.lit(int(n * share)))


def approximate_top(log: DataFrame, key: str, k: int, tracked: int = 10_000) -> DataFrame:
    """Heavy keys from one pass with a sketch, with exact counts from a second."""
    found = log.agg(F.expr(f"approx_top_k({key}, {k}, {tracked})").alias("t")).select(F.explode("t").alias("t")).select(F.col("t.item").alias(key))
    return log.join(F.broadcast(found), key).groupBy(key).agg(F.count("*").alias("cnt"))


def zipf_weights(ranked: DataFrame, eta: float) -> DataFrame:
    """Adds weight: rank^-eta over its sum; `ranked` has rank from 1."""
    raw = ranked.withColumn("_w", F.pow(F.col("rank").cast("double"), F.lit(-eta)))
    return raw.crossJoin(F.broadcast(raw.agg(F.sum("_w").alias("_all")))).withColumn("weight", F.col("_w") / F.col("_all")).drop("_w", "_all")


def ranked_by_digest(keys: DataFrame, key: str, family: str = "portable") -> DataFrame:
    """(rank, key): distinct keys in the order of their digest, ties by key; null keys are left out.

    Digests are uniform, so a range of them is a partition and no sample is drawn; equal keys meet in it, where
    they are neighbours once sorted. What is kept is a key and its place in its partition.
    """
    parts = int(keys.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    rows = keys.select(key).where(F.col(key).isNotNull()).withColumn("_d", digest(F.col(key), 0, family))
    # The upper 30 bits scaled to the number of partitions.
    dealt = rows.repartitionById(parts, F.shiftright(F.shiftright("_d", 30) * parts, 30).cast("int")).sortWithinPartitions("_d", key).select(key, F.spark_partition_id().alias("_part"))

    def placed(batches):
        last, n = None, 0
        for batch in batches:
            values = batch.column(0)
            if not len(values):
                continue
            new = pc.not_equal(values, pa.concat_arrays([values[:1] if last is None else last, values[:-1]]))
            if last is None:
                new = pa.concat_arrays([pa.array([True]), new[1:]])
            last, got = values[-1:], batch.filter(new)
            yield pa.RecordBatch.from_arrays([*got.columns, pa.array(np.arange(n, n + got.num_rows, dtype=np.int64))], names)
            n += got.num_rows

    names = [key, "_part", "_place"]
    held = dealt.mapInArrow(placed, T.StructType([*dealt.schema.fields, T.StructField("_place", T.LongType())])).persist()
    before, total = [0] * parts, 0
    for part, n in sorted((r._part, r.n) for r in held.groupBy("_part").agg(F.count("*").alias("n")).collect()):
        before[part], total = total, total + n
    first = F.element_at(F.split(F.lit(",".join(map(str, before))), ",").cast("array<bigint>"), F.col("_part") + 1)
    return held.select((first + F.col("_place") + 1).alias("rank"), key)


#: Draws that one row stands for before they are dealt: a popular rank is cut into so many at a time.
DRAW_BLOCK = 4096


def _taken(weighted: DataFrame, n: int) -> DataFrame:
    """Adds _from and _to, the queries of n that a rank takes, for ranks that take any.

    Query i takes the rank whose interval of summed weight has (i + .5) / n. A rank's queries follow each
    other, so their first and last come from the interval's edges, and no query is compared with ranks
    that it doesn't take. Edges are rounded to 12 digits.
    """
    summed = running(weighted, [F.asc("rank")], F.col("weight"), "_hi", dealt="rank")
    edges = summed.withColumn("_lo", F.round(F.col("_hi") - F.col("weight"), 12)).withColumn("_hi", F.round("_hi", 12))
    last = weighted.agg(F.max("rank").alias("_last"))
    edges = edges.crossJoin(F.broadcast(last)).withColumn("_hi", F.when(F.col("rank") == F.col("_last"), F.lit(1.0)).otherwise(F.col("_hi"))).drop("_last")

    def beyond(edge: Column) -> Column:
        """The first query past an edge: the quotient's neighbours are tried, as it is rounded."""
        near = F.floor(edge * n - 0.5).cast("long")
        past = lambda i: (i + 0.5) / n > edge
        return F.greatest(F.lit(0).cast("long"), F.when(past(near - 1), near - 1).when(past(near), near).when(past(near + 1), near + 1).otherwise(near + 2))

    return edges.select(*weighted.columns, beyond(F.col("_lo")).alias("_from"), F.least(beyond(F.col("_hi")), F.lit(n).cast("long")).alias("_to")).where("_from < _to")


def zipf_counts(weighted: DataFrame, n: int) -> DataFrame:
    """(rank, key..., cnt): how many of n queries take each rank, for ranks that any takes; the queries themselves aren't made."""
    return _taken(weighted, n).select(*weighted.columns, (F.col("_to") - F.col("_from")).alias("cnt"))


def zipf_draws(weighted: DataFrame, n: int) -> DataFrame:
    """(seq, rank, key...): n queries, each with the rank that it takes. They are dealt in blocks, as few ranks draw most queries."""
    found = _taken(weighted, n)
    block = F.explode(F.sequence(F.expr(f"_from DIV {DRAW_BLOCK}"), F.expr(f"(_to - 1) DIV {DRAW_BLOCK}"))).alias("_block")
    dealt = found.select("*", block).repartition("_block")
    seq = F.explode(F.sequence(F.greatest("_from", F.col("_block") * DRAW_BLOCK), F.least(F.col("_to"), (F.col("_block") + 1) * DRAW_BLOCK) - 1))
    return dealt.select(seq.alias("seq"), *weighted.columns)


def expected_capture(shape: DataFrame, q: Column, unseen: Column, n_obs: Column) -> tuple[Column, Column]:
    """Aggregates over (cnt, n_keys): the share and the number of keys met in n_obs queries."""
    f = (1 - unseen) * F.col("cnt") / q
    met = 1 - F.pow(1 - f, n_obs)
    return F.sum(F.col("n_keys") * f * met), F.sum(F.col("n_keys") * met) + F.max(unseen * n_obs)
