"""What a filter did on a query log: rates, work, cost. Frames have accepted, layers_probed, class."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def _count(condition: Column, weight: Column | None = None) -> Column:
    return F.coalesce(F.sum(F.when(condition, weight if weight is not None else F.lit(1))), F.lit(0))


def observed_fpr(df: DataFrame, member: Column, weight: Column | None = None) -> DataFrame:
    """(fpr, n_negative, n_false_pos), by queries or by their weight."""
    n, hit = _count(~member, weight), _count(F.col("accepted") & ~member, weight)
    return df.agg(F.when(n > 0, hit / n).alias("fpr"), n.alias("n_negative"), hit.alias("n_false_pos"))


def fpr_by_class(df: DataFrame, positive: str = "positive") -> DataFrame:
    return df.where(F.col("class") != positive).groupBy("class").agg(F.count("*").alias("n"), F.avg(F.col("accepted").cast("int")).alias("fpr"))


def false_negatives(df: DataFrame, member: Column) -> DataFrame:
    """(n_positive, n_false_neg): the second is always 0."""
    return df.where(member).agg(F.count("*").alias("n_positive"), _count(~F.col("accepted")).alias("n_false_neg"))


def probe_work(df: DataFrame) -> DataFrame:
    return df.groupBy("class").agg(F.count("*").alias("n"), F.avg("layers_probed").alias("avg_layers"))


def hash_work(df: DataFrame, hashes: Sequence[int]) -> DataFrame:
    """Hash evaluations by class: those of every layer that was probed."""
    cost = F.aggregate(F.slice(F.lit(list(hashes)), F.lit(1), F.col("layers_probed")), F.lit(0), lambda a, x: a + x)
    return df.groupBy("class").agg(F.sum(cost.cast("long")).alias("n_hashes"))


def workload_cost(df: DataFrame, hashes: Sequence[int], hash_price: int, access_price: int) -> DataFrame:
    """Total cost: hashes made, and an access for each accepted query."""
    cost = F.aggregate(F.slice(F.lit(list(hashes)), F.lit(1), F.col("layers_probed")), F.lit(0), lambda a, x: a + x)
    return df.agg((F.sum(cost.cast("long")) * hash_price + _count(F.col("accepted")) * access_price).alias("cost"))


def accesses_saved(df: DataFrame) -> DataFrame:
    return df.agg(_count(~F.col("accepted")).alias("n_saved"), F.count("*").alias("n_queries"))
