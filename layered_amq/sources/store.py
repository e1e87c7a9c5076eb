"""Filters as ordinary tables: saved by id and version, loaded again, listed."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.layered import LayeredFilter, from_rows, layer_rows


def save(spark: SparkSession, lf: LayeredFilter, path: str, filter_id: str) -> None:
    """Writes the layers under their id; a second save of an id replaces it and leaves the others."""
    rows = layer_rows(spark, lf, filter_id)
    rows.write.mode("overwrite").option("partitionOverwriteMode", "dynamic").partitionBy("filter_id").parquet(path)


def load(spark: SparkSession, path: str, filter_id: str) -> LayeredFilter:
    return from_rows(spark.read.parquet(path), filter_id)


def catalog(spark: SparkSession, path: str) -> DataFrame:
    """(filter_id, n_layers, n_pos, n_bits)."""
    rows = spark.read.parquet(path)
    return rows.groupBy("filter_id").agg(F.count("*").cast("int").alias("n_layers"), F.max(F.when(F.col("layer") == 1, F.col("n_items"))).alias("n_pos"), F.sum("n_bits").alias("n_bits"))


def bucketed(df: DataFrame, table: str, column: str, buckets: int) -> DataFrame:
    """Saved as a table bucketed by a column, and read from there: joins on it need no exchange."""
    df.write.format("parquet").bucketBy(buckets, column).sortBy(column).mode("overwrite").saveAsTable(table)
    return df.sparkSession.table(table)


FORMATS = ("parquet", "orc", "csv", "json")


def read_table(spark: SparkSession, path: str, kind: str, schema: str) -> DataFrame:
    """A stored table in one of FORMATS; the schema is given, so nothing is read to find it."""
    if kind not in FORMATS:
        raise ValueError(f"format {kind!r} is not one of {FORMATS}")
    return spark.read.schema(schema).format(kind).load(path)


def write_table(df: DataFrame, path: str, kind: str) -> None:
    if kind not in FORMATS:
        raise ValueError(f"format {kind!r} is not one of {FORMATS}")
    df.write.format(kind).save(path)
