"""Shared plumbing of the corpus operators.

Every operator reads named id and text columns only, so extra columns (whatever their
names) are ignored, and a null text is the empty text.
"""

from __future__ import annotations

import contextlib
import ctypes
import uuid
from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..shipping import ship_package


def documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The `documents` table under a scale-factor folder."""
    return spark.read.parquet(f"{sf_dir}/documents.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder that the driver and all executors see: what the session names in `spark.checkpoint.dir`.

    Unset, a session on one machine uses a folder under its warehouse; on a cluster it is an error, as a folder
    of our choice might be each machine's own.
    """
    base = spark.conf.get("spark.checkpoint.dir", None)
    if not base:
        if not spark.sparkContext.master.startswith("local["):
            raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        base = spark.conf.get("spark.sql.warehouse.dir") + "/llm-work"
    return base.rstrip("/")


_WRITTEN: list[str] = []


def materialise(df: DataFrame, name: str) -> DataFrame:
    """Write `df` once to the shared folder and read it back.

    This cuts the lineage: what follows reads files that survive lost executors, and values
    that depend on task numbers (names, unit ids) are fixed from here on.
    """
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/llm-{name}-{uuid.uuid4().hex}"
    df.write.option("compression", "zstd").parquet(path)
    _WRITTEN.append(path)
    return spark.read.schema(df.schema).parquet(path)


def clean(spark: SparkSession) -> int:
    """Delete the intermediate tables that this driver has written; frames that read them are done with. Returns their number."""
    for path in _WRITTEN:
        at = spark._jvm.org.apache.hadoop.fs.Path(path)
        at.getFileSystem(spark._jsc.hadoopConfiguration()).delete(at, True)
    n = len(_WRITTEN)
    _WRITTEN.clear()
    return n


def share_of(rows: int, wanted: int) -> tuple[int, int]:
    """(threshold, range) so that about `wanted` of so many rows have a number below the threshold, if numbers are even in the range.

    The range is 2^62, so a share is never cut to nothing, however many rows there are.
    """
    return min(1 << 62, (1 << 62) * wanted // max(1, rows)), 1 << 62


def keyed_text(df: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Columns (doc_id long, text string), null text as empty."""
    ship_package(df.sparkSession)
    return df.select(
        F.col(id_col).cast("long").alias("doc_id"),
        F.coalesce(F.col(text_col).cast("string"), F.lit("")).alias("text"),
    )


def map_rows(df: DataFrame, fn: Callable[[list, list], dict], schema: str, id_col="doc_id", text_col="text") -> DataFrame:
    """Apply fn(ids, texts) -> dict of columns to each Arrow batch of (doc_id, text)."""
    spark_schema = df.sparkSession.createDataFrame([], schema).schema
    from pyspark.sql.pandas.types import to_arrow_schema

    arrow = to_arrow_schema(spark_schema)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in parts(batches):
            out = fn(part.column(0).to_pylist(), part.column(1).to_pylist())
            yield pa.RecordBatch.from_arrays([pa.array(out[f.name], f.type) for f in arrow], schema=arrow)

    return keyed_text(df, id_col, text_col).mapInArrow(run, spark_schema)


def parts(batches: Iterator[pa.RecordBatch], column: int = 1, limit: int = 4 << 20) -> Iterator[pa.RecordBatch]:
    """Slices of all batches. Freed memory goes back after each, as workers live on between tasks."""
    for batch in batches:
        for part in slices(batch, column, limit):
            yield part
            del part
            tidy()


def tidy() -> None:
    """Give freed memory of this process back to the system."""
    pa.default_memory_pool().release_unused()
    with contextlib.suppress(AttributeError, OSError):
        ctypes.CDLL(None).malloc_trim(0)


def slices(batch: pa.RecordBatch, column: int = 1, limit: int = 8 << 20) -> Iterator[pa.RecordBatch]:
    """Cut a batch by rows so that each slice has about `limit` bytes of text, or one row."""
    n = batch.num_rows
    if n == 0:
        return
    if batch.nbytes <= limit:
        yield batch
        return
    import pyarrow.compute as pc

    sizes = pc.binary_length(pc.fill_null(batch.column(column), "") if pa.types.is_string(batch.schema.types[column]) else batch.column(column)).to_pylist()
    start, held = 0, 0
    for i, size in enumerate(sizes):
        if held and held + (size or 0) > limit:
            yield batch.slice(start, i - start)
            start, held = i, 0
        held += size or 0
    yield batch.slice(start)
