"""The corpus pipeline: quality, lines, near copies, secrets, packing, each stage on what is left.

Each stage is (name, function of (spark, docs, sf_dir)); run() writes each result as Parquet
to the shared folder and reads it again for the next stage.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from layered_amq.llm.common import documents, materialise


def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drops the documents that the quality classifier rejects; it learns from the labelled rows among `docs`.

    A null text is judged as an empty one, repeated rows alike; without labelled rows every score is .5 and all stay;
    an empty table gives an empty one.
    """
    from layered_amq.llm.quality import keep_quality, train

    return keep_quality(docs, train(docs, spark.read.parquet(f"{sf_dir}/labels.parquet")))


def lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Removes repeated lines; a document that loses all its lines goes, any other stays with what is left.

    A null or empty text is one empty line, which stays, and comes out empty. Repeated rows are one document, and each
    gets its result. A null id sorts first. An empty table gives an empty one.
    """
    from layered_amq.llm.lines import dedup_lines

    names = tuple(_fresh(n, docs.columns) for n in ("lines", "exact", "near"))
    out = dedup_lines(docs, counts=names)
    n_lines, gone = F.col(names[0]), F.col(names[1]) + F.col(names[2])
    left = out.where(gone < n_lines)
    if "n_chars" in docs.columns:
        left = left.withColumn("n_chars", F.when(gone > 0, F.length("text").cast(docs.schema["n_chars"].dataType)).otherwise(F.col("n_chars")))
    return left.select(*[F.col(f"`{c}`") for c in docs.columns])


def _fresh(name: str, taken: list[str]) -> str:
    """A column name that isn't taken."""
    while name in taken:
        name = f"_{name}"
    return name


def near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keeps one document, that of the least id, of each group of near copies.

    Documents without words are each a group of its own, so they stay; repeated rows of a kept id all stay; a null id
    counts as the least. An empty table gives an empty one.
    """
    from layered_amq.llm.jaccard import keep_one

    return keep_one(docs)


def secrets(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Replaces secrets in the texts by a mark; every document stays.

    A null text comes out empty; repeated rows are treated alike; an empty table gives an empty one.
    """
    from layered_amq.llm.secrets import default_sample, redact_column, train

    return redact_column(docs, train(default_sample(docs)))


def packing(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of the texts in sequences of at most 2048 tokens.

    A null or empty text is its end mark alone; repeated rows are each packed; an empty table has no pieces.
    """
    from layered_amq import _tokenizer_assets

    from layered_amq.llm.packing import pack_documents

    return pack_documents(docs, _tokenizer_assets.path("byte_bpe_50k.json"))


STAGES = [("quality", quality), ("lines", lines), ("near_copies", near_copies), ("secrets", secrets), ("packing", packing)]

#: SQL can't express the trained models, the edit join or the tokenizer; tests compare with brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = documents(spark, sf_dir)
    for name, stage in STAGES:
        docs = materialise(stage(spark, docs, sf_dir), f"pipeline-{name}")
    return docs
