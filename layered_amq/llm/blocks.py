"""Exact dedup by deterministic block naming.

A text (A-Z lower-cased) is cut into blocks of a fixed number of bytes. Sorting the distinct
blocks gives each an integer name; then adjacent pairs of names are named, level by level,
until each document is one name. Names are given by rank, never by hash, so two documents
share their number of blocks and their name exactly if their texts are equal.

A batch sends each distinct block once, with the place of its first use; so a block that a
third of all documents share is as many rows as there are batches. The places that use it
stay behind in a written table, and join the names by that first place.

Defined results: null and empty text are equal; of equal texts the largest id stays, and a row
without an id only where no row has one; rows are kept apart by a number of their own, so a
repeated id is a copy like any other (of rows with the largest id, each is marked as kept);
an empty table gives an empty result.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import pyarrow as pa
import zstandard
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import keyed_text, materialise, parts

BLOCK = 4096
_LOWER = bytes(b + 32 if 65 <= b <= 90 else b for b in range(256))


def normalised(text: str) -> bytes:
    return text.encode("utf-8", "surrogatepass").translate(_LOWER)


def _cut(block: int):
    """Rows of two kinds from (doc_id, text).

    Document rows: row, doc_id, blocks, sha256, and `uses`: for each block the first place of
    its content in this batch. Block rows: place, content (compressed, which keeps equality).
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        pack, number = zstandard.ZstdCompressor(level=3, write_content_size=True), TaskContext.get().partitionId() << 33
        place = number
        for part in parts(batches):
            first: dict[bytes, int] = {}
            ids, shas, uses = part.column(0).to_pylist(), [], []
            for text in part.column(1).to_pylist():
                raw = normalised(text)
                shas.append(hashlib.sha256(raw).hexdigest())
                mine = []
                for i in range(0, max(1, len(raw)), block):
                    b = raw[i : i + block]
                    if (at := first.get(b)) is None:
                        at = first[b] = place
                        place += 1
                    mine.append(at)
                uses.append(mine)
            n, m = len(ids), len(first)
            yield pa.RecordBatch.from_arrays([
                pa.array([*range(number, number + n), *[None] * m], pa.int64()), pa.array([*ids, *[None] * m], pa.int64()), pa.array([*shas, *[None] * m], pa.string()), pa.array([*uses, *[None] * m], pa.list_(pa.int64())),
                pa.array([*[None] * n, *first.values()], pa.int64()), pa.array([*[None] * n, *map(pack.compress, first)], pa.binary()),
            ], names=["row", "doc_id", "sha", "uses", "place", "content"])
            number += n

    return run


def _rank(keys: int):
    """Names for rows sorted by their first `keys` columns: the task's number, then a dense rank within it."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        name, last = (TaskContext.get().partitionId() << 40), None
        for batch in batches:
            out = []
            for key in zip(*(batch.column(i).to_pylist() for i in range(keys)), strict=True):
                if key != last:
                    name, last = name + 1, key
                out.append(name)
            yield pa.RecordBatch.from_arrays([batch.column(keys), pa.array(out, pa.int64())], names=["place", "name"])

    return run


def name_by_sorting(df: DataFrame, keys: list[str]) -> DataFrame:
    """(place, name): equal keys get equal names, different keys different ones.

    Rows are dealt by key and sorted, and each run of equal keys gets the next number of its task.
    """
    return df.select(*keys, "place").repartition(*keys).sortWithinPartitions(*keys).mapInArrow(_rank(len(keys)), "place long, name long")


def _lift(names: DataFrame) -> DataFrame:
    """Adjacent pairs of names: (row, at, size, left, right); a last name without a partner has right -1."""
    pairs = names.select("row", "size", (F.col("at") / 2).cast("int").alias("at"), (F.col("at") % 2).alias("side"), "name")
    pairs = pairs.groupBy("row", "at").agg(
        F.max("size").alias("size"),
        F.max(F.when(F.col("side") == 0, F.col("name"))).alias("left"),
        F.coalesce(F.max(F.when(F.col("side") == 1, F.col("name"))), F.lit(-1)).alias("right"),
    )
    return pairs


def name_pairs(pairs: DataFrame) -> DataFrame:
    """(left, right, name) of the distinct pairs: sorted within tasks, numbered in order.

    Equal pairs of one task meet before they travel. The numbers hold once the result is written.
    """
    return pairs.select("left", "right").distinct().sortWithinPartitions("left", "right").withColumn("name", F.monotonically_increasing_id())


def block_identities(df: DataFrame, block: int = BLOCK, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """row, doc_id, sha, size (in blocks) and name; (size, name) is the identity of the text."""
    cut = materialise(keyed_text(df, id_col, text_col).mapInArrow(_cut(block), "row long, doc_id long, sha string, uses array<long>, place long, content binary"), "blocks")
    docs = cut.where("row is not null")
    names = name_by_sorting(cut.where("place is not null"), ["content"])
    used = docs.select("row", F.size("uses").alias("size"), F.posexplode("uses").alias("at", "place"))
    level = materialise(used.join(names, "place").select("row", "size", "at", "name"), "level")
    done = [level.where("size = 1").select("row", "name")]
    level, width = level.where("size > 1"), 1
    most = level.agg(F.max("size")).first()[0] or 1
    while width < most:
        width *= 2
        pairs = _lift(level)
        pairs = materialise(pairs, "pairs")
        named = materialise(name_pairs(pairs), "names")
        level = materialise(pairs.join(named, ["left", "right"]).select("row", "size", "at", "name"), "level")
        done.append(level.where(F.col("size") <= width).select("row", "name"))
        level = level.where(F.col("size") > width)
    finished = done[0]
    for d in done[1:]:
        finished = finished.unionByName(d)
    return docs.select("row", "doc_id", "sha", F.size("uses").alias("size")).join(finished, "row")


def exact_groups(df: DataFrame, block: int = BLOCK, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, keep_id, group_size, kept, text_sha256."""
    rows = materialise(block_identities(df, block, id_col, text_col), "identities")
    groups = rows.groupBy("size", "name").agg(F.max("doc_id").alias("keep_id"), F.count("*").alias("group_size"))
    groups = materialise(groups.withColumnsRenamed({"size": "g_size", "name": "g_name"}), "groups")
    out = rows.join(groups, (F.col("size") == F.col("g_size")) & (F.col("name") == F.col("g_name")))
    return out.select("doc_id", "keep_id", "group_size", F.col("doc_id").eqNullSafe(F.col("keep_id")).alias("kept"), F.col("sha").alias("text_sha256"))
