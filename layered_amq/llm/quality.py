"""Quality classifier: hashed word n-grams, logistic regression, follow-the-regularised-leader.

A text's features are its hashed words and adjacent word pairs, weighted by the logarithm of
one plus their count and scaled to length one. Words are runs of word characters or of punctuation, in
their own case. Training is sequential over a sample of labelled rows of at most `max_rows`
(a fixed share of the labelled rows by a hash of the id, so the same rows at any partitioning)
and runs in one task; scoring is a sparse dot product per row.

Defined results: an empty text scores the bias alone; without labelled rows every score is
.5; labels that are null or disagree for an id count by their largest value; repeated rows
give repeated results; an empty table gives an empty result.
"""

from __future__ import annotations

import re
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..shipping import ship_package
from .common import keyed_text, map_rows, parts, share_of

BITS = 18
MAX_ROWS = 12_000
THRESHOLD = 0.3
WORDS = re.compile(r"\w+|[^\w\s]+")
CACHE = 200_000


class _Hashes(dict):
    def __missing__(self, word: str) -> int:
        h = zlib.crc32(word.encode("utf-8", "surrogatepass"))
        if len(self) >= CACHE:
            self.clear()
        if len(word) <= 64:
            self[word] = h
        return h


_HASHES = _Hashes()


def features(text: str, bits: int = BITS) -> tuple[np.ndarray, np.ndarray]:
    """The distinct feature numbers of a text, ascending, and their counts."""
    get = _HASHES.__getitem__
    h = np.array([get(w) for w in WORDS.findall(text)], dtype=np.uint32)
    pairs = h[:-1] * np.uint32(0x9E3779B1) ^ (h[1:] * np.uint32(0x85EBCA6B) + np.uint32(0x27D4EB2F))
    return np.unique(np.concatenate([h * np.uint32(0xC2B2AE35), pairs]) >> np.uint32(32 - bits), return_counts=True)


def values(counts: np.ndarray) -> np.ndarray:
    x = np.log1p(counts)
    return x / np.sqrt(x @ x) if len(x) else x


class Ftrl:
    """Follow the regularised leader, one row at a time; the last weight is the bias."""

    def __init__(self, size: int, alpha: float = 5.0, beta: float = 1.0, l1: float = 0.001, l2: float = 0.0):
        self.z, self.n = np.zeros(size + 1), np.zeros(size + 1)
        self.alpha, self.beta, self.l1, self.l2 = alpha, beta, l1, l2

    def weights(self, at=slice(None)) -> np.ndarray:
        z, n = self.z[at], self.n[at]
        shrunk = np.sign(z) * self.l1 - z
        return np.where(np.abs(z) <= self.l1, 0.0, shrunk / ((self.beta + np.sqrt(n)) / self.alpha + self.l2))

    def learn(self, at: np.ndarray, counts: np.ndarray, label: int) -> None:
        at, x = np.append(at, len(self.z) - 1), np.append(values(counts), 1.0)
        w = self.weights(at)
        g = (1 / (1 + np.exp(-np.clip(w @ x, -30, 30))) - label) * x
        n = self.n[at]
        self.z[at] += g - (np.sqrt(n + g * g) - np.sqrt(n)) / self.alpha * w
        self.n[at] = n + g * g


def score(w: np.ndarray, at: np.ndarray, counts: np.ndarray) -> float:
    """The chance of label 1: a sparse dot product."""
    return float(1 / (1 + np.exp(-np.clip(w[-1] + w[at] @ values(counts), -30, 30))))


def held_out(id_col: Column) -> Column:
    """One fifth of ids, by a checksum of the id as text."""
    return F.coalesce(F.crc32(id_col.cast("string").cast("binary")) % 5 == 0, F.lit(False))


def training_ids(labels: DataFrame, label_col: str, max_rows: int = MAX_ROWS, id_col: str = "doc_id") -> DataFrame:
    """(doc_id, label) of the rows to learn from: not held out, about max_rows of them at most."""
    rows = labels.select(F.col(id_col).cast("long").alias("doc_id"), F.col(label_col).cast("int").alias("label"))
    rows = rows.where(F.col("doc_id").isNotNull() & F.col("label").isNotNull() & ~held_out(F.col("doc_id")))
    rows = rows.groupBy("doc_id").agg(F.max("label").alias("label"))
    below, numbers = share_of(rows.count(), max_rows)
    return rows.where(F.pmod(F.xxhash64("doc_id"), F.lit(numbers)) < below)


def train(docs: DataFrame, labels: DataFrame, label_col: str = "quality", max_rows: int = MAX_ROWS, epochs: int = 6, bits: int = BITS) -> np.ndarray:
    """Weights (float32, bias last). The sample's size bounds the broadcast and the training task."""
    chosen = training_ids(labels, label_col, max_rows)

    def hashed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in parts(batches):
            found = [np.stack(features(t, bits)).astype("<u4").tobytes() for t in b.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(found, pa.binary()), b.column(2)], names=["doc_id", "at", "label"])

    def fit(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rows = sorted((zlib.crc32(str(i).encode()), i, at, label) for b in batches for i, at, label in zip(*(c.to_pylist() for c in b.columns), strict=True))
        model = Ftrl(1 << bits)
        for _ in range(epochs):
            for _, _, at, label in rows:
                model.learn(*np.frombuffer(at, "<u4").reshape(2, -1), label)
        yield pa.RecordBatch.from_arrays([pa.array([model.weights().astype("<f4").tobytes()], pa.binary())], names=["w"])

    sample = keyed_text(docs).join(F.broadcast(chosen), "doc_id").mapInArrow(hashed, "doc_id long, at binary, label int")
    rows = sample.repartition(1).mapInArrow(fit, "w binary").collect()
    return np.frombuffer(rows[0].w, "<f4") if rows else np.zeros((1 << bits) + 1, "<f4")


def quality_scores(docs: DataFrame, weights: np.ndarray, threshold: float = THRESHOLD, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, held_out, score, predicted."""
    shared, bits = docs.sparkSession.sparkContext.broadcast(weights), int(len(weights) - 1).bit_length() - 1

    def run(ids, texts):
        w = shared.value
        return {"doc_id": ids, "score": [score(w, *features(t, bits)) for t in texts]}

    out = map_rows(docs, run, "doc_id long, score double", id_col, text_col)
    return out.select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "score", (F.col("score") >= threshold).cast("int").alias("predicted"))


def keep_quality(docs: DataFrame, weights: np.ndarray, threshold: float = THRESHOLD, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The rows of `docs`, all columns, whose text scores at least `threshold`."""
    shared, bits = docs.sparkSession.sparkContext.broadcast(weights), int(len(weights) - 1).bit_length() - 1
    at = docs.columns.index(text_col)
    ship_package(docs.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in parts(batches, at):
            keep = [score(shared.value, *features(t or "", bits)) >= threshold for t in b.column(at).to_pylist()]
            yield b.filter(pa.array(keep, pa.bool_()))
        _HASHES.clear()

    return docs.mapInArrow(run, docs.schema)
