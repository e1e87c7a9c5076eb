"""Baselines with a score: model filter, guarded model filter, score-banded and weighted Bloom filters.

A score is any integer or double column: a fitted classifier's probability, or a fixed linear
score. What the model lets pass or not decides, together with a small Bloom filter over the
positives that the model would lose.
"""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.hashing import digest
from .bloom import LEAST_BITS, Bloom, bit_rows, build_bloom, contains_each, probe_bloom, with_words


@dataclass(frozen=True)
class ModelFilter:
    """Accepts scores of at least `threshold`, and what the backup filter accepts."""

    threshold: float
    backup: Bloom
    guard: Bloom | None = None
    model_bits: int = 0

    @property
    def n_bits(self) -> int:
        return self.backup.n_bits + self.model_bits + (self.guard.n_bits if self.guard else 0)


def build_model_filter(positives: DataFrame, key: str, score: str, threshold: float, backup_bits: int, hashes: int, family: str = "fast", guard_bits: int = 0, model_bits: int = 0) -> ModelFilter:
    """positives has key and score. guard_bits for each positive puts a flat filter in front."""
    missed = positives.where(F.col(score) < threshold)
    n = missed.count()
    backup = build_bloom(missed, key, Bloom(max(LEAST_BITS, backup_bits * n), hashes, 2, family), n)
    guard = None
    if guard_bits:
        total = positives.count()
        guard = build_bloom(positives, key, Bloom(max(LEAST_BITS, guard_bits * total), hashes, 1, family), total)
    return ModelFilter(threshold, backup, guard, model_bits)


def probe_model(df: DataFrame, key: str, score: str, f: ModelFilter, out: str = "accepted") -> DataFrame:
    """Accepted by the guard, if there is one, and by the score or else the backup."""
    rows = probe_bloom(df, key, f.backup, "_back")
    passed = (F.col(score) >= f.threshold) | F.col("_back")
    if f.guard is not None:
        rows = probe_bloom(rows, key, f.guard, "_front")
        passed = F.col("_front") & passed
    return rows.withColumn(out, F.coalesce(passed, F.lit(False))).drop("_back", "_front")


@dataclass(frozen=True)
class BandedBloom:
    """One bit array; a key of band b sets and tests hashes[b] positions."""

    n_bits: int
    hashes: tuple[int, ...]
    seed: int
    family: str
    words: tuple[int, ...] = ()


def build_banded(positives: DataFrame, key: str, band: str, n_bits: int, hashes: Sequence[int], seed: int = 1, family: str = "fast") -> BandedBloom:
    words = [0] * -(-n_bits // 64)
    for b, k in enumerate(hashes):
        for row in bit_rows(positives.where(F.col(band) == b), key, Bloom(n_bits, k, seed, family)).collect():
            words[row.word] |= row.bits
    return BandedBloom(n_bits, tuple(hashes), seed, family, tuple(words))


def probe_banded(df: DataFrame, key: str, band: str, f: BandedBloom, out: str = "accepted") -> DataFrame:
    rows, words = with_words(df.withColumn("_g", digest(F.col(key), f.seed, f.family)), Bloom(f.n_bits, 1, f.seed, f.family, 0, f.words), "_words")
    test = F.lit(False)
    for b, k in enumerate(f.hashes):
        test = F.when(F.col(band) == b, contains_each(F.col("_g"), Bloom(f.n_bits, k, f.seed, f.family), words)).otherwise(test)
    return rows.withColumn(out, test).drop("_words", "_g")


def choose_threshold(scored: DataFrame, score: str, member: str, candidates: Sequence[float], budget_bits: float, bits_per_miss: float) -> float:
    """The candidate with the fewest accepted negatives whose backup fits the budget; one pass over the scores."""
    rows = scored.agg(*[e for t in candidates for e in (F.sum(F.when(F.col(member) & (F.col(score) < t), 1).otherwise(0)), F.sum(F.when(~F.col(member) & (F.col(score) >= t), 1).otherwise(0)))]).first()
    fits = [(rows[2 * i + 1], t) for i, t in enumerate(candidates) if (rows[2 * i] or 0) * bits_per_miss <= budget_bits]
    return min(fits)[1] if fits else candidates[0]


def url_score(key: Column) -> Column:
    """A fixed linear score of a URL key: spam token in the host 3, m. or blog. host 1, path ending in digits 1."""
    host = F.regexp_extract(key, "^[^/]*", 0)
    return F.when(host.rlike("casino|pills|bets|adult"), 3).otherwise(0) + F.when(host.rlike(r"^(m|blog)\."), 1).otherwise(0) + F.when(key.rlike(r"[0-9]$"), 1).otherwise(0)


def fit_text_model(labelled: DataFrame, text: str, label: str, buckets: int = 4096):
    """Character 1- to 3-grams, hashed, and a logistic regression: stands in for a character-level net."""
    from pyspark.ml import Pipeline
    from pyspark.ml.classification import LogisticRegression
    from pyspark.ml.feature import HashingTF, SQLTransformer

    grams = SQLTransformer(statement=f"SELECT *, transform(flatten(transform(sequence(1, 3), n -> transform(sequence(1, greatest(1, length({text}) - n + 1)), i -> concat(n, ':', substring({text}, i, n))))), g -> g) AS grams FROM __THIS__")
    return Pipeline(stages=[grams, HashingTF(inputCol="grams", outputCol="features", numFeatures=buckets), LogisticRegression(featuresCol="features", labelCol=label, maxIter=20, regParam=0.001)]).fit(labelled)


def fit_int_model(labelled: DataFrame, key: str, label: str, bits: int = 16):
    """Low bits of an integer key and a small feed-forward net."""
    from pyspark.ml import Pipeline
    from pyspark.ml.classification import MultilayerPerceptronClassifier
    from pyspark.ml.feature import SQLTransformer, VectorAssembler

    cols = ", ".join(f"CAST(shiftright({key}, {i}) & 1 AS DOUBLE) AS b{i}" for i in range(bits))
    stages = [SQLTransformer(statement=f"SELECT *, {cols} FROM __THIS__"), VectorAssembler(inputCols=[f"b{i}" for i in range(bits)], outputCol="features"), MultilayerPerceptronClassifier(layers=[bits, 8, 2], labelCol=label, maxIter=30, seed=7)]
    return Pipeline(stages=stages).fit(labelled)


def probability(df: DataFrame) -> Column:
    from pyspark.ml.functions import vector_to_array

    return vector_to_array("probability")[1]
