"""Toxicity by FTRL-proximal logistic regression over hashed word n-grams and skip-grams.

Features of a text are the distinct hashes of its words, of neighbouring pairs, and of pairs with one or two words
between them. Each coordinate has its own learning rate; the L1 term leaves most weights at exactly
zero, so the model is a short sorted list of keys and weights, bounded by the features of the sample, which is broadcast.
The model is fitted in one task on a sample of at most ``SAMPLE`` labelled rows.
"""

from __future__ import annotations

import math
import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from rankjoin.llm.common import alnum_words, held_out, table
from rankjoin.llm.labels import sample

SAMPLE = 12_000
MODULUS, REMAINDER = 5, 0
BITS = 40
EPOCHS, ALPHA, BETA, L1, L2 = 5, 1.0, 1.0, 3.0, 0.0
MIN_DOCS = 3  # a feature of fewer sample documents gets no weight
MAX_KNOWN = 400_000  # words whose hash a worker remembers


class Hasher:
    """Feature hashes of a text."""

    def __init__(self) -> None:
        self.known: dict[bytes, int] = {}

    def words(self, raw: bytes) -> np.ndarray:
        known = self.known
        words = alnum_words(raw)
        try:
            return np.array([known[w] for w in words], dtype=np.uint64)
        except KeyError:
            if len(known) > MAX_KNOWN:
                known.clear()
            for w in words:
                if w not in known:
                    known[w] = (zlib.crc32(w) << 32 | zlib.adler32(w)) * 0x9E3779B97F4A7C15 % (1 << 64)
            return np.array([known[w] for w in words], dtype=np.uint64)

    def features(self, raw: bytes) -> np.ndarray:
        """Hashes with repeats, below 2 ** BITS."""
        h = self.words(raw)
        parts = [h]
        for gap in (1, 2, 3):
            if len(h) > gap:
                parts.append((h[:-gap] * np.uint64(0xC2B2AE3D27D4EB4F) ^ h[gap:]) * np.uint64(0x165667B19E3779F9 + 2 * gap))
        return np.concatenate(parts) >> np.uint64(64 - BITS)


def fit(texts: list[bytes], labels: list[int]) -> tuple[np.ndarray, np.ndarray, float]:
    """Sorted keys and weights other than zero, and the bias."""
    hasher = Hasher()
    rows = [np.unique(hasher.features(t)) for t in texts]
    if not rows or min(labels) == max(labels):
        p = min(max(labels[0] if labels else 0.5, 1e-3), 1 - 1e-3)
        return np.empty(0, np.uint64), np.empty(0), math.log(p / (1 - p))
    keys, counts = np.unique(np.concatenate(rows), return_counts=True)
    keys = keys[counts >= MIN_DOCS]
    rows = [at[keys[at] == r] for r in rows for at in [np.minimum(np.searchsorted(keys, r), len(keys) - 1)]] if len(keys) else [np.empty(0, np.int64)] * len(rows)
    z, n = np.zeros(len(keys) + 1), np.zeros(len(keys) + 1)
    bias = len(keys)

    def weights(i: np.ndarray) -> np.ndarray:
        zi = z[i]
        w = -(zi - np.sign(zi) * L1) / ((BETA + np.sqrt(n[i])) / ALPHA + L2)
        w[np.abs(zi) <= L1] = 0
        return w

    def bias_weight() -> float:
        return -z[bias] / ((BETA + math.sqrt(n[bias])) / ALPHA)

    order = np.arange(len(rows))
    draw = np.random.default_rng(7)
    for _ in range(EPOCHS):
        draw.shuffle(order)
        for k in order:
            i = rows[k]
            w, b = weights(i), bias_weight()
            g = 1 / (1 + math.exp(-max(-35.0, min(35.0, float(w.sum()) + b)))) - labels[k]
            old = n[i]
            new = old + g * g
            z[i] += g - (np.sqrt(new) - np.sqrt(old)) / ALPHA * w
            n[i] = new
            old_b, n[bias] = n[bias], n[bias] + g * g
            z[bias] += g - (math.sqrt(n[bias]) - math.sqrt(old_b)) / ALPHA * b
    w = weights(np.arange(len(keys)))
    return keys[w != 0], w[w != 0], bias_weight()


class Scorer:
    def __init__(self, keys: np.ndarray, weights: np.ndarray, bias: float):
        self.keys, self.weights, self.bias, self.hasher = keys, weights, bias, Hasher()
        self.sieve = np.zeros(1 << 18, dtype=bool)
        self.sieve[keys & np.uint64((1 << 18) - 1)] = True

    def score(self, raw: bytes) -> float:
        total = self.bias
        if len(self.keys):
            f = self.hasher.features(raw)
            f = np.unique(f[self.sieve[f & np.uint64((1 << 18) - 1)]])
            at = np.searchsorted(self.keys, f)
            at[at == len(self.keys)] = 0
            total += float(self.weights[at[self.keys[at] == f]].sum())
        return 1 / (1 + math.exp(-max(-700.0, min(700.0, total))))


def train(docs: DataFrame, labels: DataFrame, label: str = "toxic", bound: int = SAMPLE) -> tuple[np.ndarray, np.ndarray, float]:
    """Fit on a bounded sample, in one executor task; only the weights come back."""
    rows = sample(docs, labels, label, MODULUS, REMAINDER, bound)

    def run(batches):
        got = sorted((i, t or b"", y) for b in batches for i, t, y in zip(b.column(0).to_pylist(), b.column(1).cast(pa.binary()).to_pylist(), b.column(2).to_pylist(), strict=True))
        keys, weights, bias = fit([t for _, t, _ in got], [y for _, _, y in got])
        yield pa.RecordBatch.from_arrays([pa.array([*keys.astype(np.int64).tolist(), -1], pa.int64()), pa.array([*weights.tolist(), bias], pa.float64())], names=["key", "weight"])

    found = rows.select("doc_id", "text", "label").repartition(1).mapInArrow(run, "key long, weight double").orderBy("key").collect()
    bias = next((r["weight"] for r in found if r["key"] == -1), 0.0)
    rest = [r for r in found if r["key"] >= 0]
    return np.array([r["key"] for r in rest], dtype=np.uint64), np.array([r["weight"] for r in rest], dtype=float), bias


def score(docs: DataFrame, model: tuple[np.ndarray, np.ndarray, float], column: str = "score") -> DataFrame:
    """``docs`` (any columns; needs text) with the score added or replaced. Null and empty texts score the bias."""
    shared = docs.sparkSession.sparkContext.broadcast(model)
    kept = docs.drop(column)
    schema = T.StructType([*kept.schema.fields, T.StructField(column, T.DoubleType())])

    def run(batches, at=kept.columns.index("text"), names=tuple(schema.names)):
        scorer = Scorer(*shared.value)
        for b in batches:
            yield pa.RecordBatch.from_arrays([*b.columns, pa.array([scorer.score(t or b"") for t in b.column(at).cast(pa.binary()).to_pylist()], pa.float64())], names=list(names))

    return kept.mapInArrow(run, schema)


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    scored = score(docs, train(docs, table(spark, sf_dir, "labels")))
    return scored.select("doc_id", held_out(F.col("doc_id"), MODULUS, REMAINDER).alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"))
