"""Document quality by a factorisation machine over hashed words, structure statistics and metadata.

A text's features are its words (square-root counts, scaled to unit length), statistics of its structure, and its length
as metadata. A score is w0 + w.x + the sum over factors of ((v.x)^2 - (v^2).(x^2)) / 2, which takes time linear in
the features. The model is fitted in one task by Adagrad on at most ``SAMPLE`` labelled rows; its size is fixed by
``BUCKETS`` and ``FACTORS``, so it is broadcast.
"""

from __future__ import annotations

import io
import math
import zlib
from collections import Counter

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from rankjoin.llm.common import held_out, space_words, table
from rankjoin.llm.labels import sample

SAMPLE = 10_000
MODULUS, REMAINDER = 3, 1
BUCKETS, FACTORS = 1 << 15, 8
EPOCHS, STEPS, BATCH, RATE, DECAY = 8, 600, 128, 0.05, 1e-4  # at least so many steps, so small samples get more epochs

_CLASS = np.zeros(256, dtype=np.int64)  # 0 other, 1 lower, 2 upper, 3 digit, 4 blank, 5 newline, 6 sentence mark, 7 comma and the like, 8 odd symbol, 9 beyond ASCII
_CLASS[128:] = 9
_CLASS[97:123], _CLASS[65:91], _CLASS[48:58] = 1, 2, 3
_CLASS[[32, 9]], _CLASS[[10, 13]] = 4, 5
_CLASS[[46, 33, 63]], _CLASS[[44, 59, 58, 39, 34, 40, 41, 45]] = 6, 7
_CLASS[[35, 36, 37, 38, 42, 43, 47, 60, 61, 62, 64, 91, 92, 93, 94, 95, 96, 123, 124, 125, 126]] = 8
STATS = 20


def features(raw: bytes) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Word buckets, their values, and STATS statistics."""
    words = space_words(raw)
    stats = np.zeros(STATS)
    stats[0] = math.log1p(len(raw)) / 10
    if not words:
        return np.empty(0, np.int64), np.empty(0), stats
    counts = Counter(words)
    n, distinct = len(words), len(counts)
    kinds = np.bincount(_CLASS[np.frombuffer(raw, np.uint8)], minlength=10) / len(raw)
    stats[1:11] = np.minimum(kinds * (1, 8, 12, 4, 20, 20, 12, 8, 2, 2)[0:10], 3)
    top = counts.most_common(1)[0][1]
    lines = [x for x in raw.split(b"\n") if x.strip()]
    stats[11] = distinct / n
    stats[12] = top / n
    stats[13] = sum(a == b for a, b in zip(words, words[1:], strict=False)) / n
    stats[14] = math.log1p(len(raw) / n) / 3
    stats[15] = math.log1p(n / max(1, len(lines))) / 6
    stats[16] = len(set(lines)) / max(1, len(lines))
    stats[17] = sum(len(w) == 1 for w in words) / n
    stats[18] = max(map(len, words)) / 100 if max(map(len, words)) < 300 else 3
    stats[19] = math.log1p(n) / 8
    keys = np.fromiter((zlib.crc32(w) for w in counts), dtype=np.int64, count=distinct) % BUCKETS
    values = np.sqrt(np.fromiter(counts.values(), dtype=float, count=distinct))
    return keys, values / math.sqrt(n), stats


class Machine:
    """w0, w and v over BUCKETS word buckets followed by STATS statistics."""

    def __init__(self, w0: float, w: np.ndarray, v: np.ndarray):
        self.w0, self.w, self.v = w0, w, v

    def raw_score(self, keys: np.ndarray, values: np.ndarray, stats: np.ndarray) -> float:
        i = np.concatenate((keys, np.arange(BUCKETS, BUCKETS + STATS)))
        x = np.concatenate((values, stats))
        vx = self.v[i] * x[:, None]
        s = vx.sum(0)
        return float(self.w0 + self.w[i] @ x + 0.5 * (s @ s - (vx * vx).sum()))

    def score(self, raw: bytes) -> float:
        return 1 / (1 + math.exp(-max(-700.0, min(700.0, self.raw_score(*features(raw))))))

    def dump(self) -> bytes:
        out = io.BytesIO()
        np.savez(out, w0=self.w0, w=self.w.astype(np.float32), v=self.v.astype(np.float32))
        return out.getvalue()

    @classmethod
    def load(cls, blob: bytes) -> Machine:
        with np.load(io.BytesIO(blob)) as x:
            return cls(float(x["w0"]), x["w"].astype(float), x["v"].astype(float))


def fit(texts: list[bytes], labels: list[int]) -> Machine:
    size = BUCKETS + STATS
    draw = np.random.default_rng(11)
    w0, w, v = 0.0, np.zeros(size), draw.normal(0, 0.02, (size, FACTORS))
    if not texts or min(labels) == max(labels):
        p = min(max(labels[0] if labels else 0.5, 1e-3), 1 - 1e-3)
        return Machine(math.log(p / (1 - p)), w, np.zeros_like(v))
    fixed = np.arange(BUCKETS, size)
    rows = [(np.concatenate((k, fixed)), np.concatenate((x, s))) for k, x, s in map(features, texts)]
    y = np.array(labels, dtype=float)
    g0, gw, gv = 1e-6, np.full(size, 1e-6), np.full((size, FACTORS), 1e-6)
    order = np.arange(len(rows))
    for _ in range(max(EPOCHS, -(-STEPS * BATCH // len(rows)))):
        draw.shuffle(order)
        for lo in range(0, len(order), BATCH):
            part = order[lo : lo + BATCH]
            i = np.concatenate([rows[k][0] for k in part])
            x = np.concatenate([rows[k][1] for k in part])
            starts = np.concatenate(([0], np.cumsum([len(rows[k][0]) for k in part])[:-1]))
            of = np.repeat(np.arange(len(part)), np.diff(np.append(starts, len(i))))
            vx = v[i] * x[:, None]
            s = np.add.reduceat(vx, starts)
            total = w0 + np.add.reduceat(w[i] * x, starts) + 0.5 * ((s * s).sum(1) - np.add.reduceat((vx * vx).sum(1), starts))
            g = (1 / (1 + np.exp(-np.clip(total, -35, 35))) - y[part]) / len(part)
            cells, at = np.unique(i, return_inverse=True)
            dw = np.bincount(at, g[of] * x) + DECAY * w[cells]
            each = (g[of] * x)[:, None] * (s[of] - vx)
            dv = np.stack([np.bincount(at, each[:, f]) for f in range(FACTORS)], axis=1) + DECAY * v[cells]
            gw[cells] += dw * dw
            w[cells] -= RATE * dw / np.sqrt(gw[cells])
            gv[cells] += dv * dv
            v[cells] -= RATE / 2 * dv / np.sqrt(gv[cells])
            d0 = float(g.sum())
            g0 += d0 * d0
            w0 -= RATE * d0 / math.sqrt(g0)
    return Machine(w0, w, v)


def train(docs: DataFrame, labels: DataFrame, label: str = "quality", bound: int = SAMPLE) -> bytes:
    """Fit on a bounded sample, in one executor task; the model of fixed size comes back."""
    rows = sample(docs, labels, label, MODULUS, REMAINDER, bound)

    def run(batches):
        got = sorted((i, t or b"", y) for b in batches for i, t, y in zip(b.column(0).to_pylist(), b.column(1).cast(pa.binary()).to_pylist(), b.column(2).to_pylist(), strict=True))
        yield pa.RecordBatch.from_arrays([pa.array([fit([t for _, t, _ in got], [y for _, _, y in got]).dump()], pa.binary())], names=["model"])

    found = rows.select("doc_id", "text", "label").repartition(1).mapInArrow(run, "model binary").first()
    return bytes(found["model"]) if found else fit([], []).dump()


def score(docs: DataFrame, model: bytes, column: str = "score") -> DataFrame:
    """``docs`` (any columns; needs text) with the score added or replaced. Null and empty texts are scored by their length alone."""
    shared = docs.sparkSession.sparkContext.broadcast(model)
    kept = docs.drop(column)
    schema = T.StructType([*kept.schema.fields, T.StructField(column, T.DoubleType())])

    def run(batches, at=kept.columns.index("text"), names=tuple(schema.names)):
        machine = Machine.load(shared.value)
        for b in batches:
            yield pa.RecordBatch.from_arrays([*b.columns, pa.array([machine.score(t or b"") for t in b.column(at).cast(pa.binary()).to_pylist()], pa.float64())], names=list(names))

    return kept.mapInArrow(run, schema)


def keep_good(docs: DataFrame, labels: DataFrame, limit: float = 0.5) -> DataFrame:
    """Documents whose score reaches ``limit``, with their own columns."""
    name = next(c for c in ("score", "_score", "_quality_score") if c not in docs.columns)
    return score(docs, train(docs, labels), name).filter(F.col(name) >= limit).select(*docs.columns)


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    scored = score(docs, train(docs, table(spark, sf_dir, "labels")))
    return scored.select("doc_id", held_out(F.col("doc_id"), MODULUS, REMAINDER).alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"))
