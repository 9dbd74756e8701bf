"""Toxicity: a linear classifier over character n-grams scaled by naive Bayes log-count ratios.

Features are the distinct character n-grams (3 to 5 code points of the lower-cased text with white space collapsed and
a space at either end), hashed to ``BUCKETS``. Each is scaled by log((p/|p|)/(q/|q|)) of its smoothed document counts
in toxic and clean rows, then weighted by logistic regression. The fit uses at most ``max_rows`` labelled rows (half of
them toxic at most), chosen by a hash of the key; the prior of all labelled rows is put back in the intercept.

Defined results: null and empty texts have no feature and get the intercept's score; repeated keys are scored row by
row; rows without a label (or a null one) are not learned from; with labels of one class only, or none, the score is the
smoothed share of toxic labels (0 without labels). Whole texts are scored, however long.
"""

from __future__ import annotations

import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import HELD_OUT_FOLD, draw, extended, fold, free_name, others

BUCKETS = 1 << 18
SIZES = (3, 4, 5)
THRESHOLD = 0.3


def ngram_buckets(text: str | None) -> np.ndarray:
    """Hash buckets of the character n-grams, repeated as they occur."""
    t = " ".join((text or "").lower().split())
    if not t:
        return np.zeros(0, np.int64)
    c = np.frombuffer(f" {t} ".encode("utf-32-le", "surrogatepass"), np.uint32)
    out, h = [], c.astype(np.uint64)
    for n in range(2, max(SIZES) + 1):
        if len(c) < n:
            break
        h = h[: len(c) - n + 1] * np.uint64(0x100000001B3) + c[n - 1 :]
        if n in SIZES:
            out.append(((h * np.uint64(0x9E3779B97F4A7C15)) >> np.uint64(46)).astype(np.int64))
    return np.concatenate(out) if out else np.zeros(0, np.int64)


def _distinct(buckets: np.ndarray, seen: np.ndarray) -> np.ndarray:
    seen[buckets] = True
    u = np.flatnonzero(seen)
    seen[u] = False
    return u


def _training_features(batches):
    seen = np.zeros(BUCKETS, bool)
    for b in batches:
        rows = []
        for t in b.column(0).to_pylist():
            seen[:] = False
            seen[ngram_buckets(t)] = True
            rows.append(zlib.compress(np.packbits(seen).tobytes(), 1))
        yield pa.record_batch([pa.array(rows, pa.binary()), b.column(1)], names=["f", "y"])


def fit(docs: DataFrame, labels: DataFrame, key: str = "doc_id", text: str = "text", label: str = "toxic", max_rows: int = 2000, steps: int = 250, l2: float = 1e-4) -> dict:
    """Learns from rows of ``docs`` that ``labels`` marks and whose fold isn't the held-out one. Returns weights and intercept."""
    known = labels.where(F.col(label).isNotNull() & F.col(key).isNotNull() & (fold(F.col(key)) != HELD_OUT_FOLD)).select(F.col(key).alias("_k"), (F.col(label) == 1).alias("_y")).distinct()
    n = {r["_y"]: r["n"] for r in known.groupBy("_y").agg(F.count("*").alias("n")).collect()}
    pos, neg = n.get(True, 0), n.get(False, 0)
    flat = {"w": np.zeros(BUCKETS, np.float32), "b": -50.0 if not pos + neg else float(np.log((pos + 0.5) / (neg + 0.5)))}
    if not pos or not neg:
        return flat
    rate = F.when(F.col("_y"), max_rows / 2 / pos).otherwise(max_rows / 2 / neg)
    chosen = known.where(draw(F.col("_k")) < rate)
    rows = docs.select(F.col(text).alias("t"), F.col(key).alias("_k")).join(F.broadcast(chosen), "_k").select("t", F.col("_y").cast("int").alias("y")).mapInArrow(_training_features, "f binary, y int").collect()
    y = np.array([r["y"] for r in rows], np.float64)
    if not len(y) or y.min() == y.max():
        return flat
    return _train([r["f"] for r in rows], y, np.log(pos / neg) - np.log(y.mean() / (1 - y.mean())), steps, l2)


def _buckets(kept: bytes) -> np.ndarray:
    return np.flatnonzero(np.unpackbits(np.frombuffer(zlib.decompress(kept), np.uint8)))


def _train(x: list[bytes], y: np.ndarray, shift: float, steps: int, l2: float) -> dict:
    """x: the compressed bucket sets, opened one at a time."""
    p, q = np.ones(BUCKETS), np.ones(BUCKETS)
    for kept, toxic in zip(x, y):
        (p if toxic else q)[_buckets(kept)] += 1
    r = np.log((p / p.sum()) / (q / q.sum()))
    r -= np.log((y.sum() / p.sum()) / ((1 - y).sum() / q.sum()))  # so that a gram as common in both has 0
    r[(p + q < 6) | (np.abs(r) < 0.7)] = 0  # too rare or too even to tell
    told = [b[r[b] != 0].astype(np.int32) for b in map(_buckets, x)]
    idx, row = np.concatenate(told), np.repeat(np.arange(len(x), dtype=np.int32), [len(b) for b in told])
    val = r[idx]
    w, b, m, v, mb, vb = np.zeros(BUCKETS), 0.0, np.zeros(BUCKETS), np.zeros(BUCKETS), 0.0, 0.0
    for t in range(1, steps + 1):
        z = np.bincount(row, w[idx] * val, minlength=len(x)) + b
        g = 1 / (1 + np.exp(-np.clip(z, -50, 50))) - y
        gw = np.bincount(idx, g[row] * val, minlength=BUCKETS) / len(x) + l2 * w
        gb = g.mean()
        m, v, mb, vb = 0.9 * m + 0.1 * gw, 0.99 * v + 0.01 * gw * gw, 0.9 * mb + 0.1 * gb, 0.99 * vb + 0.01 * gb * gb
        k1, k2 = 1 - 0.9**t, 1 - 0.99**t
        w -= 0.05 * (m / k1) / (np.sqrt(v / k2) + 1e-6)
        b -= 0.05 * (mb / k1) / (np.sqrt(vb / k2) + 1e-6)
    return {"w": (w * r).astype(np.float32), "b": float(b + shift)}


def score(docs: DataFrame, model: dict, text: str = "text") -> DataFrame:
    """``docs`` with its columns and ``score`` (0 to 1), in place of a column of that name."""
    spark = docs.sparkSession
    shared = spark.sparkContext.broadcast(model)  # BUCKETS floats, whatever the input

    def run(batches):
        w, b0, seen = shared.value["w"], shared.value["b"], np.zeros(BUCKETS, bool)
        for b in batches:
            *own, texts = b.columns
            z = np.array([w[_distinct(ngram_buckets(t), seen)].sum(dtype=np.float64) for t in texts.to_pylist()]) + b0
            s = 1 / (1 + np.exp(-np.clip(z, -50, 50)))
            yield pa.record_batch([*own, pa.array(s, pa.float64())], names=[*b.schema.names[:-1], "score"])

    kept = others(docs, "score")
    schema = extended(docs.select(*kept).schema, "score double")
    return docs.select(*kept, F.col(text).alias(free_name(docs))).mapInArrow(run, schema)


def classify(docs: DataFrame, labels: DataFrame, threshold: float = THRESHOLD, **fit_options) -> DataFrame:
    """``docs`` with ``held_out``, ``score`` and ``predicted``; see the module text."""
    scored = score(docs, fit(docs, labels, **fit_options))
    return scored.withColumns({"held_out": fold(F.col("doc_id")) == HELD_OUT_FOLD, "predicted": (F.col("score") >= threshold).cast("int")})
