"""Language identification by nearest centroid.

A text's vector: counts of its character n-grams (1 to 3 code points, lower-cased words with a space at either end)
with any run of ASCII characters other than letters as one space, hashed to ``DIMS``, damped by log(1 + count), weighted by inverse document frequency, of unit length. Each language has
up to ``clusters`` centroids (spherical k-means). The prediction is the language of the centroid of highest cosine, and
the score that cosine. A text further from every centroid than all but a few training texts are from theirs, and far
below, is marked ``rejected`` (distance-based rejection).

The fit uses at most ``per_lang`` rows of each language, chosen by a hash of the key, none from the held-out fold.
Defined results: null texts and texts without a letter give ``und`` with score 0; without training rows all give ``und``.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import HELD_OUT_FOLD, draw, extended, fold, free_name, others

DIMS = 1 << 13
UNKNOWN = "und"


def counts(text: str) -> np.ndarray:
    c = np.frombuffer(f" {text.lower()} ".encode("utf-32-le", "surrogatepass"), np.uint32)
    gap = (c < 128) & ((c < 97) | (c > 122))
    c = np.where(gap, np.uint32(32), c)[~(gap & np.concatenate(([False], gap[:-1])))]
    h, out = c.astype(np.uint64), []
    for n in (1, 2, 3):
        if len(c) < n:
            break
        if n > 1:
            h = h[: len(c) - n + 1] * np.uint64(0x100000001B3) + c[n - 1 :]
        out.append(((h + np.uint64(n)) * np.uint64(0x9E3779B97F4A7C15)) >> np.uint64(51))
    return np.log1p(np.bincount(np.concatenate(out).astype(np.int64), minlength=DIMS)).astype(np.float32)


def has_letter(text: str | None) -> bool:
    return text is not None and any(map(str.isalpha, text))


def _unit(x: np.ndarray) -> np.ndarray:
    return x / np.maximum(np.linalg.norm(x, axis=-1, keepdims=True), 1e-12)


def _centroids(x: np.ndarray, k: int, rounds: int = 12) -> np.ndarray:
    """Spherical k-means; starts are spread out: each next one is the row least like those before."""
    start = [0]
    best = x @ x[0]
    while len(start) < min(k, len(x)):
        start.append(int(np.argmin(best)))
        best = np.maximum(best, x @ x[start[-1]])
    c = x[start]
    for _ in range(rounds):
        own = np.argmax(x @ c.T, axis=1)
        c = _unit(np.stack([x[own == i].sum(0) if (own == i).any() else c[i] for i in range(len(c))]))
    return c


def fit(docs: DataFrame, key: str = "doc_id", text: str = "text", lang: str = "lang", per_lang: int = 600, clusters: int = 4) -> dict:
    train = docs.where(F.col(lang).isNotNull() & F.col(text).isNotNull() & (fold(F.col(key)) != HELD_OUT_FOLD)).select(F.col(key).alias("k"), F.col(text).alias("t"), F.col(lang).alias("l"))
    n = {r["l"]: r["n"] for r in train.groupBy("l").agg(F.count("*").alias("n")).collect()}  # one row a language
    rate = F.lit(1.0)
    for name, total in n.items():
        rate = F.when(F.col("l") == name, per_lang / total).otherwise(rate)
    rows = [r for r in train.where(draw(F.col("k")) < rate).select("t", "l").collect() if has_letter(r["t"])] if n else []
    if not rows:
        return {"idf": np.ones(DIMS, np.float32), "c": np.zeros((0, DIMS), np.float32), "lang": [], "least": 0.0}
    x = np.stack([counts(r["t"]) for r in rows])
    idf = np.log((1 + len(x)) / (1 + (x > 0).sum(0))).astype(np.float32) + 1
    x = _unit(x * idf)
    y = np.array([r["l"] for r in rows], object)
    cs, names = [], []
    for name in sorted(set(y)):
        c = _centroids(x[y == name], clusters)
        cs.append(c)
        names += [name] * len(c)
    c = np.concatenate(cs).astype(np.float32)
    return {"idf": idf, "c": c, "lang": names, "least": 0.5 * float(np.quantile((x @ c.T).max(1), 0.01))}


def predict(docs: DataFrame, model: dict, text: str = "text") -> DataFrame:
    """``docs`` with ``lang_pred``, ``score`` and ``rejected``, in place of columns of these names."""
    shared = docs.sparkSession.sparkContext.broadcast(model)  # a few centroids a language

    def run(batches):
        m = shared.value
        for b in batches:
            lang, score, far = [], [], []
            *own, texts = b.columns
            for t in texts.to_pylist():
                best, s = UNKNOWN, 0.0
                if len(m["c"]) and has_letter(t):
                    near = m["c"] @ _unit(counts(t) * m["idf"])
                    i = int(np.argmax(near))
                    best, s = m["lang"][i], float(min(max(near[i], 0.0), 1.0))
                lang.append(best)
                score.append(s)
                far.append(s < m["least"] or best == UNKNOWN)
            yield pa.record_batch([*own, pa.array(lang, pa.string()), pa.array(score, pa.float64()), pa.array(far, pa.bool_())], names=[*b.schema.names[:-1], "lang_pred", "score", "rejected"])

    kept = others(docs, "lang_pred", "score", "rejected")
    schema = extended(docs.select(*kept).schema, "lang_pred string, score double, rejected boolean")
    return docs.select(*kept, F.col(text).alias(free_name(docs))).mapInArrow(run, schema)
