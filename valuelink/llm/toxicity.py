"""Toxicity by FTRL-proximal logistic regression over hashed word n-grams and skip-grams.

Features of a text are the distinct hashes of its words, word pairs and pairs with one word between. Training is
sequential by nature: it takes a bounded sample of labelled rows (``max_train``, those with the smallest hash
of doc_id), hashed on the executors and learned in one task. L1 leaves few weights; they are sent to
every executor as one array of ``2 ** BITS`` floats, whatever the input's size.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import documents, hold, map_batches, sampled, trim

BITS = 20
EDGES = b".,;:!?\"'()[]"
_words: dict[bytes, int] = {}


def features(text: str) -> np.ndarray:
    """Hashed n-grams and skip-grams, repeats included."""
    words = text.encode().lower().split()
    hold(_words)
    if len(_words) > 300_000:
        _words.clear()
    for w in set(words).difference(_words):
        _words[w] = xxhash.xxh3_64_intdigest(w.strip(EDGES))
    h = np.fromiter(map(_words.__getitem__, words), np.uint64, len(words))
    pair, skip = np.uint64(0x9E3779B97F4A7C15), np.uint64(0xC2B2AE3D27D4EB4F)
    every = np.concatenate([h, h[:-1] * pair + h[1:], h[:-2] * skip + (h[2:] ^ skip)])
    every *= np.uint64(0xD6E8FEB86659FD93)
    return ((every ^ (every >> np.uint64(29))) * pair >> np.uint64(64 - BITS)).astype(np.int32)


def ftrl(rows: list[tuple[np.ndarray, int]], epochs: int, alpha: float, beta: float, l1: float, l2: float) -> np.ndarray:
    """Weights learned with per-coordinate rates; the last is the bias, which L1 spares."""
    size = (1 << BITS) + 1
    z, n = np.zeros(size), np.zeros(size)

    def weights(i: np.ndarray) -> np.ndarray:
        zi = z[i]
        shrink = np.where(i == size - 1, 0.0, l1)
        return np.where(np.abs(zi) <= shrink, 0.0, -(zi - np.sign(zi) * shrink) / ((beta + np.sqrt(n[i])) / alpha + l2))

    order = np.random.default_rng(1)
    for _ in range(epochs):
        for r in order.permutation(len(rows)):
            i, y = rows[r]
            w = weights(i)
            g = 1 / (1 + np.exp(-np.clip(w.sum(), -35, 35))) - y
            z[i] += g - (np.sqrt(n[i] + g * g) - np.sqrt(n[i])) / alpha * w
            n[i] += g * g
    return weights(np.arange(size))


def train(docs: DataFrame, labels: DataFrame, label_col: str = "toxic", folds: int = 5, max_train: int = 12_000, epochs: int = 6, alpha: float = 1.0, beta: float = 1.0, l1: float = 10.0, l2: float = 1.0) -> dict[int, float]:
    """Weights by feature, learned from labelled rows whose crc32(doc_id) mod ``folds`` is not 0.

    Null labels and ids are passed over; of several labels of one doc_id the largest holds. Without any
    usable label the model is empty and every score 0.5.
    """
    picked = labels.where(F.col(label_col).isNotNull() & F.col("doc_id").isNotNull() & (F.crc32(F.col("doc_id").cast("string").cast("binary")) % folds != 0)).groupBy(F.col("doc_id").cast("long").alias("l_id")).agg(F.max(label_col).cast("int").alias("y"))
    picked = sampled(picked.withColumn("h", F.xxhash64("l_id")), "h", max_train).drop("h")
    d = documents(docs)
    known = d.join(F.broadcast(picked), d["doc_id"] == picked["l_id"]).select("doc_id", "text", "y")

    def hashed(batch):
        return [batch.column("doc_id"), batch.column("y"), [np.unique(features(t)).tobytes() for t in batch.column("text").to_pylist()]]

    rows = map_batches(known, hashed, "doc_id long, y int, f binary").repartition(1).sortWithinPartitions("doc_id", "f")

    def learn(batches):
        seen = [(np.append(np.frombuffer(f, np.int32), 1 << BITS), y) for b in batches for y, f in zip(b.column(1).to_pylist(), b.column(2).to_pylist(), strict=True)]
        w = ftrl(seen, epochs, alpha, beta, l1, l2) if seen else np.zeros(1)
        at = np.flatnonzero(w)
        del seen
        trim()
        yield pa.RecordBatch.from_arrays([pa.array(at, pa.int64()), pa.array(w[at])], names=["i", "w"])

    return {r.i: r.w for r in rows.mapInArrow(learn, "i long, w double").collect()}


def score(docs: DataFrame, model: dict[int, float], rest: bool = False) -> DataFrame:
    """(doc_id, text, score) for every row, empty and null texts too; with ``rest`` the other columns come along."""
    w = np.zeros((1 << BITS) + 1)
    for i, x in model.items():
        w[i] = x
    sent = docs.sparkSession.sparkContext.broadcast(w)
    d = documents(docs, rest=rest)
    also = f", rest {d.schema['rest'].dataType.simpleString()}" if rest else ""

    def rows(batch):
        w, out = sent.value, []
        for t in batch.column("text").to_pylist():
            f = features(t)
            out.append(w[-1] + w[np.unique(f[w[f] != 0])].sum())
        return [batch.column("doc_id"), batch.column("text"), 1 / (1 + np.exp(-np.clip(np.array(out), -35, 35))), *batch.columns[2:]]

    return map_batches(d, rows, "doc_id long, text string, score double" + also)
