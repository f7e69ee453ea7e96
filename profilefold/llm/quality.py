"""Quality classifier: logistic regression over hashed word n-grams, fitted by follow-the-regularised-leader."""

from __future__ import annotations

import re
from collections.abc import Iterator
from zlib import crc32

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import fold, table
from .textops import mix, pieces

#: On UTF-8 bytes: runs of letters, digits and bytes beyond ASCII, or runs of ASCII punctuation.
TOKEN = re.compile(rb"[0-9A-Za-z\x80-\xff]+|[!-/:-@\[-`{-~]+")
PIECE = 1_000_000


def features(texts: list[bytes | None], buckets: int) -> tuple[np.ndarray, np.ndarray]:
    """Buckets of all word unigrams and bigrams of the texts, and the text each belongs to, in text order."""
    words = [TOKEN.findall(t or b"") for t in texts]
    sizes = np.fromiter(map(len, words), np.int64, len(words))
    h = np.fromiter((crc32(w) for doc in words for w in doc), np.uint64, int(sizes.sum()))
    doc = np.repeat(np.arange(len(words)), sizes)
    same = doc[1:] == doc[:-1]
    # A word said twice in a row is one feature, whichever the word.
    pair = np.where(h[:-1] == h[1:], np.uint64(1), mix(h[:-1] * np.uint64(0x9E3779B1) + h[1:]))[same]
    ids = np.concatenate([mix(h), pair]) & np.uint64(buckets - 1)
    owner = np.concatenate([doc, doc[1:][same]])
    order = np.argsort(owner, kind="stable")
    return ids[order].astype(np.int64), owner[order]


def _vectors(texts: list[bytes | None], buckets: int, scale: float) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    ids, owner = features(texts, buckets)
    ends = np.searchsorted(owner, np.arange(len(texts) + 1))
    for a, b in zip(ends[:-1], ends[1:]):
        at, n = np.unique(ids[a:b], return_counts=True)
        yield at, scale * n / max(b - a, 1)


def follow_leader(rows: list[tuple[np.ndarray, np.ndarray, int]], buckets: int, epochs: int, alpha: float, beta: float, l1: float, l2: float) -> np.ndarray:
    """FTRL-proximal, one coordinate-wise step for each example; the last weight is the bias."""
    z, n = np.zeros(buckets + 1), np.zeros(buckets + 1)

    def weight(at: np.ndarray) -> np.ndarray:
        zz = z[at]
        return np.where(np.abs(zz) <= l1, 0.0, -(zz - np.sign(zz) * l1) / ((beta + np.sqrt(n[at])) / alpha + l2))

    for _ in range(epochs):
        for at, x, y in rows:
            at, x = np.append(at, buckets), np.append(x, 1.0)
            w = weight(at)
            g = (1 / (1 + np.exp(-np.clip(w @ x, -35, 35))) - y) * x
            sigma = (np.sqrt(n[at] + g * g) - np.sqrt(n[at])) / alpha
            z[at] += g - sigma * w
            n[at] += g * g
    return weight(np.arange(buckets + 1))


def train(docs: DataFrame, labels: DataFrame, buckets: int = 1 << 17, max_rows: int = 6000, shards: int = 4, epochs: int = 3, scale: float = 10.0, alpha: float = 0.3, beta: float = 1.0, l1: float = 0.02, l2: float = 0.02) -> np.ndarray:
    """Weights (buckets and bias) from a hash sample of about ``max_rows`` labelled rows outside the held-out fold.

    Each of ``shards`` tasks follows the leader over its share in hash order; weights are averaged. The sampled
    labels are at most a few times max_rows and so can be broadcast; texts of other rows never move.
    """
    known = labels.filter(F.col("quality").isNotNull() & F.col("doc_id").isNotNull() & (fold("doc_id") != 1)).groupBy("doc_id").agg((F.avg("quality") >= 0.5).cast("int").alias("y"))
    rank = F.pmod(F.xxhash64("doc_id", F.lit(29)), F.lit(1_000_000))
    total = labels.count()
    known = known.filter(rank < int(1e6 * min(1.0, max_rows / max(total * 2 / 3, 1)))) if total else known
    rows = docs.select("doc_id", F.col("text").cast("binary").alias("text")).join(F.broadcast(known), "doc_id")

    def vectors(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            keys, ys = batch.column("doc_id").to_pylist(), batch.column("y").to_pylist()
            for at, texts in pieces(batch.column("text"), PIECE):
                found = list(_vectors(texts, buckets, scale))
                yield pa.RecordBatch.from_pydict({"doc_id": pa.array(keys[at : at + len(texts)], pa.int64()), "y": pa.array(ys[at : at + len(texts)], pa.int32()), "at": pa.array([v[0].astype(np.int32) for v in found], pa.list_(pa.int32())), "x": pa.array([v[1].astype(np.float32) for v in found], pa.list_(pa.float32()))})

    def fit(shard: pd.DataFrame) -> pd.DataFrame:
        shard = shard.sort_values(["rank", "doc_id"])
        w = follow_leader([(a, x.astype(float), y) for a, x, y in zip(shard["at"], shard["x"], shard["y"])], buckets, epochs, alpha, beta, l1, l2)
        at = np.flatnonzero(w)
        return pd.DataFrame({"bucket": at, "w": w[at]})

    sample = rows.mapInArrow(vectors, "doc_id bigint, y int, at array<int>, x array<float>")
    fitted = (
        sample.withColumn("rank", F.xxhash64("doc_id", F.lit(31))).withColumn("shard", F.pmod("rank", F.lit(shards)))
        .groupBy("shard").applyInPandas(fit, "bucket bigint, w double")
        .groupBy("bucket").agg(F.sum("w").alias("w")).toPandas()
    )
    weights = np.zeros(buckets + 1, np.float32)
    weights[fitted["bucket"].to_numpy(np.int64)] = fitted["w"].to_numpy() / shards
    return weights


def score(docs: DataFrame, weights: np.ndarray, scale: float = 10.0) -> DataFrame:
    """doc_id, held_out, score, predicted for every row; null and empty texts score by the bias alone."""
    shared = docs.sparkSession.sparkContext.broadcast(weights)
    buckets = len(weights) - 1

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        w = shared.value
        for batch in batches:
            out = []
            for _, texts in pieces(batch.column("text"), PIECE):
                ids, owner = features(texts, buckets)
                dot = np.bincount(owner, w[ids], len(texts)) * scale / np.maximum(np.bincount(owner, minlength=len(texts)), 1)
                out.append(1 / (1 + np.exp(-np.clip(dot + w[-1], -35, 35))))
            s = np.concatenate(out) if out else np.zeros(0)
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), batch.column("held_out"), pa.array(s, pa.float64()), pa.array((s >= 0.5).astype(np.int32))], ["doc_id", "held_out", "score", "predicted"])

    rows = docs.select("doc_id", F.col("text").cast("binary").alias("text"), (fold("doc_id") == 1).alias("held_out"))
    return rows.mapInArrow(run, "doc_id bigint, held_out boolean, score double, predicted int")


def op2_quality_classifier(spark: SparkSession, sf_dir: str) -> DataFrame:
    """score() of documents. Null and empty texts score by the bias alone; without usable labels every score is 0.5. Null ids are never held out."""
    docs = table(spark, sf_dir, "documents")
    return score(docs, train(docs, table(spark, sf_dir, "labels")))
