"""Quality classifier: supervised subword embeddings.

A document is the average of the learned vectors of its hashed words and character n-grams; a
softmax over two outputs gives the score.  Vectors and outputs are trained by numpy stochastic
gradient descent on a bounded sample of labelled rows (``sample_docs`` ids, those of smallest id
hash, half of it at most for each class, as long as their rows and texts stay within twice as many rows and ``sample_bytes``).  The network is linear up to the softmax, so for
scoring each bucket's vector is folded into one number, and every whole text is scored.

Defined results: a null or empty text scores the trained bias; several labels of one document are
all used; without labels of both classes every score is 0.5; repeated rows stay; an empty table
gives an empty result.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from . import subwords
from .common import low_hashes


@dataclass(frozen=True)
class Settings:
    buckets: int = 1 << 17
    dims: int = 8
    epochs: int = 5
    rate: float = 1.0
    sample_docs: int = 4000
    sample_bytes: int = 64 << 20  # of the sample's texts; their features are at most eight times as many bytes
    seed: int = 11


def forward(vectors: np.ndarray, outputs: np.ndarray, bias: np.ndarray, y: int, ids: np.ndarray, counts: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(share of each bucket, averaged vector, softmax less the true class) of one document."""
    share = (counts / max(1, counts.sum())).astype(vectors.dtype)
    hidden = share @ vectors[ids] if len(ids) else np.zeros(vectors.shape[1], dtype=vectors.dtype)
    z = outputs @ hidden + bias
    p = np.exp(z - z.max())
    error = (p / p.sum()).astype(vectors.dtype)
    error[y] -= 1
    return share, hidden, error


def gradients(outputs: np.ndarray, share: np.ndarray, hidden: np.ndarray, error: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Of the log loss: by the document's vectors, and by the outputs."""
    return share[:, None] * (outputs.T @ error)[None, :], np.outer(error, hidden)


def fit_network(samples: list[tuple[int, np.ndarray, np.ndarray]], s: Settings) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(vector of each bucket, outputs, bias) after ``epochs`` passes over the samples."""
    rng = np.random.default_rng(s.seed)
    vectors = rng.uniform(-1 / s.dims, 1 / s.dims, (s.buckets, s.dims)).astype(np.float32)
    outputs, bias = np.zeros((2, s.dims), dtype=np.float32), np.zeros(2, dtype=np.float32)
    steps, step = s.epochs * len(samples), 0
    # scale of the summed squared gradients (adaptive steps: rare and frequent n-grams both move)
    seen, seen_out = np.full(s.buckets, 1e-8, dtype=np.float32), 1e-8
    for _ in range(s.epochs):
        for i in rng.permutation(len(samples)):
            y, ids, counts = samples[i]
            rate = s.rate * (1 - step / steps)
            step += 1
            share, hidden, error = forward(vectors, outputs, bias, y, ids, counts)
            g, grad = gradients(outputs, share, hidden, error)
            seen_out += float((grad**2).sum() + (error**2).sum())
            outputs -= rate * grad / np.sqrt(seen_out / (step + 1) + 1e-8)
            bias -= 0.1 * rate * error
            if len(ids):
                seen[ids] += (g**2).sum(axis=1)
                vectors[ids] -= (rate / np.sqrt(seen[ids]))[:, None] * g
    return vectors, outputs, bias


def train(samples: list[tuple[int, np.ndarray, np.ndarray]], s: Settings) -> tuple[np.ndarray, float]:
    """(value of each bucket, bias): the trained network, folded for two classes."""
    if len({y for y, _, _ in samples}) < 2:
        return np.zeros(s.buckets, dtype=np.float32), 0.0
    vectors, outputs, bias = fit_network(samples, s)
    return vectors @ (outputs[1] - outputs[0]), float(bias[1] - bias[0])


def training_rows(docs: DataFrame, labels: DataFrame, label_col: str, may_train: Column, s: Settings, id_col: str, text_col: str) -> list[tuple[int, np.ndarray, np.ndarray]]:
    """Hashed features of the bounded sample; texts stay on the executors."""
    known = labels.where(F.col(label_col).isin(0, 1) & F.coalesce(may_train, F.lit(False))).select(F.col(id_col).alias("i"), F.col(label_col).cast("int").alias("y")).distinct()
    best = Window.partitionBy("y").orderBy("h", "i")
    counts = {r["y"]: r["count"] for r in known.groupBy("y").count().collect()}
    known = low_hashes(known.withColumn("h", F.xxhash64("i")), "y", counts, s.sample_docs // 2).withColumn("r", F.row_number().over(best)).where(F.col("r") <= s.sample_docs // 2).select("i", "y")
    given = docs.select(F.col(id_col).alias("i"), F.col(text_col).cast("string").alias("text"))
    sizes = given.join(F.broadcast(known.select("i").distinct()), "i").groupBy("i").agg(F.count("*").alias("n"), F.sum(F.coalesce(F.octet_length("text"), F.lit(0))).alias("b"))
    chosen, rows_left, bytes_left = [], 2 * s.sample_docs, s.sample_bytes
    for r in sizes.orderBy(F.xxhash64("i"), "i").collect():  # at most ``sample_docs`` rows
        if r["n"] <= rows_left and r["b"] <= bytes_left:
            chosen.append((r["i"],))
            rows_left, bytes_left = rows_left - r["n"], bytes_left - r["b"]
    if not chosen:
        return []
    few = docs.sparkSession.createDataFrame(chosen, known.select("i").schema)
    texts = given.join(F.broadcast(known.join(F.broadcast(few), "i")), "i").select("i", "y", "text")
    buckets = s.buckets

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for lo, hi, part in subwords.chunks(batch.column(2).to_pylist()):
                found = subwords.counted(part, buckets)
                cols = [batch.column(k).slice(lo, hi - lo) for k in (0, 1)]
                cols += [pa.array([f[k].tobytes() for f in found], pa.binary()) for k in (0, 1)]
                yield pa.RecordBatch.from_arrays(cols, names=["i", "y", "ids", "counts"])

    rows = texts.mapInArrow(run, "i long, y int, ids binary, counts binary").collect()
    rows.sort(key=lambda r: (r["i"], r["y"], bytes(r["ids"])))
    return [(r["y"], np.frombuffer(r["ids"], np.int32), np.frombuffer(r["counts"], np.int32)) for r in rows]


def score(docs: DataFrame, values: np.ndarray, bias: float, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, score) of every whole text."""
    table = values.astype(np.float32)[None, :]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for lo, hi, part in subwords.chunks(batch.column(1).to_pylist()):
                total, number = subwords.sums(part, table)
                p = 1 / (1 + np.exp(-np.clip(total[:, 0] / np.maximum(number, 1) + bias, -40, 40)))
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(lo, hi - lo), pa.array(p)], names=["doc_id", "score"])

    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text")).mapInArrow(run, "doc_id long, score double")


def classify(docs: DataFrame, labels: DataFrame, may_train: Column, label_col: str = "quality", settings: Settings | None = None, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, score, predicted) of every row of ``docs``."""
    s = settings or Settings()
    values, bias = train(training_rows(docs, labels, label_col, may_train, s, id_col, text_col), s)
    return score(docs, values, bias, id_col, text_col).withColumn("predicted", (F.col("score") >= 0.5).cast("int"))
