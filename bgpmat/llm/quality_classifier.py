"""Quality by nearest-neighbour voting in a latent-semantic space.

Texts become hashed counts of byte trigrams, damped by log and weighted by inverse document frequency over the labelled
sample; a truncated singular value decomposition of the sample gives the latent directions. The labelled vectors are
broadcast (their number is a parameter), each document's cosines with all of them are computed exactly, block by
block, and its nearest neighbours vote with their similarity; classes of the sample are balanced in the vote.

Bound of the sample: ``SAMPLE_DOCS`` labelled documents, half of each label where there are enough, by hash of the id.
Defined results: null and empty texts have no trigrams: they get the share of label 1 in the sample, as do texts
without any positive similarity; no labels at all gives 0.5; ties among neighbours are resolved by their order in the
sample; repeated rows are judged alike, and learned from once (smallest label, smallest text of an id); an empty table gives none; only id and text are read for a score.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import byte_view, documents, keyed_text, text_slices

BUCKETS = 4096
DIMENSIONS = 48
SAMPLE_DOCS = 1600
NEIGHBOURS = 15
BLOCK = 512


def trigram_counts(data: np.ndarray, off: np.ndarray) -> np.ndarray:
    n = len(off) - 1
    out = np.zeros((n, BUCKETS), np.float32)
    if len(data) >= 3:
        h = data[:-2].astype(np.uint32) * np.uint32(0x9E3779B1) + data[1:-1].astype(np.uint32) * np.uint32(0x85EBCA6B) + data[2:].astype(np.uint32) * np.uint32(0xC2B2AE35)
        h = ((h ^ (h >> np.uint32(15))) * np.uint32(0x2C1B3C6D)) >> np.uint32(20)
        doc = np.repeat(np.arange(n), np.diff(off))
        inside = doc[2:] == doc[:-2]
        key = doc[2:][inside] * BUCKETS + h[inside]
        out = np.bincount(key, minlength=n * BUCKETS).reshape(n, BUCKETS).astype(np.float32)
    return np.log1p(out, out=out)


def nearest(cosine: np.ndarray, k: int) -> np.ndarray:
    """Columns of the k largest of each row; of equal ones at the edge the first come in."""
    near = np.argpartition(-cosine, k - 1, axis=1)[:, :k]
    edge = np.take_along_axis(cosine, near, axis=1).min(1)
    tied = np.flatnonzero((cosine >= edge[:, None]).sum(1) > k)
    near[tied] = np.argsort(-cosine[tied], axis=1, kind="stable")[:, :k]
    return near


class LatentNeighbours:
    """Projection, labelled unit vectors and labels; picklable, its size set by the parameters alone."""

    def __init__(self, texts: list[str], labels: list[int], dimensions: int = DIMENSIONS, neighbours: int = NEIGHBOURS):
        self.neighbours = neighbours
        self.labels = np.array(labels, np.float32)
        self.prior = float(self.labels.mean()) if labels else 0.5
        if not labels:
            return
        x = trigram_counts(*byte_view(pa.array(texts, pa.string())))
        self.idf = np.log((1 + len(x)) / (1 + (x > 0).sum(0))).astype(np.float32) + 1
        x = self._unit(x * self.idf)
        # right singular vectors by the smaller Gram matrix
        value, left = np.linalg.eigh((x @ x.T).astype(np.float64))
        use = np.argsort(-value)[: min(dimensions, int((value > 1e-6).sum()))]
        self.project = (x.T @ (left[:, use] / np.sqrt(value[use]))).astype(np.float32)
        self.vectors = self._unit(x @ self.project)
        share = np.where(self.labels > 0.5, self.prior, 1 - self.prior)
        self.weights = (0.5 / np.maximum(share, 1e-9)).astype(np.float32)

    @staticmethod
    def _unit(x: np.ndarray) -> np.ndarray:
        return x / np.maximum(np.linalg.norm(x, axis=1, keepdims=True), 1e-12)

    def scores(self, data: np.ndarray, off: np.ndarray) -> np.ndarray:
        n = len(off) - 1
        out = np.full(n, self.prior)
        if not len(self.labels):
            return out
        k = min(self.neighbours, len(self.labels))
        for lo in range(0, n, BLOCK):
            at = off[lo : lo + BLOCK + 1]
            x = self._unit((trigram_counts(data[at[0] : at[-1]], at - at[0]) * self.idf) @ self.project)
            cosine = x @ self.vectors.T
            near = nearest(cosine, k)
            vote = np.maximum(np.take_along_axis(cosine, near, axis=1), 0) * self.weights[near]
            total = vote.sum(1)
            yes = (vote * self.labels[near]).sum(1)
            out[lo : lo + BLOCK] = np.where(total > 1e-9, yes / np.maximum(total, 1e-9), self.prior)
        return np.clip(out, 0.0, 1.0)


def share_of(id_col: str = "doc_id") -> Column:
    return F.crc32(F.col(id_col).cast("string").cast("binary")) % 3


def train(docs: DataFrame, labels: DataFrame, label_col: str = "quality", text_col: str = "text", id_col: str = "doc_id", sample: int = SAMPLE_DOCS) -> LatentNeighbours:
    """Learns from at most ``sample`` labelled documents."""
    lab = labels.where(F.col(label_col).isin(0, 1)).select(F.col(id_col).cast("long").alias("doc_id"), F.col(label_col).cast("int").alias("label"))
    lab = lab.groupBy("doc_id").agg(F.min("label").alias("label"))
    chosen = None
    for value in (0, 1):
        part = lab.where(F.col("label") == value).orderBy(F.xxhash64(F.col("doc_id").cast("string")), "doc_id").limit(sample // 2)
        chosen = part if chosen is None else chosen.unionByName(part)
    rows = keyed_text(docs, id_col, text_col).join(F.broadcast(chosen), "doc_id").groupBy("doc_id", "label").agg(F.min("text").alias("text")).orderBy("doc_id").collect()
    return LatentNeighbours([r["text"] for r in rows], [r["label"] for r in rows])


def score(docs: DataFrame, model: LatentNeighbours, text_col: str = "text", id_col: str = "doc_id") -> DataFrame:
    """doc_id, score, predicted."""
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches):
        for b in batches:
            for piece in text_slices(b):
                s = shared.value.scores(*byte_view(piece.column("text")))
                yield pa.RecordBatch.from_arrays([piece.column(0), pa.array(s, pa.float64()), pa.array((s >= 0.5).astype(np.int32))], names=["doc_id", "score", "predicted"])

    return keyed_text(docs, id_col, text_col).mapInArrow(run, "doc_id long, score double, predicted int")


def op5_quality_classifier(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs, labels = documents(spark, sf_dir), spark.read.parquet(f"{sf_dir}/labels.parquet")
    model = train(docs, labels.where(share_of() != 1))
    return score(docs, model).select("doc_id", (share_of() == 1).alias("held_out"), "score", "predicted")
