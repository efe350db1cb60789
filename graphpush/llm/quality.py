"""Quality by nearest-neighbour voting in a latent-semantic space.

A document's terms are hashed trigrams of its character classes and hashed
trigrams of its lower-cased bytes. A bounded sample of labelled documents gives
inverse document frequencies and, by a truncated singular value decomposition,
a projection; the projected labelled vectors are broadcast. Every document is
compared with all of them by exact cosine, in blocks, and its nearest ones vote
with their similarity.

Defined results: a null or empty text has no terms and gets the share of label 1
in the sample; so do all texts when there is no labelled row or only one label; ties in similarity are
cut by position in the sample; whole texts are read; repeated rows give equal rows; a row
without doc_id is not held out and not learned from.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import bounded_sample, fold, map_texts, table

#: Labelled rows of the sample, latent dimensions, neighbours that vote, hashed terms of each kind.
SAMPLE, RANK, NEIGHBOURS, TERMS = 4000, 48, 25, 2048
#: Most characters of a labelled text of the sample; bytes of text that are read at once.
MOST_CHARS, PIECE = 100_000, 1_000_000

_CLASS = np.arange(256, dtype=np.uint32)
_CLASS[ord("a") : ord("z") + 1] = ord("a")
_CLASS[128:] = ord("a")
_CLASS[ord("A") : ord("Z") + 1] = ord("A")
_CLASS[ord("0") : ord("9") + 1] = ord("0")
_CLASS[[9, 11, 12, 13]] = 32


def _hashed(a: np.ndarray) -> np.ndarray:
    h = (a[:-2] * np.uint32(0x9E3779B1)) ^ (a[1:-1] * np.uint32(0x85EBCA6B)) ^ (a[2:] * np.uint32(0xC2B2AE35))
    h ^= h >> np.uint32(15)
    return (h * np.uint32(0x27D4EB2F)) >> np.uint32(32 - 11)


def term_counts(texts: list) -> np.ndarray:
    """Counts of the hashed terms, one row a text; long texts are read in parts that share two bytes."""
    out = np.zeros((len(texts), 2 * TERMS), np.float32)
    rows, run, size = [], [], 0

    def add() -> None:
        if run:
            np.add.at(out, rows, _term_counts(run))
            rows.clear()
            run.clear()

    for i, t in enumerate(texts):
        data = (t or "").encode()
        for at in range(0, max(1, len(data) - 2), PIECE):
            rows.append(i)
            run.append(data[at : at + PIECE + 2])
            size += len(run[-1])
            if size >= PIECE or len(run) >= 512:
                add()
                size = 0
    add()
    return out


def _term_counts(data: list[bytes]) -> np.ndarray:
    sizes = np.array([len(d) for d in data], np.int64)
    raw = np.frombuffer(b"".join(data), np.uint8)
    out = np.zeros((len(data), 2 * TERMS), np.float32)
    if len(raw) < 3:
        return out
    doc = np.repeat(np.arange(len(data)), sizes)
    inside = doc[2:] == doc[:-2]
    lower = np.frombuffer(b"".join(data).lower(), np.uint8).astype(np.uint32)
    for k, codes in enumerate((_CLASS[raw], lower)):
        h = doc[:-2] * TERMS + _hashed(codes)
        out[:, k * TERMS : (k + 1) * TERMS] = np.bincount(h[inside], minlength=len(data) * TERMS).reshape(len(data), TERMS)
    return out


def _weighted(counts: np.ndarray, idf: np.ndarray) -> np.ndarray:
    w = np.log1p(counts) * idf
    for part in (w[:, :TERMS], w[:, TERMS:]):
        norm = np.linalg.norm(part, axis=1, keepdims=True)
        part /= np.where(norm > 0, norm, 1)
    return w


class NeighbourVote:
    def __init__(self, prior: float = 0.5):
        self.prior, self.vectors = prior, np.zeros((0, RANK), np.float32)

    def fit(self, texts: list, labels: list[int], seed: int = 5) -> NeighbourVote:
        y = np.array(labels, np.float32)
        self.prior = float(y.mean()) if len(y) else 0.5
        if len(set(labels)) < 2:
            return self
        counts = np.concatenate([term_counts(texts[i : i + 200]) for i in range(0, len(texts), 200)])
        self.idf = (np.log((1 + len(y)) / (1 + (counts > 0).sum(axis=0))) + 1).astype(np.float32)
        w = _weighted(counts, self.idf)
        # Randomised range finder with two power iterations, then a small exact decomposition.
        rank = min(RANK, len(y), w.shape[1])
        q = w.T @ np.random.default_rng(seed).standard_normal((len(y), rank + 10)).astype(np.float32)
        for _ in range(2):
            q = np.linalg.qr(w.T @ (w @ q))[0]
        _, _, vt = np.linalg.svd(w @ q, full_matrices=False)
        self.basis = np.ascontiguousarray((vt[:rank] @ q.T).T.astype(np.float32))
        self.vectors, self.labels = self._latent(w), y
        return self

    def _latent(self, w: np.ndarray) -> np.ndarray:
        z = w @ self.basis
        norm = np.linalg.norm(z, axis=1, keepdims=True)
        return (z / np.where(norm > 0, norm, 1)).astype(np.float32)

    def score(self, texts: list) -> np.ndarray:
        """Weighted share of label 1 among the nearest labelled vectors."""
        out = np.full(len(texts), self.prior)
        if not len(self.vectors):
            return out
        w = _weighted(term_counts(texts), self.idf)
        z = self._latent(w)
        known = np.linalg.norm(z, axis=1) > 0
        k = min(NEIGHBOURS, len(self.vectors))
        for a in range(0, len(texts), 512):
            s = z[a : a + 512] @ self.vectors.T
            near = np.argpartition(-s, k - 1, axis=1)[:, :k]
            weight = np.maximum(np.take_along_axis(s, near, axis=1), 0) ** 8 + 1e-9
            vote = (weight * self.labels[near]).sum(axis=1) / weight.sum(axis=1)
            out[a : a + 512] = np.where(known[a : a + 512], vote, out[a : a + 512])
        return np.clip(out, 0, 1)


def train(docs: DataFrame, labels: DataFrame, sample_rows: int = SAMPLE) -> NeighbourVote:
    """Fit on about ``sample_rows`` labelled rows outside the held-out fold (crc32(doc_id) mod 3 = 1), of at most MOST_CHARS characters each."""
    rows = bounded_sample(labels.where((fold("doc_id", 3) != 1) & F.col("quality").isNotNull()).select("doc_id", "quality").dropDuplicates(["doc_id"]), "doc_id", sample_rows)
    short = docs.where(F.char_length("text") <= MOST_CHARS).select("doc_id", "text")
    got = short.join(F.broadcast(rows), "doc_id").dropDuplicates(["doc_id"]).collect()
    got.sort(key=lambda r: r["doc_id"])
    return NeighbourVote().fit([r["text"] for r in got], [int(r["quality"]) for r in got])


def score(docs: DataFrame, model: NeighbourVote) -> DataFrame:
    """(doc_id, score) of every whole text."""
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def fn(ids, texts):
        return {"doc_id": ids[0], "score": shared.value.score(texts)}

    kind = docs.schema["doc_id"].dataType.simpleString()
    return map_texts(docs.select("doc_id", "text"), fn, f"doc_id {kind}, score double", limit=1_000_000)


def op4_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents", "doc_id", "text")
    out = score(docs, train(docs, table(spark, sf_dir, "labels", "doc_id", "quality")))
    return out.select("doc_id", F.coalesce(fold("doc_id", 3) == 1, F.lit(False)).alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"))
