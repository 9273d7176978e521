"""Quality by nearest-neighbour voting in a latent-semantic space.

Terms are hashed byte trigrams of the whole text (case and punctuation kept)
and two terms for repetition (the shares of words equal to the word before
and of lines seen before), weighted by log frequency and inverse document frequency. A truncated
singular value decomposition of a bounded labelled sample gives ``DIMS``
latent axes; the sample's unit vectors are broadcast. Every document takes
exact cosine products with all of them, in blocks, and its score is the vote
of its ``K`` nearest, weighted by similarity, with both classes of the sample
given the same total weight.

Defined cases: a null or empty text has the zero vector, hence no neighbours,
and takes the share of label 1; equal texts get equal scores; a sample of one
class (or none) gives that class (or 0.5) to all; other columns pass through,
and ``score`` is replaced.
"""

from __future__ import annotations

import operator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import types as T

from basketgrove.llm.arrowtext import text_slices, utf8
from basketgrove.llm.sampling import labelled_texts
from basketgrove.llm.shared import Shared

BUCKETS = 4096
#: Columns: the trigrams, then repeated words and repeated lines.
TERMS = BUCKETS + 2
REPEAT_WEIGHT = 30.0
DIMS = 48
K = 25
PER_CLASS = 1200
POWER = 8
#: Bytes of text scored at once; a model may hold some forty times as many.
SCORE_BYTES = 2 << 20


def term_counts(raw: bytes, offs: np.ndarray) -> np.ndarray:
    """Counts of hashed trigrams, one row a text."""
    n = len(offs) - 1
    b = np.frombuffer(raw, np.uint8)
    if len(b) < 3:
        return np.zeros((n, TERMS), np.float32)
    g = b[:-2].astype(np.uint32)
    g |= b[1:-1].astype(np.uint32) << np.uint32(8)
    g |= b[2:].astype(np.uint32) << np.uint32(16)
    g *= np.uint32(2654435761)
    g >>= np.uint32(20)
    out = np.zeros((n, TERMS), np.float32)
    for k, (start, end) in enumerate(zip(offs[:-1].tolist(), (offs[1:] - 2).tolist())):
        if end > start:
            out[k, :BUCKETS] = np.bincount(g[start:end], minlength=BUCKETS)
            words, lines = raw[start : end + 2].split(), raw[start : end + 2].split(b"\n")
            out[k, BUCKETS] = np.expm1(REPEAT_WEIGHT * sum(map(operator.eq, words, words[1:])) / max(len(words), 1))
            out[k, BUCKETS + 1] = np.expm1(REPEAT_WEIGHT * (1 - len(set(lines)) / len(lines)))
    return out


class NeighbourVotes:
    def __init__(self, texts: list[tuple[str, int]], share: float | None = None, seed: int = 3):
        y = np.array([q for _, q in texts], np.float64)
        self.share = share if share is not None else float(y.mean()) if len(y) else 0.5
        self.reference = None
        if len(np.unique(y)) < 2:
            return
        counts = np.concatenate([term_counts(*utf8(pa.array([t for t, _ in texts[k : k + 500]], pa.string()))) for k in range(0, len(texts), 500)])
        self.idf = np.log((1 + len(texts)) / (1 + (counts > 0).sum(0))).astype(np.float32) + 1
        x = self._weighted(counts)
        rng = np.random.default_rng(seed)
        basis = x @ rng.standard_normal((TERMS, DIMS + 16)).astype(np.float32)
        for _ in range(3):  # subspace iteration for the leading singular vectors
            basis, _ = np.linalg.qr(x @ (x.T @ basis))
        _, _, v = np.linalg.svd(basis.T @ x, full_matrices=False)
        self.axes = np.ascontiguousarray(v[:DIMS].T)
        self.reference = self._unit(x @ self.axes)
        self.votes = np.where(y == 1, 0.5 / y.mean(), 0.5 / (1 - y.mean())).astype(np.float32)
        self.label = y.astype(np.float32)

    def _weighted(self, counts: np.ndarray) -> np.ndarray:
        np.log1p(counts, out=counts)
        counts *= self.idf
        return self._unit(counts)

    @staticmethod
    def _unit(x: np.ndarray) -> np.ndarray:
        x /= np.maximum(np.sqrt(np.einsum("ij,ij->i", x, x))[:, None], 1e-9)
        return x

    def score(self, raw: bytes, offs: np.ndarray, block: int = 512) -> np.ndarray:
        out = np.full(len(offs) - 1, self.share)
        if self.reference is None:
            return out
        for a in range(0, len(out), block):
            part = offs[a : a + block + 1]
            counts = term_counts(raw[part[0] : part[-1]], part - part[0])
            full = counts.any(1)
            cosine = self._unit(self._weighted(counts) @ self.axes) @ self.reference.T
            k = min(K, cosine.shape[1])
            near = np.argpartition(-cosine, k - 1, axis=1)[:, :k]
            near.sort(axis=1)
            w = np.maximum(np.take_along_axis(cosine, near, 1), 0) ** POWER * self.votes[near]
            total = w.sum(1)
            vote = (w * self.label[near]).sum(1) / np.maximum(total, 1e-12)
            out[a : a + block] = np.where(full & (total > 1e-12), vote, self.share)
        return np.clip(out, 0, 1)


def learn(docs: DataFrame, labels: DataFrame, label: str = "quality", per_class: int = PER_CLASS) -> NeighbourVotes:
    return NeighbourVotes(labelled_texts(docs, labels, label, per_class))


def score(docs: DataFrame, model, text: str = "text", out: str = "score") -> DataFrame:
    """Score whole texts with any model that has ``score(bytes, offsets)``; an input column ``out`` is replaced."""
    base = docs.drop(out)
    held = Shared(docs.sparkSession, model)  # bounded by the sample

    def run(batches):
        for batch in batches:
            for part, raw, offs in text_slices(batch, text, SCORE_BYTES):
                yield pa.RecordBatch.from_arrays([*part.columns, pa.array(held.value.score(raw, offs), pa.float64())], names=[*part.schema.names, out])

    return base.mapInArrow(run, T.StructType([*base.schema.fields, T.StructField(out, T.DoubleType())]))
