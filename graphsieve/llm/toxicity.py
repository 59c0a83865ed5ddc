"""Toxicity scores by logistic regression with the FTRL-proximal update.

Features are hashes of words, of their stems (the first four to seven letters, for languages that build long
words), of neighbouring word pairs and of pairs that skip one word; each counts once per text. Training passes over the labelled rows one by one: every coordinate keeps its own sum of squared gradients,
so rare features learn fast and common ones slowly, and the L1 term keeps a weight at exactly zero until its
evidence outgrows it. What is left is a small sparse vector, which is broadcast.

The update is sequential, so it runs in one place, over a bounded sample: at most `sample` labelled rows, those
with the smallest hashes of their ids. Their whole texts are reduced to feature numbers on the executors before
they move, and the driver reads them one partition at a time. Scoring reads all rows.

Edge cases. Null and empty texts have no features and get the score of the bias alone. Documents without a label,
or with a null id, are scored and not learned from. Repeated labels count as often as they occur. With no
labelled rows every score is 0.5. Empty tables give no rows; other columns are ignored.
"""

from __future__ import annotations

import zlib
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import by_value, cut, fold

by_value(__name__)

BITS = 22
MARKS = {c: " " for c in range(33, 48)} | {c: " " for c in [*range(58, 65), *range(91, 97), *range(123, 127)]}


STEMS = (4, 5, 6, 7)
LEFT, SKIP, TURN = (np.uint64(x) for x in (0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F, 0x5851F42D4C957F2D))


class Vocabulary(dict):
    """word -> number of its row in `table`: 32-bit hashes of the word and of its stems. Emptied when full."""

    def __init__(self, limit: int = 300_000) -> None:
        self.table = np.zeros((limit, 1 + len(STEMS)), np.uint64)

    def __missing__(self, word: str) -> int:
        k = len(self)
        raw = zlib.crc32(word.encode("utf-8", "surrogatepass"))
        self.table[k] = [raw, *(zlib.crc32(word[:n].encode("utf-8", "surrogatepass"), 1) if len(word) > n else raw for n in STEMS)]
        self[word] = k
        return k

    def room(self, n: int) -> None:
        if len(self) + n > len(self.table):
            self.clear()


def features(text: str | None, known: Vocabulary, block: int = 100_000) -> Iterator[np.ndarray]:
    """Feature numbers of a text, some of them repeatedly, in blocks of words."""
    words = (text or "").lower().translate(MARKS).split()
    for k in range(0, len(words), block):
        part = words[max(0, k - 2) : k + block]
        known.room(len(part))
        ids = np.fromiter(map(known.__getitem__, part), np.int64, len(part))
        h = known.table[ids, 0]
        pairs = (h[:-1] * LEFT) ^ (h[1:] * SKIP)
        skips = (h[:-2] * SKIP) ^ (h[2:] * LEFT) ^ TURN
        mixed = np.concatenate([known.table[np.unique(ids)].ravel(), pairs, skips]) * LEFT
        yield (mixed >> np.uint64(64 - BITS)).astype(np.int64)


def distinct_features(text: str | None, known: Vocabulary) -> np.ndarray:
    blocks = list(features(text, known))
    return np.unique(np.concatenate(blocks)) if blocks else np.empty(0, np.int64)


class Ftrl:
    """FTRL-proximal logistic regression; the last coordinate is the bias."""

    def __init__(self, alpha: float = 0.5, beta: float = 1.0, l1: float = 4.0, l2: float = 1.0) -> None:
        self.alpha, self.beta, self.l1, self.l2 = alpha, beta, l1, l2
        self.z, self.n = np.zeros((1 << BITS) + 1), np.zeros((1 << BITS) + 1)

    def weights(self, at: np.ndarray) -> np.ndarray:
        z, n = self.z[at], self.n[at]
        l1 = np.where(at == 1 << BITS, 0.0, self.l1)
        return np.where(np.abs(z) <= l1, 0.0, -(z - np.sign(z) * l1) / ((self.beta + np.sqrt(n)) / self.alpha + self.l2))

    def learn(self, at: np.ndarray, label: int) -> None:
        at = np.append(at, 1 << BITS)
        w = self.weights(at)
        p = 1 / (1 + np.exp(-np.clip(w.sum(), -35, 35)))
        g = p - label
        step = (np.sqrt(self.n[at] + g * g) - np.sqrt(self.n[at])) / self.alpha
        self.z[at] += g - step * w
        self.n[at] += g * g

    def sparse(self) -> tuple[np.ndarray, np.ndarray, float]:
        """Numbers and values of the non-zero weights, and the bias."""
        at = np.flatnonzero(np.abs(self.z[:-1]) > self.l1)
        return at, self.weights(at).astype(np.float32), float(self.weights(np.array([1 << BITS]))[0])


def train(docs: DataFrame, labels: DataFrame, *, doc_id: str = "doc_id", text: str = "text", label: str = "toxic", sample: int = 10_000, passes: int = 3) -> tuple[np.ndarray, np.ndarray, float] | None:
    """Weights learned from labelled rows of docs; None without any."""
    rated = labels.where(F.col(label).isin(0, 1) & F.col(doc_id).isNotNull()).select(F.col(doc_id).alias("doc_id"), F.col(label).cast("int").alias("label"))
    chosen = cut(rated.orderBy(F.xxhash64("doc_id"), "doc_id", "label").limit(sample))
    rows = docs.select(F.col(doc_id).alias("doc_id"), F.col(text).alias("text")).join(F.broadcast(chosen), "doc_id")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known = Vocabulary()
        for batch in batches:
            at = [distinct_features(t.as_py(), known).astype(np.int32).tobytes() for t in batch.column("text")]
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), batch.column("label"), pa.array(at, pa.binary())], ["doc_id", "label", "at"])

    kind = docs.schema[doc_id].dataType.simpleString()
    found = cut(rows.mapInArrow(run, f"doc_id {kind}, label int, at binary"))
    model, seen = Ftrl(), 0
    for _ in range(passes):
        for r in found.orderBy(F.xxhash64("doc_id"), "doc_id", "label", "at").toLocalIterator():
            model.learn(np.frombuffer(r["at"], np.int32).astype(np.int64), r["label"])
            seen += 1
    return model.sparse() if seen else None


def score_texts(weights: tuple[np.ndarray, np.ndarray, float] | None) -> Callable:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known = Vocabulary()
        table = np.zeros(1 << BITS, np.float32)
        bias = 0.0
        if weights is not None:
            table[weights[0]], bias = weights[1], weights[2]
        for batch in batches:
            scores = []
            for text in batch.column("text"):
                hits = [at[table[at] != 0] for at in features(text.as_py(), known)]
                at = np.unique(np.concatenate(hits)) if hits else []
                scores.append(1 / (1 + np.exp(-np.clip(bias + float(table[at].sum() if len(at) else 0.0), -500, 500))))
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(scores, pa.float64())], ["doc_id", "score"])

    return run


def toxicity(docs: DataFrame, weights: tuple[np.ndarray, np.ndarray, float] | None, *, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """(doc_id, score) for every row of docs."""
    held = docs.sparkSession.sparkContext.broadcast(weights)
    rows = docs.select(F.col(doc_id).cast("long").alias("doc_id"), F.col(text).alias("text"))
    return rows.mapInArrow(lambda batches: score_texts(held.value)(batches), "doc_id long, score double")


def toxicity_query(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """doc_id, held_out, score, predicted for every document."""
    weights = train(docs, labels.where(fold("doc_id", 5) != 0))
    out = F.coalesce(fold("doc_id", 5) == 0, F.lit(True)).alias("held_out")
    return toxicity(docs, weights).select("doc_id", out, "score", (F.col("score") >= 0.5).cast("int").alias("predicted"))
