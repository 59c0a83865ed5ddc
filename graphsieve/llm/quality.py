"""Quality scores by a regularised quadratic discriminant over document statistics.

Every text becomes a short vector of statistics (length, word and line shape, shares of character kinds,
repetition), each transformed to a bell-like scale. For each class the labelled rows give a mean and a covariance,
which is shrunk towards the pooled covariance and then towards a multiple of the identity. Their Cholesky factors
are computed once; the score of a text is the logistic of the difference of the two classes' log-densities, which
are Mahalanobis distances and log-determinants, and of the log prior odds.

All labelled rows count: only sums and products of statistics are gathered. Texts are read once; the statistics
table feeds both training and scoring.

Edge cases. Null and empty texts have the statistics of an empty text and get a score like any other. Documents
without a label, or with a null id, are scored and not learned from. Repeated labels count as often as they occur.
With no rows, or rows of one class only, every score is the share of label 1 (0.5 with no rows). Empty tables give
no rows; other columns are ignored.
"""

from __future__ import annotations

from collections import Counter
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import by_value, cut, fold

by_value(__name__)


def kinds_of_bytes() -> np.ndarray:
    """A number for every byte: lower, upper, digit, space, line end, sentence mark, other sign, non-ASCII."""
    table = np.full(256, 6, np.uint8)
    for kind, members in enumerate((range(97, 123), range(65, 91), range(48, 58), (9, 11, 12, 13, 32), (10,), b".,;:!?'\"()-")):
        table[list(members)] = kind
    table[128:] = 7
    return table


KINDS = kinds_of_bytes()
COUNT = 18


def statistics(text: str | None) -> np.ndarray:
    """COUNT transformed statistics of a text."""
    raw = (text or "").encode("utf-8", "surrogatepass")
    kinds = np.bincount(KINDS[np.frombuffer(raw, np.uint8)], minlength=8)
    n = max(1, len(raw))
    words = raw.split()
    lines = [x for x in raw.split(b"\n") if x.strip()]
    seen = Counter(words)
    nw, nl = max(1, len(words)), max(1, len(lines))
    top = sum(c for _, c in seen.most_common(5))
    root = np.sqrt(kinds / n)
    letters = max(1, kinds[0] + kinds[1] + kinds[7])
    return np.array([
        np.log1p(len(raw)),
        np.log1p(len(words)),
        np.log1p(len(lines)),
        np.log1p((n - kinds[3] - kinds[4]) / nw),
        np.log1p(nw / nl),
        len(seen) / nw,
        np.log1p(len(seen)) / np.log1p(nw),
        top / nw,
        1 - len(set(lines)) / nl if lines else 0.0,
        np.sqrt(kinds[1] / letters),
        *root[2:8],
        np.sqrt(sum(x[-1:] in b".!?" for x in lines) / nl),
        np.sqrt(sum(len(w) == 1 for w in words) / nw),
    ])


def document_statistics(docs: DataFrame, *, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """(doc_id, x array<double>)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            x = [statistics(t.as_py()) for t in batch.column("text")]
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(x, pa.list_(pa.float64()))], ["doc_id", "x"])

    rows = docs.select(F.col(doc_id).cast("long").alias("doc_id"), F.col(text).alias("text"))
    return rows.mapInArrow(run, "doc_id long, x array<double>")


def sums_of_products(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """(label, x) -> for each label and cell the sum of outer products of (1, x): a few hundred rows a task."""
    totals: dict[int, np.ndarray] = {}
    for batch in batches:
        label = batch.column("label").to_numpy(zero_copy_only=False)
        x = batch.column("x").flatten().to_numpy(zero_copy_only=False).reshape(len(label), -1)
        x = np.hstack([np.ones((len(x), 1)), x])
        for k in np.unique(label).tolist():
            mine = x[label == k]
            totals[k] = totals.get(k, 0) + mine.T @ mine
    for k, total in totals.items():
        yield pa.RecordBatch.from_pydict({"label": pa.array([k] * total.size, pa.int32()), "cell": pa.array(range(total.size), pa.int32()), "v": total.ravel()})


class Discriminant:
    """Two classes with means, Cholesky factors, log-determinants and log priors; or a constant score."""

    def __init__(self, products: dict[int, np.ndarray], pool: float, ridge: float) -> None:
        counts = {k: p[0, 0] for k, p in products.items()}
        total = sum(counts.values())
        self.constant = (counts.get(1, 0.0) / total if total else 0.5) if len(counts) < 2 else None
        if self.constant is not None:
            return
        whole = sum(products.values()) / total
        self.centre = whole[0, 1:]
        self.spread = np.sqrt(np.maximum(np.diag(whole)[1:] - self.centre**2, 1e-9))
        raw, means = {}, {}
        for k, p in products.items():
            mean = p[0, 1:] / counts[k]
            scale = np.outer(self.spread, self.spread)
            raw[k] = (p[1:, 1:] / counts[k] - np.outer(mean, mean)) / scale
            means[k] = (mean - self.centre) / self.spread
        pooled = sum(counts[k] * raw[k] for k in raw) / total
        self.parts = {}
        for k, c in raw.items():
            share = max(pool, len(c) / (counts[k] + len(c)))  # a class of few rows leans on the pool
            c = (1 - share) * c + share * pooled
            c = (1 - ridge) * c + ridge * np.trace(c) / len(c) * np.eye(len(c))
            factor = np.linalg.cholesky(c)
            self.parts[k] = (means[k], np.linalg.inv(factor), 2 * np.log(np.diag(factor)).sum(), np.log(counts[k] / total))

    def score(self, x: np.ndarray) -> np.ndarray:
        if self.constant is not None:
            return np.full(len(x), self.constant)
        z = (x - self.centre) / self.spread
        density = {}
        for k, (mean, whiten, logdet, prior) in self.parts.items():
            density[k] = prior - 0.5 * (((z - mean) @ whiten.T) ** 2).sum(1) - 0.5 * logdet
        return 1 / (1 + np.exp(np.clip(density[0] - density[1], -500, 500)))


def train(rows: DataFrame, *, pool: float = 0.1, ridge: float = 0.02) -> Discriminant:
    """rows: (label 0 or 1, x)."""
    sums = rows.select(F.col("label").cast("int").alias("label"), "x").mapInArrow(sums_of_products, "label int, cell int, v double")
    products: dict[int, np.ndarray] = {}
    for r in sums.groupBy("label", "cell").agg(F.sum("v").alias("v")).collect():
        products.setdefault(r.label, np.zeros((COUNT + 1) ** 2))[r.cell] = r.v
    return Discriminant({k: p.reshape(COUNT + 1, -1) for k, p in products.items()}, pool, ridge)


def apply(stats: DataFrame, model: Discriminant) -> DataFrame:
    """(doc_id, score) for (doc_id, x)."""
    state = model.__dict__

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = Discriminant.__new__(Discriminant)
        own.__dict__.update(state)
        for batch in batches:
            if batch.num_rows:
                x = batch.column("x").flatten().to_numpy(zero_copy_only=False).reshape(batch.num_rows, -1)
                yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(own.score(x))], ["doc_id", "score"])

    return stats.mapInArrow(run, "doc_id long, score double")


def quality_query(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """doc_id, held_out, score, predicted for every document."""
    stats = cut(document_statistics(docs))
    known = labels.where("quality in (0, 1)").where(fold("doc_id", 3) != 1).select(F.col("doc_id").alias("doc_id"), F.col("quality").alias("label"))
    model = train(stats.join(known, "doc_id"))
    out = F.coalesce(fold("doc_id", 3) == 1, F.lit(True)).alias("held_out")
    return apply(stats, model).select("doc_id", out, "score", (F.col("score") >= 0.5).cast("int").alias("predicted"))
