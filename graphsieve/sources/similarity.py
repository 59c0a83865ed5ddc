"""Comparing all pairs of vectors by cosine, block against block.

Vectors are packed into blocks, one row each, and each two blocks meet in one row of a cartesian product, which moves no
row through a shuffle. Two blocks are compared by products of single precision; what lies within their error of a
threshold is computed again in double precision from the vectors as they were given.

Edge cases. Rows without an id or a vector, and vectors without a direction (zero, infinite, not a number), have no
cosine. Rows with the same id are not compared. Vectors of different lengths raise an error.
"""

from __future__ import annotations

import itertools
import sys
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext, cloudpickle
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..lineage import cut

cloudpickle.register_pickle_by_value(sys.modules[__name__])  # executors need no copy of this repository

BLOCK = 8192
TILE = 256


def pack(kind: str, most: int) -> Callable:
    """(vec_id, embedding) -> (block, ids, vectors) for at most so many vectors each. kind: how numpy stores a number."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        block, ids, vectors = TaskContext.get().partitionId() << 32, np.empty(0, np.int64), None
        for batch in itertools.chain(batches, [None]):
            if batch is not None and batch.num_rows:
                lists = batch.column("embedding")
                long = lists.value_lengths().unique().to_pylist()
                if len(long) > 1 or vectors is not None and long[0] != vectors.shape[1]:
                    raise ValueError(f"vectors of {long} numbers can't be compared")
                new = lists.flatten().to_numpy(zero_copy_only=False).astype(kind).reshape(batch.num_rows, long[0])
                ids = np.concatenate([ids, batch.column("vec_id").to_numpy()])
                vectors = new if vectors is None else np.concatenate([vectors, new])
            while len(ids) >= most or batch is None and len(ids):
                yield pa.RecordBatch.from_pydict({"block": [block], "ids": [ids[:most].tobytes()], "vectors": [vectors[:most].tobytes()]})
                block, ids, vectors = block + 1, ids[most:], vectors[most:]

    return run


def unpacked(kind: str, ids: pa.Scalar, vectors: pa.Scalar) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Of the vectors that have a direction: ids, the vectors, their squared lengths, and their directions in single precision."""
    own = np.frombuffer(ids.as_buffer(), np.int64)
    rows = np.frombuffer(vectors.as_buffer(), kind).reshape(len(own), -1)
    with np.errstate(over="ignore", invalid="ignore"):
        squares = np.einsum("ij,ij->i", rows, rows, dtype=np.float64)
    keep = np.isfinite(squares) & (squares > 0)
    own, rows, squares = own[keep], rows[keep], squares[keep]
    return own, rows, squares, (rows / np.sqrt(squares)[:, None]).astype(np.float32)


def close_pairs(a: tuple, b: tuple | None, least: float) -> Iterator[tuple]:
    """(ids, other ids, cosines, error, exact) of the pairs whose cosine may be at least `least`, some at a time: exact gives
    the cosines of some of them in double precision. b: the other block, or None for the pairs inside a."""
    ids, rows, squares, unit = a
    other_ids, other_rows, other_squares, other_unit = a if b is None else b
    if not len(ids) or not len(other_ids):
        return
    if unit.shape[1] != other_unit.shape[1]:
        raise ValueError(f"vectors of {unit.shape[1]} and {other_unit.shape[1]} numbers can't be compared")
    n, error = len(other_ids), (unit.shape[1] + 4) * 2.0**-23  # twice what single precision can be off
    for top in range(0, len(ids), TILE):
        found = (unit[top : top + TILE] @ other_unit.T).ravel()
        at = np.flatnonzero(found >= np.float32(least - error))
        i, j = at // n + top, at % n
        keep = ids[i] != other_ids[j]
        if b is None:
            keep &= i < j
        at, i, j = at[keep], i[keep], j[keep]

        def exact(which: np.ndarray, i: np.ndarray = i, j: np.ndarray = j) -> np.ndarray:
            out = np.empty(len(which))
            for k in range(0, len(which), 1 << 16):
                x, y = i[which[k : k + (1 << 16)]], j[which[k : k + (1 << 16)]]
                dots = np.einsum("ij,ij->i", rows[x].astype(np.float64), other_rows[y].astype(np.float64))
                out[k : k + (1 << 16)] = dots / np.sqrt(squares[x] * other_squares[y])
            return out

        yield ids[i], other_ids[j], found[at], error, exact


def each_pair(kind: str, batches: Iterator[pa.RecordBatch], least: float) -> Iterator[tuple]:
    for batch in batches:
        a, b, *columns = (batch.column(c) for c in ("a", "b", "ids", "vectors", "ids2", "vectors2"))
        for k in range(batch.num_rows):
            ids, vectors, other_ids, other_vectors = (c[k] for c in columns)
            same = a[k].as_py() == b[k].as_py()
            yield from close_pairs(unpacked(kind, ids, vectors), None if same else unpacked(kind, other_ids, other_vectors), least)


def count_pairs(kind: str, least: list[float]) -> Callable:
    """Pairs of blocks -> (number of the threshold, pairs): how many pairs of vectors reach each threshold."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        counts = [0] * len(least)
        for _, _, found, error, exact in each_pair(kind, batches, min(least)):
            for k, t in enumerate(least):
                sure = found >= np.float32(t + error)
                near = np.flatnonzero(~sure & (found >= np.float32(t - error)))
                counts[k] += int(np.count_nonzero(sure)) + int(np.count_nonzero(exact(near) >= t))
        yield pa.RecordBatch.from_arrays([pa.array(range(len(least)), pa.int32()), pa.array(counts, pa.int64())], ["threshold", "pairs"])

    return run


def list_pairs(kind: str, least: float) -> Callable:
    """Pairs of blocks -> (src, dst, weight) of the pairs of vectors that reach the threshold; weight is the cosine."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for x, y, found, _, exact in each_pair(kind, batches, least):
            weight = exact(np.arange(len(found)))
            x, y, weight = (c[weight >= least] for c in (x, y, weight))
            yield pa.RecordBatch.from_arrays([pa.array(np.minimum(x, y)), pa.array(np.maximum(x, y)), pa.array(weight)], ["src", "dst", "weight"])

    return run


def _met(rows: DataFrame, block: int) -> tuple[DataFrame, str]:
    """Each two blocks of rows (vec_id, embedding) in one row, and how numpy stores a number of theirs."""
    kind = "<f4" if rows.schema["embedding"].dataType.elementType.simpleString() == "float" else "<f8"
    element = "float" if kind == "<f4" else "double"
    rows = rows.where("vec_id is not null and embedding is not null").select(F.col("vec_id").cast("long").alias("vec_id"), F.col("embedding").cast(f"array<{element}>").alias("embedding"))
    dealt = rows.repartition(max(1, -(-rows.count() // (2 * block))))
    blocks = cut(dealt.mapInArrow(pack(kind, block), "block long, ids binary, vectors binary"))
    mine = blocks.select(F.col("block").alias("a"), "ids", "vectors")
    other = blocks.select(F.col("block").alias("b"), F.col("ids").alias("ids2"), F.col("vectors").alias("vectors2"))
    return mine.join(other, F.col("a") <= F.col("b")), kind


def cosine_counts(rows: DataFrame, least: list[float], block: int = BLOCK) -> DataFrame:
    """(threshold, pairs) for rows (vec_id, embedding): how many pairs have a cosine of at least each threshold, by its number."""
    met, kind = _met(rows, block)
    return met.mapInArrow(count_pairs(kind, least), "threshold int, pairs long").groupBy("threshold").agg(F.sum("pairs").alias("pairs"))


def cosine_pairs(rows: DataFrame, least: float, block: int = BLOCK) -> DataFrame:
    """(src, dst, weight) for rows (vec_id, embedding): all pairs with a cosine of at least `least`, src < dst."""
    met, kind = _met(rows, block)
    return met.mapInArrow(list_pairs(kind, least), "src long, dst long, weight double")
