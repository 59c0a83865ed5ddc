"""Packing of tokenised documents into fixed windows by best-fit decreasing.

A document is its token ids and a closing id. What is longer than a window is cut into full windows first, each a
sequence of its own; the rests are placed in order of decreasing length, each into the open window whose
remaining capacity is the tightest that holds it. A segment tree over the capacities finds that window.

Documents are dealt by hash into packing groups of about `group_octets` bytes of text, so that a group fits one
task at any size of the input and only a group's last few windows stay partly open.

Edge cases. A null or empty text has the closing id only. A text may be one run of a million blanks or letters. Rows with one id, and rows with a null id, are packed
like any other rows. An empty table gives no rows; other columns are ignored.
"""

from __future__ import annotations

import base64
import zlib
from collections.abc import Callable, Iterator

import numpy as np
from graphsieve import _tokenizer_assets
import pyarrow as pa
import tiktoken
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from tokenizers import Tokenizer

from .common import by_value, small_batches, text_octets

by_value(__name__)

PIECE = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long"


class CapacityTree:
    """Counts of open windows by remaining capacity; finds the tightest capacity of at least a given size."""

    def __init__(self, most: int) -> None:
        self.half = 1 << most.bit_length()
        self.count = [0] * (2 * self.half)

    def add(self, capacity: int, n: int) -> None:
        k = self.half + capacity
        while k:
            self.count[k] += n
            k >>= 1

    def tightest(self, least: int) -> int | None:
        k = self.half + least
        if self.count[k]:
            return least
        while k > 1 and (k & 1 or not self.count[k + 1]):
            k >>= 1
        if k <= 1:
            return None
        k += 1
        while k < self.half:
            k = 2 * k if self.count[2 * k] else 2 * k + 1
        return k - self.half


def best_fit(lengths: np.ndarray, window: int) -> tuple[np.ndarray, np.ndarray, int]:
    """(sequence, offset) of every piece, and the number of sequences."""
    tree, open_at, n = CapacityTree(window), [[] for _ in range(window + 1)], 0
    sequence, offset = np.zeros(len(lengths), np.int64), np.zeros(len(lengths), np.int64)
    for k in np.argsort(-lengths, kind="stable").tolist():
        size = int(lengths[k])
        capacity = tree.tightest(size)
        if capacity is None:
            at, capacity, n = n, window, n + 1
        else:
            at = open_at[capacity].pop()
            tree.add(capacity, -1)
        sequence[k], offset[k] = at, window - capacity
        if rest := capacity - size:
            open_at[rest].append(at)
            tree.add(rest, 1)
    return sequence, offset, n


def encoder(tokenizer_json: str, ranks: bytes | None, pattern: str | None) -> Callable[[str], np.ndarray]:
    """text -> ids, as the tokenizer of tokenizer_json gives them without special tokens added.

    ranks and pattern: the same vocabulary for tiktoken, which is several times faster. Texts in which a special
    token is spelt out go through tokenizer_json, and so do those that tiktoken refuses: its pattern matcher runs
    out of stack on white space of about a million characters in one run.
    """
    exact = Tokenizer.from_str(tokenizer_json)
    special = [t.content for t in exact.get_added_tokens_decoder().values()]
    if ranks is None:
        return lambda text: np.array(exact.encode(text, add_special_tokens=False).ids, np.uint32)
    table = {base64.b64decode(a): int(b) for a, b in map(bytes.split, ranks.splitlines())}
    fast = tiktoken.Encoding("ranks", pat_str=pattern, mergeable_ranks=table, special_tokens={})

    def encode(text: str) -> np.ndarray:
        if any(s in text for s in special):
            return np.array(exact.encode(text, add_special_tokens=False).ids, np.uint32)
        try:
            return fast.encode_to_numpy(text, disallowed_special=())
        except ValueError:
            return np.array(exact.encode(text, add_special_tokens=False).ids, np.uint32)

    return encode


def cut_documents(held: object, window: int, closing: int):
    """(doc_id, text, part) -> pieces of at most a window, with their part."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encode = encoder(*held.value)
        for batch in batches:
            out: list[tuple] = []
            for doc_id, text, part in zip(*(batch.column(c) for c in ("doc_id", "text", "part")), strict=True):
                ids = np.append(encode(text.as_py() or ""), closing).astype("<u4")
                raw = ids.tobytes()
                for start in range(0, len(ids), window):
                    piece = raw[4 * start : 4 * (start + window)]
                    out.append((doc_id.as_py(), start, len(piece) // 4, zlib.crc32(piece), len(ids), part.as_py()))
            cols = list(zip(*out, strict=True)) or [[]] * 6
            yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in cols], ["doc_id", "start", "length", "ids_crc32", "doc_tokens", "part"])

    return run


def place(window: int):
    """The pieces of one part -> the same with sequence_id and offset."""

    def run(table: pa.Table) -> pa.Table:
        order = [("doc_id", "ascending"), ("start", "ascending"), ("ids_crc32", "ascending")]
        table = table.sort_by(order)
        length = table.column("length").to_numpy()
        full = length == window
        sequence, offset = np.zeros(len(length), np.int64), np.zeros(len(length), np.int64)
        sequence[~full], offset[~full], n = best_fit(length[~full], window)
        sequence[full] = n + np.arange(full.sum())
        sequence += table.column("part")[0].as_py() << 32
        return table.drop_columns("part").append_column("sequence_id", pa.array(sequence)).append_column("offset", pa.array(offset))

    return run


def pack(
    docs: DataFrame,
    *,
    doc_id: str = "doc_id",
    text: str = "text",
    window: int = 1024,
    closing: int = 0,
    tokenizer: str | None = None,
    ranks: str | None = None,
    pattern: str = _tokenizer_assets.PATTERN,
    group_octets: int = 4 << 20,
) -> DataFrame:
    """One row per piece: doc_id, start, length, ids_crc32, doc_tokens, sequence_id, offset.

    tokenizer: path of a tokenizers file; ranks: path of its tiktoken twin, used when tokenizer is not given or
    when named. Both are read on the driver and broadcast (a few MB, whatever the input).
    """
    if tokenizer is None:
        tokenizer, ranks = _tokenizer_assets.path("byte_bpe_50k.json"), ranks or _tokenizer_assets.path("byte_bpe_50k.tiktoken")
    with open(tokenizer, encoding="utf-8") as f:
        spec = f.read()
    twin = None
    if ranks:
        with open(ranks, "rb") as f:
            twin = f.read()
    held = docs.sparkSession.sparkContext.broadcast((spec, twin, pattern))
    parts = max(1, -(-text_octets(docs, text) // group_octets))
    part = F.pmod(F.xxhash64(F.col(doc_id), F.col(text)), F.lit(parts))
    rows = small_batches(docs).select(F.col(doc_id).cast("long").alias("doc_id"), F.col(text).alias("text"), part.alias("part"))
    pieces = rows.mapInArrow(cut_documents(held, window, closing), PIECE + ", part long")
    return pieces.groupBy("part").applyInArrow(place(window), PIECE + ", sequence_id long, offset long")
