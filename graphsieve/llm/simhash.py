"""Near-duplicate documents by SimHash, found through a Gray-ordered hierarchical index.

Fingerprint. Text is lower-cased (A-Z only), split at ASCII white space, and cut into shingles of three words.
Each shingle counts as often as it occurs. Bit i of the fingerprint is set if more than half of the shingles'
XXH64 values (seed 42) have it set.

Index. Two fingerprints that differ in at most `most` bits agree on one of a few bit masks. The upper nodes of
the index are the patterns (mask, masked bits); each holds the fingerprints that share its pattern. A node too
large for one task gets lower nodes of the same kind over its free bits: the free bits shrink by a quarter at each
step and fingerprints are distinct, so every node ends up small without leaving anything out. Inside a node the
fingerprints stand in the order of their Gray rank; runs of eight form groups, runs of eight groups form the
next level, and so on. Every group knows the bits that all its members share. A search walks pairs of groups
downwards, adds up the differences on the bits that became common, and drops the pair once they exceed the limit.

A node reports links that connect what it found, not all pairs of it, so its output is linear in its size.

Edge cases. A null or empty text, or one of white space only, has fingerprint 0 and links like any other. Fewer
than three words form one shingle. Equal rows get equal results. A row with a null id has a fingerprint, no
component, and links nothing. Empty tables give empty results; other columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import combinations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .common import by_value, cut, lean, small_batches
from .components import connected_components

by_value(__name__)

BITS = 64
FULL = (1 << BITS) - 1


def fingerprint(text: str | None, width: int = 3, block: int = 32_768) -> int:
    """The fingerprint of one text; long texts are hashed in blocks of shingles."""
    words = (text or "").encode().lower().split()
    if not words:
        return 0
    n = max(1, len(words) - width + 1)
    ones = np.zeros(BITS, np.int64)
    for k in range(0, n, block):
        part = words[k : min(k + block, n) + width - 1]
        if len(words) < width:
            shingles = [b" ".join(words)]
        else:
            shingles = map(b" ".join, zip(*(part[i : len(part) - width + 1 + i] for i in range(width)), strict=True))
        hashes = np.array([xxhash.xxh64_intdigest(s, 42) for s in shingles], dtype="<u8")
        ones += np.unpackbits(hashes.view(np.uint8), bitorder="little").reshape(-1, BITS).sum(0, dtype=np.int64)
    return sum(1 << i for i in np.flatnonzero(2 * ones > n).tolist())


def fingerprints(docs: DataFrame, *, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """(doc_id, fp): fp holds the 64 bits as a signed long."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            bits = np.array([fingerprint(t.as_py()) for t in batch.column("text")], dtype=np.uint64)
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(bits.view(np.int64))], ["doc_id", "fp"])

    rows = small_batches(docs).select(F.col(doc_id).cast("long").alias("doc_id"), F.col(text).alias("text"))
    return rows.mapInArrow(lean(run), "doc_id long, fp long")


def signed(x: int) -> int:
    return x - (1 << BITS) if x >> (BITS - 1) else x


def split_mask(free: int, parts: int, keep: int) -> list[int]:
    """Cut the free bits into `parts` runs; every union of `keep` of them is one mask."""
    places = [i for i in range(BITS) if free >> i & 1]
    runs = [sum(1 << i for i in places[len(places) * k // parts : len(places) * (k + 1) // parts]) for k in range(parts)]
    return [sum(c) for c in combinations(runs, keep)]


def first_masks(n: int, most: int, node_rows: int = 64) -> list[int]:
    """Masks that catch every pair within `most` bits: enough fixed bits that n random fingerprints leave small nodes."""
    for keep in range(1, 6):
        masks = split_mask(FULL, most + keep, keep)
        if n >> min(m.bit_count() for m in masks) <= node_rows:
            return masks
    return masks


def gray_rank(x: Column) -> Column:
    """Where a bit pattern stands in the reflected Gray sequence (unsigned, as signed bits)."""
    for k in (1, 2, 4, 8, 16, 32):
        x = x.bitwiseXOR(F.shiftrightunsigned(x, k))
    return x


def node_links(node: np.ndarray, fp: np.ndarray, most: int, fan: int = 8) -> tuple[np.ndarray, np.ndarray]:
    """Pairs (i, j), i < j, of rows of one node that differ in at most `most` bits.

    node: non-decreasing node numbers; fp: uint64 in Gray order inside each node.
    """
    levels = []  # of (first child, children, shared bits, their pattern)
    owner, shared, pattern = node, np.full(len(fp), FULL, np.uint64), fp
    while True:
        at = np.arange(len(owner))
        new = np.ones(len(owner), bool)
        new[1:] = owner[1:] != owner[:-1]
        inside = at - np.maximum.accumulate(np.where(new, at, 0))
        starts = np.flatnonzero(inside % fan == 0)
        counts = np.diff(np.append(starts, len(owner)))
        lead = np.repeat(pattern[starts], counts)
        differ = np.bitwise_or.reduceat((pattern ^ lead) | ~shared, starts)
        levels.append((starts, counts, shared, pattern))
        owner, shared, pattern = owner[starts], ~differ, pattern[starts]
        if len(np.unique(owner)) == len(owner):
            break
    a = b = np.arange(len(owner))
    far = np.zeros(len(a), np.int64)
    for starts, counts, below, bits in reversed(levels):
        wide = counts[b]
        n = counts[a] * wide
        pair = np.repeat(np.arange(len(a)), n)
        k = np.arange(len(pair)) - np.repeat(np.cumsum(n) - n, n)
        known = (shared[a] & shared[b])[pair]
        x, y, far = starts[a][pair] + k // wide[pair], starts[b][pair] + k % wide[pair], far[pair]
        common = below[x] & below[y]
        far = far + np.bitwise_count((bits[x] ^ bits[y]) & common & ~known)
        keep = (far <= most) & ((x <= y) if starts is not levels[0][0] else (x < y))
        a, b, far, shared = x[keep], y[keep], far[keep], below
    return a, b


def groups(n: int, a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """The smallest row that each of n rows reaches through the pairs."""
    label = np.arange(n)
    while True:
        least = np.minimum(label[a], label[b])
        before = label.copy()
        np.minimum.at(label, a, least)
        np.minimum.at(label, b, least)
        label = label[label]
        if (label == before).all():
            return label


def search_nodes(most: int, rows_at_once: int = 8192):
    """Rows (mask, value, fp, owner) sorted by node and Gray rank -> links (a, b) between owners."""

    def links(rows: tuple[np.ndarray, ...]) -> pa.RecordBatch:
        mask, value, fp, owner = rows
        new = np.ones(len(fp), bool)
        new[1:] = (mask[1:] != mask[:-1]) | (value[1:] != value[:-1])
        label = groups(len(fp), *node_links(np.cumsum(new), fp.view(np.uint64), most))
        moved = np.flatnonzero(label != np.arange(len(fp)))
        return pa.RecordBatch.from_pydict({"a": owner[label[moved]], "b": owner[moved]})

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: tuple[np.ndarray, ...] | None = None
        for batch in batches:
            rows = tuple(batch.column(c).to_numpy(zero_copy_only=False) for c in ("mask", "value", "fp", "owner"))
            held = rows if held is None else tuple(map(np.concatenate, zip(held, rows, strict=True)))
            while held is not None and len(held[0]) > rows_at_once:
                mask, value = held[:2]
                ends = np.flatnonzero((mask[1:] != mask[:-1]) | (value[1:] != value[:-1])) + 1
                if not len(ends):
                    break
                end = int(ends[max(0, np.searchsorted(ends, rows_at_once, "right") - 1)])
                yield links(tuple(x[:end] for x in held))
                held = tuple(x[end:] for x in held)
                if len(ends) == 1:
                    break
        if held is not None and len(held[0]):
            yield links(held)

    return run


def fingerprint_links(unique: DataFrame, most: int = 3, node_limit: int = 1024, last_bits: int = 13) -> DataFrame:
    """Links (a, b) between owners; they connect the same fingerprints as all pairs within `most` bits do.

    unique: (fp, owner), one row for each fingerprint and owner.
    """
    masks = first_masks(unique.count(), most)
    key = lambda m: F.struct(m.alias("mask"), F.col("fp").bitwiseAND(m).alias("value"))
    tops = F.array(*(key(F.lit(signed(m))) for m in masks))
    rows = unique.select("fp", "owner", F.explode(tops).alias("node")).select("fp", "owner", "node.mask", "node.value")
    small = []
    while masks:
        rows = cut(rows)
        hot = rows.groupBy("mask", "value").count().where(F.col("count") > node_limit).select("mask", "value", F.lit(True).alias("hot"))
        hot = cut(hot)
        if hot.isEmpty():
            small.append(rows)
            break
        marked = rows.join(hot, ["mask", "value"], "left")
        finer = {m: [m | x for x in split_mask(FULL & ~m, most + 1, 1)] for m in masks if BITS - m.bit_count() > last_bits}
        splits = F.col("mask").isin([signed(m) for m in finer]) & F.col("hot") if finer else F.lit(False)
        small.append(marked.where(~F.coalesce(splits, F.lit(False))).select("fp", "owner", "mask", "value"))
        if not finer:
            break
        to = F.create_map(*(x for m, parts in finer.items() for x in (F.lit(signed(m)), F.array(*(F.lit(signed(p)) for p in parts)))))
        down = marked.where(F.coalesce(splits, F.lit(False))).select("fp", "owner", F.explode(to[F.col("mask")]).alias("mask"))
        rows, masks = down.withColumn("value", F.col("fp").bitwiseAND(F.col("mask"))), sorted({p for parts in finer.values() for p in parts})
    nodes = small[0]
    for more in small[1:]:
        nodes = nodes.unionByName(more)
    ordered = nodes.withColumn("rank", gray_rank(F.col("fp"))).repartition("mask", "value").sortWithinPartitions("mask", "value", "rank")
    return ordered.select("mask", "value", "fp", "owner").mapInArrow(lean(search_nodes(most)), "a long, b long")


def near_duplicates(docs: DataFrame, *, doc_id: str = "doc_id", text: str = "text", most: int = 3, node_limit: int = 1024) -> DataFrame:
    """(doc_id, fp, component_id) for every row of docs."""
    marked = cut(fingerprints(docs, doc_id=doc_id, text=text))
    unique = cut(marked.where("doc_id is not null").groupBy("fp").agg(F.min("doc_id").alias("owner")))
    labels = connected_components(fingerprint_links(unique, most, node_limit))
    classes = unique.join(labels, F.col("owner") == F.col("node"), "left").select("fp", F.coalesce("component", "owner").alias("component_id"))
    found = marked.join(classes, "fp", "left")
    return found.select("doc_id", "fp", F.when(F.col("doc_id").isNotNull(), F.col("component_id")).alias("component_id"))


def near_duplicate_query(docs: DataFrame) -> DataFrame:
    """doc_id, fingerprint, component_id for every document."""
    return near_duplicates(docs).select("doc_id", F.lpad(F.lower(F.hex("fp")), 16, "0").alias("fingerprint"), "component_id")


def keep_one_of_each(docs: DataFrame) -> DataFrame:
    """Keep the row with the smallest doc_id of each group of near-duplicates, with all columns.

    Rows that share that doc_id count as copies of one document: the one with the smallest text stays. Rows
    without an id stay.
    """
    heads = near_duplicates(docs).where("doc_id = component_id").select(F.col("doc_id").alias("_head")).distinct()
    named = docs.join(heads, docs["doc_id"] == heads["_head"]).drop("_head")
    first = F.row_number().over(W.partitionBy("doc_id").orderBy(F.col("text").asc_nulls_first()))
    kept = named.withColumn("_turn", first).where("_turn = 1").drop("_turn")
    return kept.unionByName(docs.where("doc_id is null"))
