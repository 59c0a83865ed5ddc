"""Benchmark decontamination: documents that hold a benchmark item, up to a share of word edits.

Texts become sequences of lower-case words. An item of n words is held by a document if some stretch of the
document is at most (1 - similarity) * n word edits away.

Candidates come from a random-walk embedding that turns edit distance into Hamming distance: a walk reads the
current word at every step and moves on or stays, as a random bit for that step and word says; two sequences with
few edits soon walk in step again. Bit sampling is locality-sensitive hashing for Hamming distance: the words at
a few sampled steps make a key. The items are embedded, and so is the window at every word of every document; a
window is a candidate for the items with which it shares a key. A walk takes as many steps as the items have words, so a
copy without edits shares all keys. Every candidate is then verified by an exact edit distance.

Items of more than one and a half `PIECE` words are embedded in pieces of about that length: if the whole is within
its share of edits, at least one piece is too. Items and pieces of similar length form a class. Walks are
repeated until the class's recall reaches its target; it is measured on its items, edited up to the limit, in
scattered places and in one place, and is returned with every find. A class that misses the target after MOST_WALKS
walks is searched without hashing: all its windows are verified.

Before a window is embedded its words are counted: a stretch that holds an item of n words with d edits has at least
n - d words of the class's items among n + d. Nothing that a verification could pass is lost by this.

Items of fewer words than allow an edit (under five, at similarity 0.8) have to occur as they are, and are looked up by a hash
of all their words.

The items are broadcast in blocks of at most `block_words` words, however many there are; documents are read
once per block, never shuffled, and a document's rows never leave their task.

Edge cases. Null and empty texts hold nothing and items without words are never held. Items of fewer than
`least_words` words (default 1) are not searched: a benchmark with one-word items marks every document that has the word. Repeated
documents give repeated rows; repeated items are found under each of their ids. Rows with a null id are searched and reported
as null. Empty tables give no rows; other columns are ignored.
"""

from __future__ import annotations

import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import by_value, small_batches

by_value(__name__)

WORD = re.compile(r"\w+")
FOUND = "doc_id long, item_id long, distance int, item_words int, first_word int, last_word int, passages int, recall double"
SHIFT = np.uint64(0x9E3779B97F4A7C15)
PIECE = 48
STEPS = 64
SAMPLES = 32
MOST_WALKS = 64
TABLE = 1 << 15


def edits_allowed(n: int, similarity: float) -> int:
    return int((1 - similarity) * n + 1e-9)


def walk_bits(walk: int, vocabulary: int) -> np.ndarray:
    """For each word, its bits at all steps of a walk; the same wherever they are drawn."""
    return np.random.default_rng([11, walk]).integers(0, 1 << 64, vocabulary + 1, dtype=np.uint64)


def take_walk(words: np.ndarray, bits: np.ndarray, starts: np.ndarray, steps: int) -> np.ndarray:
    """(steps, starts): the word read at every step of a walk. bits: those of each word of words, which must reach
    steps beyond every start."""
    at, out = starts.copy(), np.empty((steps, len(starts)), words.dtype)
    for step in range(steps):
        out[step] = words[at]
        at += ((bits[at] >> np.uint64(step)) & np.uint64(1)).astype(at.dtype)
    return out


def scramble(h: np.ndarray, word: np.ndarray) -> np.ndarray:
    h = (h + word.astype(np.uint64) + np.uint64(1)) * SHIFT
    return h ^ (h >> np.uint64(29))


class SizeClass:
    """Pieces of about one length: rows (item, offset in it, words). Their walks and hash tables, or exact."""

    def __init__(self, pieces: list[tuple[int, int, np.ndarray]], vocabulary: int, similarity: float, recall: float, seed: int) -> None:
        self.items, self.offsets = (np.array([p[k] for p in pieces]) for k in (0, 1))
        self.words = [p[2] for p in pieces]
        sizes = np.array([len(w) for w in self.words])
        self.steps = int(min(STEPS, sizes.min()))
        self.needs = sorted({(int(n), edits_allowed(int(n), similarity)) for n in sizes})
        self.vocabulary, self.walks = vocabulary, 0
        width = min(self.steps, 2 + int(np.ceil(np.log(max(2, len(pieces))) / np.log(64))))
        rng = np.random.default_rng(seed)
        self.samples: list[np.ndarray] = []
        trial, starts, of = self.trials(similarity, rng)
        own, begin = self.laid_out()
        caught = np.zeros(of.max() + 1, bool)
        self.recall = 0.0
        while self.recall < recall and self.walks < MOST_WALKS:
            bits = walk_bits(self.walks, vocabulary)
            self.samples.append(np.sort(np.argsort(rng.random((SAMPLES, self.steps)), axis=1)[:, :width], axis=1))
            same = take_walk(trial, bits[trial], starts, self.steps) == take_walk(own, bits[own], begin, self.steps)[:, of % len(pieces)]
            for sample in self.samples[-1]:
                caught[of[same[sample].all(0)]] = True
            self.walks += 1
            self.recall = float(caught.mean())
        self.exact = self.recall < recall

    def laid_out(self) -> tuple[np.ndarray, np.ndarray]:
        """All pieces one after the other, and where each begins."""
        gap = np.zeros(STEPS, np.int32)
        return np.concatenate([x for w in self.words for x in (w, gap)]), np.cumsum([0, *(len(w) + STEPS for w in self.words[:-1])])

    def trials(self, similarity: float, rng: np.random.Generator, times: int = 800) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Edited pieces among foreign words: (words, starts of all windows that may hold one, trial of each start).

        Trial k edits piece k mod the number of pieces, as often as allowed: every other one in scattered places, the
        others in one stretch.
        """
        texts, starts, of, size = [], [], [], 0
        for k in range(times):
            piece = self.words[k % len(self.words)]
            w, d = piece.tolist(), edits_allowed(len(piece), similarity)
            if k // len(self.words) % 2 if len(self.words) < times // 2 else k % 2:
                at, kind = int(rng.integers(0, len(w) - d + 1)), int(rng.integers(0, 3))
                w[at : at + (kind != 0) * d] = [0] * ((kind != 1) * d)
            else:
                for _ in range(d):
                    at, kind = int(rng.integers(0, max(1, len(w)))), int(rng.integers(0, 3))
                    w[at : at + (kind != 0)] = [0] * (kind != 1)
            texts += [0] * d + w + [0] * (d + 2 * STEPS)
            starts += range(size, size + 2 * d + 1)
            of += [k] * (2 * d + 1)
            size = len(texts)
        return np.array(texts, np.int32), np.array(starts, np.int64), np.array(of)

    def prepare(self) -> None:
        """Hash tables, and for each step of each walk the words that a piece has there; built where they are used."""
        self.keys, self.read = [], []
        own, begin = self.laid_out()
        self.member = np.zeros(self.vocabulary + 1, bool)
        self.member[np.concatenate(self.words)] = True
        for walk in range(0 if self.exact else self.walks):
            bits = walk_bits(walk, self.vocabulary)
            steps = take_walk(own, bits[own], begin, self.steps)
            read = np.zeros((self.steps, TABLE), bool)
            read[np.arange(self.steps)[:, None], steps & (TABLE - 1)] = True
            keys = []
            for sample in self.samples[walk]:
                row = self.key(steps, sample, np.arange(len(self.items)))
                order = np.argsort(row)
                keys.append((row[order], order))
            self.read.append(read)
            self.keys.append(keys)

    @staticmethod
    def key(steps: np.ndarray, sample: np.ndarray, at: np.ndarray) -> np.ndarray:
        h = np.zeros(len(at), np.uint64)
        for step in sample:
            h = scramble(h, steps[step, at])
        return h

    def windows(self, words: np.ndarray, n: int) -> np.ndarray:
        """The starts, of the first n words, whose words could hold a piece: enough of them are words of the class."""
        ok = np.zeros(n, bool)
        known = np.concatenate([np.zeros(1, np.int32), np.cumsum(self.member[words], dtype=np.int32)])
        for size, d in self.needs:
            ok |= known[size + d : size + d + n] - known[:n] >= size - d
        return np.flatnonzero(ok)

    def lookup(self, words: np.ndarray, bits: list[np.ndarray], starts: np.ndarray, block: int = 1 << 15) -> tuple[np.ndarray, np.ndarray]:
        """(start, piece) pairs that share a key."""
        if self.exact:  # one start in each stretch as long as the edits allowed, as a verification looks that far
            far = max(1, self.needs[0][1])
            starts = starts[np.diff(starts // far, prepend=-1) > 0]
            return np.repeat(starts, len(self.items)), np.tile(np.arange(len(self.items)), len(starts))
        found = [np.empty(0, np.int64)]
        for lo in range(0, len(starts), block):
            some = starts[lo : lo + block]
            for walk in range(self.walks):
                steps = take_walk(words, bits[walk], some, self.steps)
                fits = np.stack([self.read[walk][k][row & (TABLE - 1)] for k, row in enumerate(steps)])
                for sample, (keys, order) in zip(self.samples[walk], self.keys[walk], strict=True):
                    at = np.flatnonzero(fits[sample].all(0))
                    if not len(at):
                        continue
                    row = self.key(steps, sample, at)
                    first, last = np.searchsorted(keys, row, "left"), np.searchsorted(keys, row, "right")
                    n = last - first
                    inside = np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n)
                    found.append(np.repeat(some[at], n) * len(self.items) + order[np.repeat(first, n) + inside])
        both = np.unique(np.concatenate(found))
        return both // len(self.items), both % len(self.items)


class Index:
    """Everything that is broadcast for a block of items."""

    def __init__(self, items: list[tuple[int, list[str]]], similarity: float, recall: float, seed: int = 7) -> None:
        self.similarity = similarity
        self.words = {w: k + 1 for k, w in enumerate(sorted({w for _, ws in items for w in ws}))}
        self.items = [(i, np.array([self.words[w] for w in ws], np.int32)) for i, ws in items]
        self.allowed = [edits_allowed(len(w), similarity) for _, w in self.items]
        self.classes: list[SizeClass] = []
        self.short: dict[int, dict[int, list[int]]] = {}
        pieces = []
        for k, (_, w) in enumerate(self.items):
            if len(w) < 5 and not self.allowed[k]:
                self.short.setdefault(len(w), {}).setdefault(int(self.grams(w, len(w))[0]), []).append(k)
                continue
            parts = max(1, round(len(w) / PIECE))
            cuts = [len(w) * x // parts for x in range(parts + 1)]
            pieces += [(k, a, w[a:b]) for a, b in zip(cuts, cuts[1:], strict=False)]
        pieces.sort(key=lambda p: len(p[2]))
        while pieces:
            limit = len(pieces[0][2]) * 5 // 4
            part = [p for p in pieces if len(p[2]) <= limit]
            pieces = pieces[len(part) :]
            self.classes.append(SizeClass(part, len(self.words), similarity, recall, seed + len(self.classes)))
        self.recalls = [1.0] * len(self.items)
        for group in self.classes:
            for k in group.items.tolist():
                self.recalls[k] = min(self.recalls[k], 1.0 if group.exact else group.recall)

    @staticmethod
    def grams(w: np.ndarray, size: int) -> np.ndarray:
        h = np.zeros(len(w) - size + 1, np.uint64)
        for k in range(size):
            h = scramble(h, w[k : len(w) - size + 1 + k])
        return h

    def prepare(self) -> None:
        for group in self.classes:
            group.prepare()
        self.bags = [np.unique(w, return_counts=True) for _, w in self.items]
        self.bits = [walk_bits(k, len(self.words)) for k in range(max((0 if g.exact else g.walks for g in self.classes), default=0))]

    def search(self, texts: list[np.ndarray], block: int = 1 << 18) -> Iterator[tuple[int, int, int, int, int, int]]:
        """(text, item, distance, first word, last word, passages) for every item that a text holds."""
        gap = np.zeros(2 * STEPS, np.int32)
        whole = np.concatenate([x for w in texts for x in (w, gap)])
        ends = np.cumsum([len(w) + len(gap) for w in texts]) - len(gap)
        found = [np.empty((3, 0), np.int64)]  # window, offset of the piece, item
        for size, table in self.short.items():
            keys = np.sort(np.array(list(table), np.uint64))
            grams = self.grams(whole, size)
            at = np.flatnonzero(keys[np.minimum(np.searchsorted(keys, grams), len(keys) - 1)] == grams)
            if hits := [(x, 0, k) for x in at.tolist() for k in table[int(grams[x])]]:
                found.append(np.array(hits, np.int64).T)
        for lo in range(0, len(whole) - len(gap) if self.classes else 0, block):
            n = min(block, len(whole) - len(gap) - lo)
            words = whole[lo : lo + n + len(gap)]
            bits: list[np.ndarray] = []
            for group in self.classes:
                starts = group.windows(words, n)
                if not len(starts):
                    continue
                bits = bits or [b[words] for b in self.bits]
                at, piece = group.lookup(words, bits, starts)
                found.append(np.stack([at + lo, group.offsets[piece], group.items[piece]]))
        window, offset, item = self.likely(whole, np.concatenate(found, axis=1))
        text = np.searchsorted(ends, window, "right")  # a window between two texts belongs to the later one
        place = window - offset - np.concatenate([[0], ends[:-1] + len(gap), [0]])[text]
        keep = text < len(texts)
        order = np.lexsort((place[keep], item[keep], text[keep]))
        text, item, place = (x[keep][order] for x in (text, item, place))
        edge = np.flatnonzero(np.diff(item, prepend=-1).astype(bool) | np.diff(text, prepend=-1).astype(bool)).tolist()
        for lo, hi in zip(edge, [*edge[1:], len(place)], strict=False):
            t, k = int(text[lo]), int(item[lo])
            if best := self.verified(texts[t], k, np.unique(place[lo:hi])):
                yield (t, k, *best)

    def likely(self, whole: np.ndarray, found: np.ndarray, cells: int = 1 << 21) -> np.ndarray:
        """Those candidates about which enough words of their item stand for a verification to pass."""
        found = found[:, np.argsort(found[2], kind="stable")]
        edge = np.flatnonzero(np.diff(found[2], prepend=-1))
        keep = np.zeros(found.shape[1], bool)
        member = np.zeros(len(self.words) + 1, bool)
        for lo, hi in zip(edge.tolist(), [*edge[1:].tolist(), found.shape[1]], strict=False):
            target, allowed = self.items[found[2, lo]][1], self.allowed[found[2, lo]]
            member[target] = True
            around = np.arange(-2 * allowed, len(target) + 2 * allowed)
            for k in range(lo, hi, rows := max(1, cells // len(around))):
                base = found[0, k : min(hi, k + rows)] - found[1, k : min(hi, k + rows)]
                near = np.clip(base[:, None] + around, 0, len(whole) - 1)
                keep[k : k + len(base)] = member[whole[near]].sum(1) >= len(target) - allowed
            member[target] = False
        return found[:, keep]

    def verified(self, w: np.ndarray, number: int, places: np.ndarray) -> tuple[int, int, int, int] | None:
        """(distance, first word, last word, passages) if a stretch about one of these places is close enough."""
        target, allowed = self.items[number][1], self.allowed[number]
        runs = np.split(places, np.flatnonzero(np.diff(places) > len(target)) + 1)
        held = {found for run in runs if (found := self.verify(w, target, self.bags[number], allowed, int(run[0]) - allowed, int(run[-1]) + allowed))}
        return (*min(held), len(held)) if held else None

    @staticmethod
    def verify(w: np.ndarray, target: np.ndarray, bag: tuple[np.ndarray, np.ndarray], allowed: int, first: int, last: int) -> tuple[int, int, int] | None:
        """(distance, first word, last word) of the best stretch about these starts, if it is close enough."""
        lo = max(0, first - allowed)
        part = w[lo : last + len(target) + 2 * allowed]
        words, needed = bag
        at = np.minimum(np.searchsorted(words, part), len(words) - 1)
        if np.minimum(needed, np.bincount(at[words[at] == part], minlength=len(words))).sum() < len(target) - allowed:
            return None
        n = len(part) + 1
        step = np.arange(n)
        cost, origin = np.zeros(n, np.int64), step.copy()
        for word in target.tolist():
            over = cost + 1
            differ = np.empty(n, np.int64)
            differ[0], differ[1:] = n + len(target), cost[:-1] + (part != word)
            back = np.where(differ <= over, np.concatenate([origin[:1], origin[:-1]]), origin)
            best = np.minimum(over, differ)
            slope = (best - step) * n + step
            least = np.minimum.accumulate(slope)
            source = least % n
            cost, origin = best[source] + step - source, back[source]
        end = int(np.argmin(cost))
        if cost[end] > allowed:
            return None
        return int(cost[end]), lo + int(origin[end]), lo + end


def find_items(held: object, most: int = 1 << 18):
    """(doc_id, text) -> FOUND. Texts are searched together, about `most` words at a time."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        index = Index.__new__(Index)
        index.__dict__.update(held.value[0])
        index.classes = [SizeClass.__new__(SizeClass) for _ in held.value[1]]
        for group, state in zip(index.classes, held.value[1], strict=True):
            group.__dict__.update(state)
        index.prepare()

        class Known(dict):
            def __missing__(self, _: str) -> int:
                return 0

        known = Known(index.words)

        def found(ids: list, texts: list[np.ndarray]) -> pa.RecordBatch:
            out = [(ids[t], index.items[k][0], distance, len(index.items[k][1]), first, last, passages, index.recalls[k]) for t, k, distance, first, last, passages in index.search(texts)]
            cols = list(zip(*out, strict=True)) or [[]] * 8
            kinds = (pa.int64(), pa.int64(), *[pa.int32()] * 5, pa.float64())
            return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, kinds, strict=True)], ["doc_id", "item_id", "distance", "item_words", "first_word", "last_word", "passages", "recall"])

        ids, texts, size = [], [], 0
        for batch in batches:
            for doc_id, text in zip(batch.column("doc_id"), batch.column("text"), strict=True):
                words = WORD.findall((text.as_py() or "").lower())
                if not words:
                    continue
                ids.append(doc_id.as_py())
                texts.append(np.fromiter(map(known.__getitem__, words), np.int32, len(words)))
                size += len(words)
                if size > most:
                    yield found(ids, texts)
                    ids, texts, size = [], [], 0
        if texts:
            yield found(ids, texts)

    return run


def contamination(
    docs: DataFrame,
    benchmark: DataFrame,
    *,
    doc_id: str = "doc_id",
    text: str = "text",
    item_id: str = "item_id",
    item_text: str = "text",
    similarity: float = 0.8,
    recall: float = 0.995,
    least_words: int = 1,
    block_words: int = 500_000,
) -> DataFrame:
    """FOUND: one row per document and item that it holds; words are counted from 0, last_word is past the end, recall
    is what the search measured for items of that length."""
    spark = docs.sparkSession
    rows = small_batches(docs).select(F.col(doc_id).cast("long").alias("doc_id"), F.col(text).alias("text"))
    items = benchmark.where(F.col(item_text).isNotNull()).select(F.col(item_id).cast("long").alias("item_id"), F.col(item_text).alias("text"))
    octets = items.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    blocks = max(1, -(-octets // (2 * block_words)))
    found = spark.createDataFrame([], FOUND)
    for block in range(blocks):
        part = items.where(F.pmod(F.xxhash64("item_id", "text"), F.lit(blocks)) == block).orderBy("item_id", "text").collect()
        words = [(r.item_id, ws) for r in part if len(ws := WORD.findall(r.text.lower())) >= least_words]
        if not words:
            continue
        index = Index(words, similarity, recall)
        state = dict(index.__dict__)
        groups = [g.__dict__ for g in state.pop("classes")]
        held = spark.sparkContext.broadcast((state, groups))
        found = found.unionByName(rows.mapInArrow(find_items(held), FOUND))
    return found


def contamination_query(docs: DataFrame, benchmark: DataFrame) -> DataFrame:
    """One row per contaminated document and item: doc_id, item_id, distance, similarity, word span, passages, recall."""
    found = contamination(docs, benchmark)
    return found.withColumn("similarity", F.round(1 - F.col("distance") / F.col("item_words"), 6))


def keep_clean(docs: DataFrame, benchmark: DataFrame) -> DataFrame:
    """Drop documents that hold a benchmark item; all columns stay. Rows with a null id go by their text alone."""
    numbered = docs.withColumn("_key", F.xxhash64("doc_id", "text"))
    bad = contamination(numbered, benchmark, doc_id="_key").select(F.col("doc_id").alias("_key")).distinct()
    return numbered.join(bad, "_key", "left_anti").drop("_key")
