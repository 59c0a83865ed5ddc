"""Removal of repeated byte strings by suffix sorting.

Every byte of a text that lies in a string of `length` bytes which also starts earlier (in a document with a
smaller id, or earlier in the same document) is removed. Strings overlap freely, do not cross documents, and
are judged on the input.

Finding candidates. Each window of `length` bytes names one anchor: the leftmost smallest hash among the grams
that it holds. Equal windows name the same anchor at the same place, so only the windows around an anchor that
occurs more than once can repeat. Runs of windows with one anchor form an occurrence; occurrences of the same
anchor with equal bytes around them form a class, of which all but the first repeat as a whole.

Sorting. What is left are the first members of anchors with several classes: the edges of shared passages. All
suffixes that start in their windows are sorted to depth `length`: after a bucket sort by the leading symbols, a multikey
quicksort splits every group three ways about a pivot symbol, down to a shallow depth (a symbol is eight bytes);
the groups that still tie go to blind tries, whose branches look at one byte each and whose leaves hold equal strings. In a
leaf with several members all but the first repeat.

Occurrences of one anchor number as many as there are documents, so nothing gathers an anchor in one task:
anchors are dealt out by ranges of (anchor, class), whose edges count as shared; classes are thinned inside
each batch before they move; and an anchor with more than `split_above` classes sends its suffixes one by one, dealt out by
their own bytes, with equal ones of a task put together first. All are sorted in the same way. By default an anchor is
split from a thousandth of all classes on, which is what makes a task stand out, or from 50,000, what a task should hold.

Edge cases. A null text is empty; a text shorter than `length` keeps all its bytes. Rows with one id and the
same text are one document: both keep what the one keeps. Rows with one id and different texts are compared by
position, and are dealt out and joined as different documents. Rows with a null id come before all ids. Other columns are
ignored; an empty table gives no rows.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import by_value, cut, lean, partitions, small_batches, text_octets

by_value(__name__)

GRAM = 32
CHUNK = 1 << 19
FIRST = -(1 << 63)
ANCHORS = "anchor long, class long, doc long, version long, start long, lead int, windows int, whole boolean"
COVER = "doc long, version long, lo long, hi long"
PIECES = "part long, doc long, version long, start long, bytes binary"


def mix(x: np.ndarray) -> np.ndarray:
    """Scramble 64-bit values (public splitmix finaliser)."""
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


BYTE = mix(np.arange(1, 257, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15))
BASE = int(mix(np.array([77], np.uint64))[0]) | 1
UNBASE = pow(BASE, -1, 1 << 64)


def powers(base: int, n: int) -> np.ndarray:
    out = np.full(n, base, np.uint64)
    out[:1] = 1
    return np.cumprod(out)


def gram_hashes(symbols: np.ndarray) -> np.ndarray:
    """Hashes of all runs of GRAM symbols, built by doubling."""
    h, width, step = symbols, 1, BASE
    while width < GRAM:
        h = h[:-width] * np.uint64(step) + h[width:]
        step, width = step * step % (1 << 64), 2 * width
    return mix(h)


def sliding_least(x: np.ndarray, width: int) -> np.ndarray:
    reach = 1
    while 2 * reach <= width:
        x = np.minimum(x[:-reach], x[reach:])
        reach *= 2
    return np.minimum(x[: len(x) - (width - reach)], x[width - reach :]) if width > reach else x


def occurrences(data: np.ndarray, valid: np.ndarray, length: int) -> tuple[np.ndarray, ...]:
    """Runs of windows with one anchor: (anchor hash, class hash, first window, anchor place - first window, windows).

    data: bytes of up to CHUNK windows and what they reach; valid: whether a window may start at a byte.
    """
    symbols = BYTE[data]
    grams = gram_hashes(symbols)
    low = np.uint64((1 << 20) - 1)
    ranked = (grams & ~low) | np.arange(len(grams), dtype=np.uint64)
    place = (sliding_least(ranked, length - GRAM + 1) & low).astype(np.int64)
    place = np.where(valid[: len(place)], place, -1)
    change = np.ones(len(place), bool)
    change[1:] = place[1:] != place[:-1]
    starts = np.flatnonzero(change)
    ends = np.append(starts[1:], len(place)) - 1
    keep = place[starts] >= 0
    starts, ends = starts[keep], ends[keep]
    at = place[starts]
    sums = np.concatenate([np.zeros(1, np.uint64), np.cumsum(symbols * powers(BASE, len(symbols)))])
    back = powers(UNBASE, len(symbols))
    around = (sums[ends + length] - sums[starts]) * back[starts]
    lead = at - starts
    tag = np.uint64(257) * lead.astype(np.uint64) + (ends - starts).astype(np.uint64)
    return grams[at], mix(around ^ mix(tag)), starts, lead, ends - starts + 1


def anchors_of(texts: list[bytes], docs: np.ndarray, versions: np.ndarray, length: int) -> dict[str, np.ndarray]:
    """All occurrences in some texts; of equal occurrences, all but the first are marked whole."""
    found: list[tuple[np.ndarray, ...]] = []

    def take(part: list[tuple[int, int, bytes]]) -> None:
        """part: (row, offset of the piece in its text, piece)."""
        data = np.frombuffer(b"".join(p for _, _, p in part), np.uint8)
        sizes = np.array([len(p) for _, _, p in part])
        begin = np.cumsum(sizes) - sizes
        ends = begin + sizes
        fence = np.zeros(len(data) + 1, np.int32)
        np.add.at(fence, np.maximum(ends - length + 1, begin), 1)
        np.add.at(fence, ends, -1)
        valid = np.cumsum(fence[:-1]) == 0
        h, c, s, lead, n = occurrences(data, valid, length)
        piece = np.searchsorted(begin, s, "right") - 1
        row = np.array([r for r, _, _ in part])[piece]
        offset = np.array([o for _, o, _ in part])[piece]
        found.append((h, c, row, s - begin[piece] + offset, lead, n))

    held, size = [], 0
    for row, text in enumerate(texts):
        if len(text) < length:
            continue
        for offset in range(0, len(text) - length + 1, CHUNK):
            piece = text[offset : offset + CHUNK + length - 1]
            if held and size + len(piece) > CHUNK + length:
                take(held)
                held, size = [], 0
            held.append((row, offset, piece))
            size += len(piece)
    if held:
        take(held)
    if not found:
        return {}
    h, c, row, start, lead, n = (np.concatenate(x) for x in zip(*found, strict=True))
    doc, version = docs[row], versions[row]
    order = np.lexsort((start, doc, c, h))
    h, c, doc, version, start, lead, n = (x[order] for x in (h, c, doc, version, start, lead, n))
    again = np.zeros(len(h), bool)
    again[1:] = (h[1:] == h[:-1]) & (c[1:] == c[:-1])
    first = np.maximum.accumulate(np.where(again, 0, np.arange(len(h))))
    whole = again & ((doc != doc[first]) | (start != start[first]))
    keep = whole | ~again | (version != version[first])
    spread = np.where(whole, mix(h ^ start.astype(np.uint64) ^ (doc.view(np.uint64) << np.uint64(20))), h)
    out = {"anchor": spread.view(np.int64), "class": c.view(np.int64), "doc": doc, "version": version, "start": start, "lead": lead.astype(np.int32), "windows": n.astype(np.int32), "whole": whole}
    return {k: v[keep] for k, v in out.items()}


def find_anchors(length: int):
    """(doc, version, text) -> ANCHORS."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            column = batch.column("text")
            doc, version = (batch.column(c).to_numpy(zero_copy_only=False) for c in ("doc", "version"))
            held, size, first = [], 0, 0
            for k in range(len(column) + 1):
                if k == len(column) or size > 8 * CHUNK:
                    if out := anchors_of(held, doc[first:k], version[first:k], length):
                        yield pa.RecordBatch.from_pydict(out)
                    held, size, first = [], 0, k
                if k < len(column):
                    held.append((column[k].as_py() or "").encode())
                    size += len(held[-1])

    return run


def sort_out_classes(length: int, most: int = 1 << 20):
    """ANCHORS sorted by (anchor, class, doc, start) -> COVER rows, and as lo < 0 what has to be sorted.

    A row (doc, version, -1 - start, windows << 8 | lead) asks for the suffixes of that occurrence.
    """

    def judge(rows: dict[str, np.ndarray], shared: np.ndarray) -> pa.RecordBatch:
        """shared: whether a row's anchor is known to have other classes."""
        n = len(rows["doc"])
        same = np.zeros(n, bool)
        same[1:] = (rows["anchor"][1:] == rows["anchor"][:-1]) & (rows["class"][1:] == rows["class"][:-1]) & ~rows["whole"][1:] & ~rows["whole"][:-1]
        first = np.maximum.accumulate(np.where(same, 0, np.arange(n)))
        repeat = rows["whole"] | (same & ((rows["doc"] != rows["doc"][first]) | (rows["start"] != rows["start"][first])))
        ask = ~repeat & shared
        take = repeat | ask
        start, windows, lead = (rows[c].astype(np.int64) for c in ("start", "windows", "lead"))
        lo = np.where(ask, -1 - start, start)
        hi = np.where(ask, windows << 8 | lead, start + windows - 1 + length)
        return pa.RecordBatch.from_pydict({"doc": rows["doc"][take], "version": rows["version"][take], "lo": lo[take], "hi": hi[take]})

    def several(rows: dict[str, np.ndarray]) -> np.ndarray:
        """Whether each row's anchor has rows of more than one class."""
        new = np.ones(len(rows["doc"]), bool)
        new[1:] = rows["anchor"][1:] != rows["anchor"][:-1]
        starts = np.flatnonzero(new)
        lead = np.repeat(rows["class"][starts], np.diff(np.append(starts, len(new))))
        return np.repeat(np.logical_or.reduceat(rows["class"] != lead, starts), np.diff(np.append(starts, len(new))))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict[str, np.ndarray] | None = None
        edge, cut_open = True, False  # whether the first anchor held may go on in the range before
        for batch in batches:
            rows = {c: batch.column(c).to_numpy(zero_copy_only=False) for c in batch.schema.names}
            if not len(rows["doc"]):
                continue
            held = rows if held is None else {c: np.concatenate([held[c], rows[c]]) for c in rows}
            last = int(np.searchsorted(held["anchor"], held["anchor"][-1], "left"))
            if last == 0 and len(held["doc"]) > most:  # one anchor fills it: hold back the last class only
                last = int(np.flatnonzero(held["class"] != held["class"][-1])[-1]) + 1 if (held["class"] != held["class"][-1]).any() else 0
                cut_open = True
            if last:
                part = {c: x[:last] for c, x in held.items()}
                shared = several(part)
                if edge or cut_open:
                    shared |= part["anchor"] == part["anchor"][0]
                    if cut_open:
                        shared |= part["anchor"] == part["anchor"][-1]
                yield judge(part, shared)
                edge = cut_open = cut_open and held["anchor"][last] == held["anchor"][last - 1]
                held = {c: x[last:] for c, x in held.items()}
        if held is not None and len(held["doc"]):
            shared = several(held) | (held["anchor"] == held["anchor"][-1])
            if edge or cut_open:
                shared |= held["anchor"] == held["anchor"][0]
            yield judge(held, shared)

    return run


def eight_bytes(data: np.ndarray) -> np.ndarray:
    """At every place, the next eight bytes as one big-endian number."""
    h, shift = data.astype(np.uint64), 8
    reach = 1
    while reach < 8:
        h = (h[:-reach] << np.uint64(shift)) | h[reach:]
        reach, shift = 2 * reach, 2 * shift
    return h


def open_groups(group: np.ndarray) -> np.ndarray:
    """Rows, of sorted group numbers, whose group has more than one row."""
    new = np.ones(len(group), bool)
    new[1:] = group[1:] != group[:-1]
    alone = new.copy()
    alone[:-1] &= new[1:]
    return np.flatnonzero(~alone)


def number(*keys: np.ndarray) -> np.ndarray:
    new = np.zeros(len(keys[0]), bool)
    for k in keys:
        new[1:] |= k[1:] != k[:-1]
    return np.cumsum(new)


def quicksorted(words: np.ndarray, places: np.ndarray, least: int) -> tuple[np.ndarray, np.ndarray]:
    """(rows, group): the suffixes that share their first `least` bytes with another, equal ones together, in order.

    words: at every place the symbol of eight bytes that starts there. All open groups are split at once: each into
    the suffixes whose next symbol is below, at and above that of a pivot; only the middle part goes deeper.
    """
    rows = np.argsort(words[places], kind="stable")
    group = number(words[places[rows]])
    keep = open_groups(group)
    rows, group = rows[keep], group[keep]
    depth = np.full(len(rows), 8)
    done: list[tuple[np.ndarray, np.ndarray]] = []
    base = 0
    while len(rows):
        if (deep := depth >= least).any():
            done.append((rows[deep], base + group[deep]))
            base += int(group[-1]) + 1
            rows, group, depth = rows[~deep], group[~deep], depth[~deep]
            continue
        symbol = words[places[rows] + depth]
        starts = np.flatnonzero(np.diff(group, prepend=-1))
        sizes = np.diff(starts, append=len(rows))
        pivot = np.repeat(symbol[starts + sizes // 2], sizes)
        side = 3 * group + 1 + (symbol > pivot) - (symbol < pivot)
        order = np.argsort(side, kind="stable")
        rows, depth = rows[order], depth[order] + 8 * (side[order] % 3 == 1)
        group = number(side[order])
        keep = open_groups(group)
        rows, group, depth = rows[keep], group[keep], depth[keep]
    if not done:
        return np.empty(0, np.int64), np.empty(0, np.int64)
    return np.concatenate([r for r, _ in done]), np.concatenate([g for _, g in done])


def blind_trie(text: bytes, places: list[int], depth: int, length: int) -> list[list[int]]:
    """The leaves of a blind trie over the strings text[p : p + length], which share their first depth bytes: in each
    the numbers of equal strings.

    A branch looks at one byte and skips all before it, so a string first goes down to some leaf, is compared with that,
    and then gets its own branch at the first byte that differs.
    """
    leaves = [[0]]
    root: int | list = 0  # a leaf's number, or [the byte that is looked at, children]
    for k in range(1, len(places)):
        p, node = places[k], root
        while type(node) is list:
            children = node[1]
            node = children.get(text[p + node[0]])
            if node is None:
                node = next(iter(children.values()))
        q = places[leaves[node][0]]
        mine, other = text[p + depth : p + length], text[q + depth : q + length]
        if mine == other:
            leaves[node].append(k)
            continue
        differ = length - ((int.from_bytes(mine) ^ int.from_bytes(other)).bit_length() + 7) // 8
        above, node = None, root
        while type(node) is list and node[0] < differ:
            above, node = node, node[1][text[p + node[0]]]
        if type(node) is list and node[0] == differ:
            node[1][text[p + differ]] = len(leaves)
        else:
            made = [differ, {text[q + differ]: node, text[p + differ]: len(leaves)}]
            if above is None:
                root = made
            else:
                above[1][text[p + above[0]]] = made
        leaves.append([k])
    return leaves


def equal_suffixes(data: np.ndarray, places: np.ndarray, length: int, shallow: int = 32) -> tuple[np.ndarray, np.ndarray]:
    """(suffix, group) for all suffixes that share their first `length` bytes with another one.

    data: bytes; places: where each suffix starts, at least `length` bytes before the end. Shallow sorting goes down
    to `shallow` bytes; each group that still ties becomes a blind trie.
    """
    shallow = max(8, min(shallow, length) // 8 * 8)
    rows, group = quicksorted(eight_bytes(data), places, shallow)
    text, at, all_rows = data.tobytes(), places[rows].tolist(), rows.tolist()
    edge = np.flatnonzero(np.diff(group, prepend=-1)).tolist()
    suffixes, groups, n = [], [], 0
    for lo, hi in zip(edge, [*edge[1:], len(all_rows)], strict=False):
        for leaf in blind_trie(text, at[lo:hi], shallow, length):
            if len(leaf) > 1:
                suffixes += [all_rows[lo + k] for k in leaf]
                groups += [n] * len(leaf)
                n += 1
    return np.array(suffixes, np.int64), np.array(groups, np.int64)


def spans(doc: np.ndarray, version: np.ndarray, start: np.ndarray, length: int) -> pa.RecordBatch:
    """Starts of repeating windows -> COVER rows, runs of starts together."""
    order = np.lexsort((start, version, doc))
    doc, version, start = doc[order], version[order], start[order]
    new = np.ones(len(start), bool)
    new[1:] = (doc[1:] != doc[:-1]) | (version[1:] != version[:-1]) | (start[1:] > start[:-1] + 1)
    at = np.flatnonzero(new)
    last = start[np.append(at[1:], len(start)) - 1] if len(at) else start
    return pa.RecordBatch.from_pydict({"doc": doc[at], "version": version[at], "lo": start[at], "hi": last + length})


def sort_suffixes(length: int, chunk: int = 1 << 20):
    """PIECES with those of a part together -> COVER rows."""

    def repeated(rows: list[tuple]) -> pa.RecordBatch:
        data = np.frombuffer(b"".join(r[4] for r in rows), np.uint8)
        sizes = np.array([len(r[4]) for r in rows])
        windows = sizes - length + 1
        begin = np.cumsum(sizes) - sizes
        row = np.repeat(np.arange(len(rows)), windows)
        inside = np.arange(len(row)) - np.repeat(np.cumsum(windows) - windows, windows)
        suffix, group = equal_suffixes(data, begin[row] + inside, length)
        doc, version, start = (np.array([r[k] for r in rows])[row[suffix]] for k in (1, 2, 3))
        start = start + inside[suffix]
        order = np.lexsort((start, doc, group))
        doc, version, start, group = doc[order], version[order], start[order], group[order]
        new = np.ones(len(group), bool)
        new[1:] = group[1:] != group[:-1]
        first = np.maximum.accumulate(np.where(new, np.arange(len(group)), 0))
        later = (doc != doc[first]) | (start != start[first])
        return spans(doc[later], version[later], start[later], length)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[tuple] = []
        size = 0
        for batch in batches:
            for r in zip(*(batch.column(c).to_pylist() for c in ("part", "doc", "version", "start", "bytes")), strict=True):
                if size > chunk and r[0] != held[-1][0]:
                    yield repeated(held)
                    held, size = [], 0
                held.append(r)
                size += len(r[4])
        if held:
            yield repeated(held)

    return run


def cut_out(length: int):
    """(doc, version, text, asks) -> PIECES: the bytes around each occurrence that has to be sorted; part is its anchor."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out: list[tuple] = []
            for doc, text, version, asks in zip(batch.column("doc").to_pylist(), batch.column("text"), batch.column("version").to_pylist(), batch.column("asks"), strict=True):
                whole = (text.as_py() or "").encode()
                for ask in asks.as_py():
                    start, windows, lead = -1 - ask["lo"], ask["hi"] >> 8, ask["hi"] & 255
                    piece = whole[start : start + windows - 1 + length]
                    out.append((xxhash.xxh64_intdigest(piece[lead : lead + GRAM]) - (1 << 63), doc, version, start, piece))
            yield pieces_of(out)

    return run


def pieces_of(rows: list[tuple]) -> pa.RecordBatch:
    cols = list(zip(*rows, strict=True)) or [[]] * 5
    return pa.RecordBatch.from_arrays([pa.array(cols[k], t) for k, t in enumerate((*[pa.int64()] * 4, pa.binary()))], ["part", "doc", "version", "start", "bytes"])


def split_up(length: int, most: int = 50_000):
    """PIECES of over-full anchors -> pieces of one suffix each, whose part is told by its bytes. Of equal suffixes (among
    `most` different ones at a time) only the first goes on as a piece; the others come out as covers: no bytes, and part is
    where they end."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        first: dict[bytes, tuple[int, int, int]] = {}
        name = lambda suffix: xxhash.xxh64_intdigest(suffix) - (1 << 63)
        for batch in batches:
            out: list[tuple] = []
            for doc, version, start, piece in zip(*(batch.column(c).to_pylist() for c in ("doc", "version", "start", "bytes")), strict=True):
                for k in range(len(piece) - length + 1):
                    me, suffix = (doc, start + k, version), piece[k : k + length]
                    before = first.setdefault(suffix, me)
                    if before[:2] > me[:2]:
                        first[suffix], before, me = me, me, before
                    if before[:2] != me[:2]:
                        out.append((me[1] + length, me[0], me[2], me[1], None))
                    elif before != me:  # another text under the same id; it needs its own verdict
                        out.append((name(suffix), me[0], me[2], me[1], suffix))
            if len(first) > most:
                out += [(name(x), doc, version, start, x) for x, (doc, start, version) in first.items()]
                first.clear()
            yield pieces_of(out)
        yield pieces_of([(name(x), doc, version, start, x) for x, (doc, start, version) in first.items()])

    return run


def keep_rest(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """(text, cover, row) -> kept bytes and the removed runs."""
    for batch in batches:
        kept, removed, sizes = [], [], []
        for text, found in zip(batch.column("text"), batch.column("cover"), strict=True):
            whole, runs = (text.as_py() or "").encode(), []
            for lo, hi in sorted((c["lo"], c["hi"]) for c in found.as_py() or ()):
                if runs and lo <= runs[-1][1]:
                    runs[-1][1] = max(runs[-1][1], hi)
                else:
                    runs.append([lo, hi])
            at, parts = 0, []
            for lo, hi in runs:
                parts.append(whole[at:lo])
                at = hi
            kept.append(b"".join([*parts, whole[at:]]))
            removed.append([{"lo": lo, "hi": hi} for lo, hi in runs])
            sizes.append(len(whole))
        yield pa.RecordBatch.from_arrays(
            [batch.column("row"), pa.array(sizes, pa.int64()), pa.array(kept, pa.binary()), pa.array(removed, pa.list_(pa.struct([("lo", pa.int64()), ("hi", pa.int64())])))],
            ["row", "n_bytes", "kept", "removed"],
        )


def repeated_spans(rows: DataFrame, by_doc: DataFrame, *, length: int, split_above: int | None) -> DataFrame:
    """COVER rows for (doc, version, text); by_doc: the same rows dealt out by doc and version."""
    spark = rows.sparkSession
    parts = max(partitions(spark), -(-text_octets(rows, "text") // (64 << 20)))
    anchors = rows.mapInArrow(lean(find_anchors(length)), ANCHORS)
    dealt = anchors.repartitionByRange(parts, "anchor", "class").sortWithinPartitions("anchor", "class", "doc", "start", "version")
    judged = cut(dealt.mapInArrow(lean(sort_out_classes(length)), COVER))
    asks = judged.where("lo < 0").groupBy("doc", "version").agg(F.collect_list(F.struct("lo", "hi")).alias("asks"))
    pieces = by_doc.join(asks, ["doc", "version"]).select("doc", "text", "version", "asks")
    pieces = cut(pieces.mapInArrow(lean(cut_out(length)), PIECES))
    limit = min(pieces.count() // 1000, 50_000) if split_above is None else split_above
    full = cut(pieces.groupBy("part").count().where(F.col("count") > limit).select("part"))
    covers = judged.where("lo >= 0")
    if not full.isEmpty():
        split = cut(pieces.join(full, "part", "left_semi").mapInArrow(lean(split_up(length)), PIECES))
        covers = covers.unionByName(split.where("bytes is null").select("doc", "version", F.col("start").alias("lo"), F.col("part").alias("hi")))
        pieces = pieces.join(full, "part", "left_anti").unionByName(split.where("bytes is not null"))
    return covers.unionByName(pieces.repartition("part").sortWithinPartitions("part").mapInArrow(lean(sort_suffixes(length)), COVER))


def remove_repeats(docs: DataFrame, *, doc_id: str = "doc_id", text: str = "text", length: int = 100, split_above: int | None = None, carry: list[str] | None = None) -> DataFrame:
    """(row struct, n_bytes, kept binary, removed array<struct<lo, hi>>) for every row of docs.

    row holds the columns named in carry, by default the id alone.
    """
    doc = F.coalesce(F.col(doc_id).cast("long"), F.lit(FIRST))
    rows = small_batches(docs).select(doc.alias("doc"), F.xxhash64(F.coalesce(F.col(text), F.lit(""))).alias("version"), F.col(text).alias("text"), F.struct(*(carry or [doc_id])).alias("row"))
    by_doc = rows.repartition("doc", "version")
    covers = cut(repeated_spans(rows.drop("row"), by_doc, length=length, split_above=split_above))
    gathered = covers.groupBy("doc", "version").agg(F.collect_list(F.struct("lo", "hi")).alias("cover"))
    out = by_doc.join(gathered, ["doc", "version"], "left").select("text", "cover", "row")
    kind = rows.schema["row"].dataType.simpleString()
    return out.mapInArrow(lean(keep_rest), f"row {kind}, n_bytes long, kept binary, removed array<struct<lo: long, hi: long>>")


def without_repeats(docs: DataFrame) -> DataFrame:
    """docs with the repeated strings taken out of text, and n_chars counted anew; all rows and columns stay.

    Bytes of a character that was cut apart are dropped with it. A null text stays null.
    """
    others = [c for c in docs.columns if c != "text"]

    @F.arrow_udf("string")
    def decoded(kept: pa.Array) -> pa.Array:
        return pa.array([b.as_py().decode("utf-8", "ignore") for b in kept], pa.string())

    marked = docs.withColumn("_null", F.col("text").isNull())
    done = remove_repeats(marked, carry=[*others, "_null"])
    text = F.when(~F.col("row._null"), decoded("kept"))
    out = done.select(*(F.col(f"row.`{c}`") for c in others), text.alias("text"))
    if "n_chars" in docs.columns:
        out = out.withColumn("n_chars", F.length("text").cast(docs.schema["n_chars"].dataType))
    return out.select(*docs.columns)


def repeats_query(docs: DataFrame) -> DataFrame:
    """doc_id, n_bytes, n_removed, n_spans, kept_sha256 for every document."""
    done = remove_repeats(docs)
    return done.select(
        "row.doc_id",
        "n_bytes",
        (F.col("n_bytes") - F.octet_length("kept")).cast("long").alias("n_removed"),
        F.size("removed").cast("long").alias("n_spans"),
        F.sha2("kept", 256).alias("kept_sha256"),
    )
