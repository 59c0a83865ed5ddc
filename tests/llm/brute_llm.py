"""What the corpus operators should give, written as plainly as possible."""

import hashlib
import re
from collections import Counter

import xxhash


def repeats(rows, length=100):
    """{doc_id: (n_bytes, n_removed, n_spans, kept bytes)} for (doc_id, text) rows with distinct ids."""
    seen, out = set(), {}
    for i, text in sorted(rows):
        raw = (text or "").encode()
        cover = bytearray(len(raw))
        for k in range(len(raw) - length + 1):
            window = raw[k : k + length]
            if window in seen:
                cover[k : k + length] = b"\1" * length
            seen.add(window)
        spans = sum(cover[k] and not (k and cover[k - 1]) for k in range(len(raw)))
        out[i] = (len(raw), sum(cover), spans, bytes(b for b, c in zip(raw, cover) if not c))
    return out


def simhash(text):
    words = [w for w in re.split(r"[\x20\x09-\x0D]+", re.sub("[A-Z]", lambda m: m[0].lower(), text or "")) if w]
    if not words:
        return 0
    shingles = [" ".join(words[k : k + 3]) for k in range(max(1, len(words) - 2))]
    ones = Counter(b for s in shingles for h in [xxhash.xxh64_intdigest(s.encode(), 42)] for b in range(64) if h >> b & 1)
    return sum(1 << b for b, n in ones.items() if 2 * n > len(shingles))


def components(prints, most=3):
    """{doc_id: smallest doc_id reachable} for {doc_id: fingerprint}."""
    ids = sorted(prints)
    up = {i: i for i in ids}

    def find(i):
        while up[i] != i:
            i = up[i]
        return i

    for x, i in enumerate(ids):
        for j in ids[x + 1 :]:
            if (prints[i] ^ prints[j]).bit_count() <= most:
                a, b = sorted((find(i), find(j)))
                up[b] = a
    return {i: find(i) for i in ids}


def sha(raw):
    return hashlib.sha256(raw).hexdigest()


def edit_distance_within(words, item):
    """The smallest word edit distance between item and any stretch of words."""
    row = [0] * (len(words) + 1)
    for k, x in enumerate(item, 1):
        new = [k]
        for j, w in enumerate(words, 1):
            new.append(min(row[j] + 1, new[-1] + 1, row[j - 1] + (x != w)))
        row = new
    return min(row)
