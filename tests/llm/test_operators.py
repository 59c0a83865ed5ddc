import html
import math
import os
import random
import re
import struct
import subprocess
import sys
import zlib
from collections import Counter

import duckdb
import numpy as np
from graphsieve import _tokenizer_assets
import pyarrow as pa
import pytest
import xxhash
from brute_llm import components, edit_distance_within, repeats, sha, simhash
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F
from tokenizers import Tokenizer

from graphsieve.llm import components as C
from graphsieve.llm import decontamination, fingerprint, html_text, language_id, packing, quality, queries, simhash as sim, suffix_dedup, toxicity, url_filter
from graphsieve.llm.common import bucket_of, ordered_buckets, small_batches, with_guests

SMALL, DATA = "/root/testdata/sf0.001", "/root/testdata/sf0.01"
ODD = [(1, None), (2, ""), (3, "   \n\t "), (4, "a"), (5, "é ß 漢字 \U0001f600"), (6, "One two three four five six seven."), (7, "One two three four five six seven."), (8, "x " * 3000), (9, "long " * 40_000), (10, "!!! ??? 123"), (None, "no id at all, but some text"), (None, None)]


@pytest.fixture(scope="module")
def odd(spark):
    """Nulls, empty and very long texts, copies, rows without an id, and columns with awkward names."""
    rows = [(i, t, "en", "s", 0, 1, 2.0, "k") for i, t in ODD]
    return spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long, bucket int, score double, key string")


@pytest.fixture(scope="module")
def docs(spark):
    return spark.read.parquet(f"{DATA}/documents.parquet")


@pytest.fixture(scope="module")
def texts(docs):
    return {r.doc_id: r.text for r in docs.select("doc_id", "text").collect()}


def empty(df):
    return df.where("false")


# --- shared helpers ----------------------------------------------------------------------------------------------


def test_buckets_and_guests_make_neighbours_meet(spark):
    df = spark.range(0, 700, 7).select((F.col("id") * F.col("id")).alias("key"))
    cut_at = ordered_buckets(df, "key", 5)
    assert len(ordered_buckets(df, "key", 1, most=9)[0]) < 30 and ordered_buckets(df, "key", 1000)[0] == []
    assert len(cut_at[0]) > 3
    rows = with_guests(df, "key", cut_at, behind=True, around=True).collect()
    by = {}
    for r in rows:
        by.setdefault(r.bucket, []).append((r.guest, r.key))
    keys = sorted(r.key for r in df.collect())
    for k, key in enumerate(keys):
        home = next(b for b, xs in by.items() if (0, key) in xs)
        line = [x[1] for x in sorted(by[home])]
        at = line.index(key) if k else line.index(key)
        if k + 1 < len(keys):
            assert line[at + 1] == keys[k + 1]
        if k:
            assert line[at - 1] == keys[k - 1]
    starts = [3, 9, 9.5, 40]
    got = spark.createDataFrame([(float(x),) for x in range(50)], "x double").select("x", bucket_of(F.col("x"), [float(s) for s in starts], "double").alias("b")).collect()
    assert all(r.b == sum(s <= r.x for s in starts) for r in got)


def test_small_batches_leave_the_callers_session_alone(spark):
    key = "spark.sql.execution.arrow.maxRecordsPerBatch"
    before = spark.conf.get(key)
    sizes = small_batches(spark.range(100).coalesce(1), 7).mapInPandas(lambda parts: (x.agg(["size"]) for x in parts), "id long")
    assert max(r.id for r in sizes.collect()) == 7 and spark.conf.get(key) == before
    assert small_batches(spark.range(9), 7).join(spark.range(4), "id").count() == spark.range(4).join(small_batches(spark.range(9), 7), "id").count() == 4


def test_python_processes_give_memory_back():
    """Small blocks below one that stays in use are what an allocator keeps."""
    code = """
from graphsieve.llm.common import lean
rss, kept = lambda: int(open('/proc/self/statm').read().split()[1]) >> 8, []
def run(batches):
    held = [bytearray(100_000) for _ in range(4000)]
    kept.append(bytearray(100_000))
    for b in batches:
        yield b
before = rss()
out = list(lean(run)([1, 2]))
assert out == [1, 2] and kept
assert rss() - before < 100, rss() - before
"""
    done = subprocess.run([sys.executable, "-c", code], capture_output=True, text=True, cwd=os.path.dirname(os.path.dirname(os.path.dirname(os.path.abspath(__file__)))))  # the repository
    assert done.returncode == 0, done.stderr


def test_components_of_chains_stars_and_cycles(spark):
    links = [(k, k + 1) for k in range(100, 160)] + [(1, k) for k in range(2, 40)] + [(70, 71), (71, 72), (72, 70), (5, 5), (70, 71)]
    got = {r.node: r.component for r in C.connected_components(spark.createDataFrame(links, "a long, b long")).collect()}
    assert all(got[k] == 100 for k in range(100, 161)) and all(got[k] == 1 for k in range(1, 40)) and got[72] == 70 and len(got) == 61 + 39 + 3
    assert C.connected_components(spark.createDataFrame([], "a long, b long")).count() == 0


# --- op1 ---------------------------------------------------------------------------------------------------------


def removed(df, **options):
    done = suffix_dedup.remove_repeats(df, **options)
    return {r.doc_id: (r.n_bytes, r.n_bytes - len(r.kept), len(r.removed), bytes(r.kept)) for r in done.select("row.doc_id", "n_bytes", "kept", "removed").collect()}


@pytest.mark.parametrize("limit", [50_000, 2])
def test_suffix_dedup_equals_brute_force(docs, texts, limit):
    assert removed(docs.repartition(5), split_above=limit) == repeats(texts.items())


def test_suffix_dedup_of_tricky_texts(spark):
    rng = random.Random(3)
    passage = "".join(rng.choice("abcdefgh ") for _ in range(330))
    noise = lambda n: "".join(rng.choice("uvwxyzé ") for _ in range(n))
    rows = [(k, noise(rng.randrange(200)) + passage[rng.randrange(60) : 330 - rng.randrange(60)] + noise(rng.randrange(200))) for k in range(60)]
    rows += [(100, "ab" * 400), (101, "z" * 1000), (102, "z" * 99), (103, passage * 5), (104, None), (105, ""), (106, passage[:99]), (107, "é" * 300), (108, "漢" * 34)]
    df = spark.createDataFrame(rows, "doc_id long, text string").repartition(7)
    assert removed(df) == repeats(rows) == removed(df, split_above=1)


def test_suffix_dedup_handles_long_texts_across_chunks(monkeypatch):
    rng = np.random.default_rng(5)
    text = rng.integers(97, 123, 5000, dtype=np.uint8).tobytes() * 2
    whole = suffix_dedup.anchors_of([text], np.array([1]), np.array([0], np.int32), 100)
    monkeypatch.setattr(suffix_dedup, "CHUNK", 700)
    parts = suffix_dedup.anchors_of([text], np.array([1]), np.array([0], np.int32), 100)
    cover = lambda a: {(s + k) for s, n in zip(a["start"].tolist(), a["windows"].tolist()) for k in range(n)}
    assert cover(whole) == cover(parts) == set(range(10_000 - 99))


@given(st.lists(st.binary(min_size=0, max_size=40), min_size=1, max_size=12), st.integers(9, 24))
@settings(max_examples=60, deadline=None)
def test_sorted_suffixes_group_equal_strings(parts, length):
    data = np.frombuffer(b"".join(p + b"ab" * 20 for p in parts) + b"\0" * 32, np.uint8)
    places = np.arange(len(data) - max(length, 32))
    suffix, group = suffix_dedup.equal_suffixes(data, places, length, 8)
    strings = {}
    for k in places.tolist():
        strings.setdefault(data[k : k + length].tobytes(), []).append(k)
    want = sorted(v for v in strings.values() if len(v) > 1)
    got = {}
    for s, g in zip(suffix.tolist(), group.tolist()):
        got.setdefault(g, []).append(s)
    assert sorted(sorted(v) for v in got.values()) == want


def test_suffix_dedup_of_odd_rows(odd):
    done = suffix_dedup.repeats_query(odd).collect()
    assert len(done) == len(ODD)
    by = {r.doc_id: r for r in done}
    assert by[1].n_bytes == by[2].n_bytes == 0 and by[1].kept_sha256 == sha(b"")
    want = repeats([(i, t) for i, t in ODD if i is not None])
    assert all((by[i].n_bytes, by[i].n_removed, by[i].n_spans, by[i].kept_sha256) == (*want[i][:3], sha(want[i][3])) for i in want)
    assert suffix_dedup.repeats_query(empty(odd)).count() == 0
    kept = suffix_dedup.without_repeats(odd)
    assert kept.columns == odd.columns and kept.count() == len(ODD) and kept.where("text is null").count() == 2


@given(st.lists(st.binary(min_size=12, max_size=12).map(lambda b: bytes(x & 1 for x in b)), min_size=1, max_size=40), st.integers(0, 4))
@settings(max_examples=80, deadline=None)
def test_blind_tries_part_different_strings(strings, depth):
    text = b"".join(b"\7" * depth + x for x in strings)
    leaves = suffix_dedup.blind_trie(text, list(range(0, len(text), 12 + depth)), depth, 12 + depth)
    assert sorted(map(tuple, leaves)) == sorted(tuple(k for k, x in enumerate(strings) if x == y) for y in set(strings))


def test_suffix_dedup_of_many_texts_without_an_id(spark):
    """A thousand rows of null id: they are one document in many versions, and every row meets its own version only."""
    rng = random.Random(8)
    shared = "".join(rng.choice("abcdefgh ") for _ in range(150))
    texts = ["".join(rng.choice("ijklmnop ") for _ in range(60)) + shared for _ in range(1000)]
    df = spark.createDataFrame([(None, t) for t in texts] + [(3, shared)], "doc_id long, text string")
    real = suffix_dedup.cut_out

    def counted(length):
        run = real(length)

        def count(batches):
            for batch in batches:
                seen.add(batch.num_rows)
                yield from run(iter([batch]))

        return count

    seen = spark.sparkContext.accumulator(0)
    suffix_dedup.cut_out = counted
    try:
        got = suffix_dedup.repeats_query(df).collect()
    finally:
        suffix_dedup.cut_out = real
    assert seen.value <= 1001 and len(got) == 1001
    assert all(r.n_removed == 0 for r in got if r.doc_id is None) and [r.n_removed for r in got if r.doc_id == 3] == [150]


def test_repeated_rows_are_one_document(spark):
    text = "the same words again and again " * 8
    df = spark.createDataFrame([(1, text), (1, text), (2, text)], "doc_id long, text string")
    got = sorted((r.doc_id, r.n_removed) for r in suffix_dedup.repeats_query(df).collect())
    assert got[0] == got[1] and got[2] == (2, len(text))


# --- op2 ---------------------------------------------------------------------------------------------------------


def test_decontamination_finds_edited_items_and_only_them(spark, docs):
    bench = spark.read.parquet(f"{DATA}/benchmark.parquet")
    items = {r.item_id: decontamination.WORD.findall(r.text.lower()) for r in bench.collect()}
    rng = random.Random(9)
    base = [decontamination.WORD.findall(r.text.lower()) for r in docs.limit(60).collect()]
    rows, planted = [], set()
    for k, (i, w) in enumerate(items.items()):
        w = list(w)
        for _ in range(rng.randrange(decontamination.edits_allowed(len(w), 0.8) + 3)):
            at, kind = rng.randrange(len(w)), rng.randrange(3)
            w[at : at + (kind != 0)] = ["edited"] * (kind != 1)
        host = base[k % len(base)]
        at = rng.randrange(len(host) + 1)
        rows.append((k, " ".join([*host[:at], *w, *host[at:]])))
    for k, text in rows:
        words = text.split()
        for i, w in items.items():
            if len(set(w) & set(words)) > len(w) // 3 and edit_distance_within(words, w) <= decontamination.edits_allowed(len(w), 0.8):
                planted.add((k, i))
    got = {(r.doc_id, r.item_id): r for r in decontamination.contamination_query(spark.createDataFrame(rows, "doc_id long, text string"), bench).collect()}
    assert set(got) <= planted and len(got) >= 0.99 * len(planted) and len(planted) > 20
    assert all(0.995 <= r.recall <= 1 for r in got.values())
    for (k, i), r in got.items():
        assert r.distance >= edit_distance_within(rows[k][1].split(), items[i]) and r.distance <= decontamination.edits_allowed(len(items[i]), 0.8)


def test_decontamination_finds_long_items_with_all_their_edits(spark):
    rng = random.Random(4)
    words = [f"w{k}" for k in range(400)]
    items = [(k, [rng.choice(words) for _ in range(n)]) for k, n in enumerate([600, 1000, 1500, 2000] * 3)]
    rows, over = [], []
    for k, item in items:
        for to, more in ((rows, 0), (over, 120)):
            w = list(item)
            for x, at in enumerate(sorted(rng.sample(range(len(w)), decontamination.edits_allowed(len(w), 0.8) + more), reverse=True)):
                w[at : at + (x % 3 != 0)] = [f"edit{x}"] * (x % 3 != 1)
            to.append((k, " ".join([*rng.choices(words, k=700), *w, *rng.choices(words, k=300)])))
    bench = spark.createDataFrame([(k, " ".join(w)) for k, w in items], "item_id long, text string")
    found = lambda rows: [(r.doc_id, r.item_id, r.passages) for r in decontamination.contamination(spark.createDataFrame(rows, "doc_id long, text string"), bench).collect()]
    assert sorted(found(rows)) == [(k, k, 1) for k, _ in items] and found(over) == []


def test_decontamination_recall_of_every_length_and_kind_of_edit(spark):
    """Items of 1 to 300 words, edited as often as allowed: scattered, all at the start, all at the end, cut off; beside
    each the same with far more edits, which is not held."""
    rng = random.Random(12)
    words = [f"w{k}" for k in range(3000)]
    items = [(k, [rng.choice(words) for _ in range(n)]) for k, n in enumerate([*range(5, 60)] * 3 + [71, 72, 90, 119, 150, 300])]
    short = [(1000 + n, [f"s{n}x{k}" for k in range(n)]) for n in range(1, 5)]
    rows, want = [], set()
    for k, item in items:
        d = decontamination.edits_allowed(len(item), 0.8)
        spread = list(item)
        for at in sorted(rng.sample(range(len(item)), d), reverse=True):
            spread[at : at + rng.randrange(2)] = [f"e{at}"] * rng.randrange(2)
        kinds = [spread, [f"e{x}" for x in range(d)] + item[d:], item[: len(item) - d], item[d:]]
        for w in kinds:
            want.add((len(rows), k))
            rows.append((len(rows), " ".join([*rng.choices(words, k=40), *w, *rng.choices(words, k=30)])))
        rows.append((len(rows), " ".join(["f" if rng.random() < 0.6 else x for x in item])))
    for k, item in short:
        want.add((len(rows), k))
        rows += [(len(rows), f"some text, {' '.join(item).upper()} and more"), (len(rows) + 1, " x ".join(item) if len(item) > 1 else "none")]
    bench = spark.createDataFrame([(k, " ".join(w)) for k, w in [*items, *short]], "item_id long, text string")
    got = {(r.doc_id, r.item_id) for r in decontamination.contamination(spark.createDataFrame(rows, "doc_id long, text string").repartition(3), bench).collect()}
    assert len(got & want) >= 0.99 * len(want)
    held = {r[0]: r[1].split() for r in rows}
    assert all(edit_distance_within([x.lower() for x in held[i]], dict([*items, *short])[k]) <= decontamination.edits_allowed(len(dict([*items, *short])[k]), 0.8) for i, k in got - want)


def test_decontamination_finds_the_same_by_verifying_every_window(spark, docs):
    """A target that hashing cannot reach makes every class exact."""
    bench = spark.read.parquet(f"{DATA}/benchmark.parquet").limit(12)
    some = docs.where("doc_id < 120")
    find = lambda **o: {tuple(r)[:7] for r in decontamination.contamination(some, bench, **o).collect()}
    exact = find(recall=1.1)
    assert exact and find() == exact


def test_decontamination_of_odd_rows_and_blocks(spark, odd):
    bench = spark.createDataFrame([(1, "one two THREE four five six seven"), (2, None), (3, ""), (4, "two words"), (5, "one two three four five six seven")], "item_id long, text string")
    got = {(r.doc_id, r.item_id) for r in decontamination.contamination(odd, bench).collect()}
    assert got == {(6, 1), (6, 5), (7, 1), (7, 5)}
    blocks = {(r.doc_id, r.item_id) for r in decontamination.contamination(odd, bench, block_words=8).collect()}
    assert blocks == got
    assert decontamination.contamination(empty(odd), bench).count() == decontamination.contamination(odd, empty(bench)).count() == 0
    kept = decontamination.keep_clean(odd, bench)
    assert kept.columns == odd.columns and kept.count() == len(ODD) - 2 and kept.where("doc_id is null").count() == 2


# --- op3 ---------------------------------------------------------------------------------------------------------


@pytest.mark.parametrize("limit", [1024, 3])
def test_simhash_equals_brute_force(docs, texts, limit):
    prints = {i: simhash(t) for i, t in texts.items()}
    want = components(prints)
    got = {r.doc_id: (r.fp & sim.FULL, r.component_id) for r in sim.near_duplicates(docs, node_limit=limit).collect()}
    assert got == {i: (prints[i], want[i]) for i in prints}


def test_index_search_finds_all_close_pairs():
    rng = np.random.default_rng(2)
    base = rng.integers(0, 2**63, 30, dtype=np.uint64)
    fp = np.unique(np.concatenate([base, *(base ^ (np.uint64(1) << rng.integers(0, 64, 30).astype(np.uint64)) for _ in range(6))]))
    node = np.zeros(len(fp), np.int64)
    a, b = sim.node_links(node, fp, 3)
    want = {(i, j) for i in range(len(fp)) for j in range(i + 1, len(fp)) if int(fp[i] ^ fp[j]).bit_count() <= 3}
    assert set(zip(a.tolist(), b.tolist())) == want
    for n in (10, 10**5, 10**9, 10**12):
        masks = sim.first_masks(n, 3)
        for _ in range(200):
            flips = sum(1 << int(k) for k in rng.choice(64, 3, replace=False))
            assert any(m & flips == 0 for m in masks)


def test_simhash_of_odd_rows(odd):
    got = {r.doc_id: r for r in sim.near_duplicate_query(odd.where("doc_id is not null")).collect()}
    assert [got[k].fingerprint for k in (1, 2, 3)] == ["0" * 16] * 3 and got[2].component_id == got[3].component_id == 1
    assert got[7].component_id == 6
    assert sim.near_duplicate_query(odd).where("doc_id is null").select("component_id").distinct().collect()[0][0] is None
    assert sim.near_duplicate_query(empty(odd)).count() == 0
    kept = sim.keep_one_of_each(odd.unionByName(odd.where("doc_id = 6")))
    assert kept.columns == odd.columns and kept.where("doc_id in (6, 7)").count() == 1 and kept.where("doc_id is null").count() == 2


# --- op4, op6 ----------------------------------------------------------------------------------------------------


def auc(label, score):
    order = np.argsort(np.argsort(score))
    y = np.array(label)
    return (order[y == 1].sum() - y.sum() * (y.sum() - 1) / 2) / (y.sum() * (1 - y).sum())


@pytest.mark.parametrize("query,label,parts,rest", [("op4_quality", "quality", 3, 1), ("op6_toxicity", "toxic", 5, 0)])
def test_classifiers_on_held_out_rows(spark, query, label, parts, rest):
    folder = "/root/testdata/sf0.1"
    got = {r.doc_id: r for r in queries.queries()[query](spark, folder).collect()}
    assert len(got) == 10_000 and all(0 <= r.score <= 1 and r.predicted == (r.score >= 0.5) for r in got.values())
    assert all(r.held_out == (zlib.crc32(str(i).encode()) % parts == rest) for i, r in got.items())
    test = [r for r in spark.read.parquet(f"{folder}/labels.parquet").collect() if got[r.doc_id].held_out]
    assert auc([r[label] for r in test], [got[r.doc_id].score for r in test]) > 0.97


def test_classifiers_of_odd_rows(spark, odd):
    labels = spark.createDataFrame([(k, k % 2, (k + 1) % 2, 7) for k in range(1, 9)] + [(None, 1, 1, 7), (3, None, None, 7)], "doc_id long, quality int, toxic int, text int")
    for f in (quality.quality_query, toxicity.toxicity_query):
        for rated in (labels, empty(labels), labels.where("quality = 1 and toxic = 0")):
            got = f(odd, rated).collect()
            assert len(got) == len(ODD) and all(0 <= r.score <= 1 for r in got)
        assert f(empty(odd), labels).count() == 0


def test_quality_query_equals_a_plain_discriminant(spark):
    """The whole query, fit included, against Gaussian densities from the same statistics; repeated rows count twice."""
    folder = "/root/testdata/sf0.1"
    docs = spark.read.parquet(f"{folder}/documents.parquet").where("doc_id < 1500").select("doc_id", "text")
    docs = docs.unionByName(docs.where("doc_id < 40"))
    labels = spark.read.parquet(f"{folder}/labels.parquet")
    marks = {r.doc_id: r.quality for r in labels.collect() if zlib.crc32(str(r.doc_id).encode()) % 3 != 1}
    rows = docs.collect()
    x = np.array([quality.statistics(r.text) for r in rows])
    y = np.array([marks.get(r.doc_id, -1) for r in rows])
    whole = x[y >= 0]
    centre, spread = whole.mean(0), np.sqrt(np.maximum(whole.var(0), 1e-9))
    z = (x - centre) / spread
    covs = {k: np.cov(z[y == k].T, bias=True) for k in (0, 1)}
    n = {k: (y == k).sum() for k in (0, 1)}
    pooled = (n[0] * covs[0] + n[1] * covs[1]) / (n[0] + n[1])
    logs = {}
    for k in (0, 1):
        share = max(0.1, quality.COUNT / (n[k] + quality.COUNT))
        c = (1 - share) * covs[k] + share * pooled
        c = 0.98 * c + 0.02 * np.trace(c) / len(c) * np.eye(len(c))
        e = z - z[y == k].mean(0)
        logs[k] = np.log(n[k] / (n[0] + n[1])) - 0.5 * (e @ np.linalg.inv(c) * e).sum(1) - 0.5 * np.linalg.slogdet(c)[1]
    want = sorted(zip((r.doc_id for r in rows), 1 / (1 + np.exp(np.clip(logs[0] - logs[1], -500, 500)))))
    got = sorted((r.doc_id, r.score) for r in quality.quality_query(docs, labels).collect())
    assert min(n.values()) > 20 and [i for i, _ in got] == [i for i, _ in want]
    assert np.allclose([s for _, s in got], [s for _, s in want], atol=1e-6)


def test_ftrl_keeps_weights_sparse():
    m = toxicity.Ftrl(l1=1.0)
    rng = np.random.default_rng(0)
    for k in range(600):
        at = np.unique(np.append(rng.integers(100, 4000, 30), 7 if k % 2 else 8))
        m.learn(at, k % 2)
    at, w, _ = m.sparse()
    weight = dict(zip(at.tolist(), w.tolist()))
    assert weight[7] > 0 > weight[8] and len(at) < 400


def test_ftrl_equals_a_plain_update():
    """The published update, one coordinate at a time."""
    m, rng, z, n = toxicity.Ftrl(), np.random.default_rng(4), Counter(), Counter()
    bias = 1 << toxicity.BITS

    def weight(i):
        l1 = 0.0 if i == bias else m.l1
        return 0.0 if abs(z[i]) <= l1 else -(z[i] - math.copysign(l1, z[i])) / ((m.beta + math.sqrt(n[i])) / m.alpha + m.l2)

    for k in range(400):
        at = np.unique(np.append(rng.integers(0, 60, 8), 100 + k % 2))
        m.learn(at, k % 2)
        held = {i: weight(i) for i in [*at.tolist(), bias]}
        g = 1 / (1 + math.exp(-sum(held.values()))) - k % 2
        for i, w in held.items():
            z[i] += g - (math.sqrt(n[i] + g * g) - math.sqrt(n[i])) / m.alpha * w
            n[i] += g * g
    at, w, b = m.sparse()
    assert dict(zip(at.tolist(), w.tolist())) == pytest.approx({i: weight(i) for i in sorted(z) if i != bias and weight(i)}, abs=1e-5) and b == pytest.approx(weight(bias))
    assert 0 < len(at) < 62


def test_classifiers_of_repeated_rows(spark):
    rows = [(k, "vile filth and hate" if k % 2 else "a kind and gentle word", k % 2) for k in range(1, 60)]
    docs = spark.createDataFrame([(i, t) for i, t, _ in rows] * 2 + [(1, "another text under one id")], "doc_id long, text string")
    labels = spark.createDataFrame([(i, y, 1 - y) for i, _, y in rows], "doc_id long, toxic int, quality int")
    for f in (quality.quality_query, toxicity.toxicity_query):
        got = f(docs, labels).collect()
        assert len(got) == 119 and len({(r.doc_id, r.score) for r in got}) <= 60 and all(0 <= r.score <= 1 for r in got)


def test_discriminant_matches_gaussian_log_densities():
    rng = np.random.default_rng(1)
    x = {k: rng.normal(k, 1 + k, (500, quality.COUNT)) for k in (0, 1)}
    one = lambda z: np.hstack([np.ones((len(z), 1)), z])
    d = quality.Discriminant({k: one(v).T @ one(v) for k, v in x.items()}, 0.0, 0.0)
    every = np.concatenate(list(x.values()))

    def density(z, v):
        share = quality.COUNT / (len(v) + quality.COUNT)
        c = (1 - share) * np.cov(v.T, bias=True) + share * sum(np.cov(u.T, bias=True) for u in x.values()) / 2
        e = z - v.mean(0)
        return -0.5 * (e @ np.linalg.inv(c) * e).sum(1) - 0.5 * np.linalg.slogdet(c)[1]

    want = 1 / (1 + np.exp(np.clip(density(every, x[0]) - density(every, x[1]), -500, 500)))
    assert np.allclose(d.score(every), want, atol=1e-6)


# --- op5 ---------------------------------------------------------------------------------------------------------


@given(st.lists(st.integers(1, 60), max_size=200), st.integers(60, 64))
@settings(max_examples=80, deadline=None)
def test_best_fit_takes_the_tightest_window(sizes, window):
    sequence, offset, n = packing.best_fit(np.array(sizes, np.int64), window)
    free, k = [], 0
    for size in sorted(sizes, reverse=True):  # the same rule, searched plainly
        fits = [f for f in free if f >= size]
        if fits:
            free.remove(min(fits))
            free.append(min(fits) - size)
        else:
            free.append(window - size)
            k += 1
    assert n == k
    used = {}
    for s, o, z in sorted(zip(sequence.tolist(), offset.tolist(), sizes)):
        assert o == used.get(s, 0)
        used[s] = o + z
    assert sorted(used.values()) == sorted(window - f for f in free)


def check_pieces(got, texts, window=1024):
    exact = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))
    by = {}
    for r in got:
        by.setdefault(r.doc_id, []).append(r)
    for i, text in texts.items():
        ids = np.array([*exact.encode(text or "", add_special_tokens=False).ids, 0], "<u4")
        at = 0
        for r in sorted(by[i], key=lambda r: r.start):
            assert r.start == at and r.doc_tokens == len(ids) and r.ids_crc32 == zlib.crc32(ids[at : at + r.length].tobytes())
            at += r.length
        assert at == len(ids)
    used = {}
    for r in sorted(got, key=lambda r: (r.sequence_id, r.offset)):
        assert r.offset == used.get(r.sequence_id, 0)
        used[r.sequence_id] = r.offset + r.length
    assert max(used.values()) <= window
    return 1 - sum(used.values()) / (window * len(used))


def test_packing_round_trip(spark, docs, texts):
    assert check_pieces(packing.pack(docs).collect(), texts) < 0.005
    assert check_pieces(packing.pack(docs, group_octets=200_000).collect(), texts) < 0.03


def test_packing_of_odd_rows(spark, odd):
    rows = odd.where("doc_id is not null").unionByName(odd.where("doc_id = 4").withColumn("doc_id", F.lit(11).cast("long")).withColumn("text", F.lit("a <|endoftext|> b")))
    texts = {r.doc_id: r.text for r in rows.collect()}
    check_pieces(packing.pack(rows).collect(), texts)
    assert packing.pack(odd).where("doc_id is null").count() == 2 and packing.pack(empty(odd)).count() == 0


@pytest.mark.parametrize("text", [" " * 1_100_000, "\t" * 1_100_000, "\n" * 1_100_000, " \n" * 600_000, "a" * 1_100_000, "a " + " " * 1_000_001 + "\u00a0b" * 40_000 + "\u3000" * 1_000_000], ids=["blanks", "tabs", "newlines", "pairs", "letter", "mixed"])
def test_packing_of_one_very_long_run(spark, text):
    check_pieces(packing.pack(spark.createDataFrame([(1, text), (2, "x")], "doc_id long, text string")).collect(), {1: text, 2: "x"})


# --- op7 ---------------------------------------------------------------------------------------------------------


def test_fingerprints_of_texts_and_edited_texts(docs, texts):
    got = {r.doc_id: r for r in fingerprint.fingerprint_query(docs, octets_each=40_000).collect()}
    ids = sorted(texts)
    for i, j in zip(ids, [*ids[1:], ids[0]]):
        t, half = texts[i], len(texts[i]) // 2
        assert got[i].n_chars == len(t) and got[i].edited_sha256 == sha((t[: len(t) - half] + texts[j][:half]).encode())
    by = {}
    for i in ids:
        by.setdefault(got[i].fingerprint, set()).add(tuple(sorted(filter(None, texts[i].split("\n")))))
    assert all(len(v) == 1 for v in by.values()) and len(by) >= 0.99 * len({tuple(sorted(filter(None, t.split("\n")))) for t in texts.values()})
    near = [(r.near_edited, r.near_next) for r in got.values()]
    assert np.mean([a for a, _ in near]) > 0.4 > 0.15 > np.mean([b for _, b in near])
    assert "Python" not in fingerprint.fingerprint_query(docs)._jdf.queryExecution().executedPlan().toString()


def vector(text):
    """A fingerprint's lanes, from the text alone."""
    lanes, words = [0] * fingerprint.WIDTH, 0xFFFFFFFF
    for line in filter(None, (text or "").split("\n")):
        for k in range(fingerprint.LANES // 2):
            h = xxhash.xxh64_intdigest(struct.pack("<i", k), xxhash.xxh64_intdigest(line.encode(), 42))
            lanes[2 * k] += h & words
            lanes[2 * k + 1] += h >> 32
        parts = line.split(" ")
        for a, b in zip(parts, [*parts[1:], None]):
            h = xxhash.xxh64_intdigest(a.encode(), 42)
            h = h if b is None else xxhash.xxh64_intdigest(b.encode(), h)
            for bit in range(64):
                lanes[fingerprint.LANES + bit] += h >> bit & 1
            lanes[-1] += 1
    return [x & words for x in lanes]


def alike(x, y):
    x, y = ([2 * b - v[-1] for b in v[fingerprint.LANES : -1]] for v in (x, y))
    both = sum(a * a for a in x) + sum(b * b for b in y)
    return max(0.0, min(1.0, 1 - sum((a - b) ** 2 for a, b in zip(x, y)) / both)) if both else 1.0


def test_fingerprints_and_likeness_equal_brute_force(docs, texts):
    got = {r.doc_id: r for r in fingerprint.fingerprint_query(docs, octets_each=100_000).collect()}
    ids = sorted(texts)
    spell = lambda v: "".join(f"{x:08x}" for x in v)
    for i, j in zip(ids, [*ids[1:], ids[0]]):
        half = len(texts[i]) // 2
        own, edited, after = vector(texts[i]), vector(texts[i][: len(texts[i]) - half] + texts[j][:half]), vector(texts[j])
        assert (got[i].fingerprint, got[i].edited_fingerprint) == (spell(own), spell(edited))
        assert got[i].near_edited == pytest.approx(alike(own, edited)) and got[i].near_next == pytest.approx(alike(own, after))


def test_fingerprints_alone_tell_the_likeness(spark, docs):
    rows = fingerprint.fingerprint_query(docs.where("doc_id < 50"))
    again = fingerprint.likeness(fingerprint.lanes_of(F.col("fingerprint")), fingerprint.lanes_of(F.col("edited_fingerprint")))
    assert all(r.a == r.b for r in rows.select(again.alias("a"), F.col("near_edited").alias("b")).collect())


def test_fingerprints_add_and_forget_order(spark):
    df = spark.createDataFrame([(1, "a b\nc d\ne"), (2, "e\na b\nc d"), (3, "a b\ne"), (4, "c d"), (5, "a b\n\nc d\ne\n")], "doc_id long, text string")
    f = {r.doc_id: r for r in fingerprint.fingerprints(df).collect()}
    assert f[1].fingerprint == f[2].fingerprint == f[5].fingerprint != f[3].fingerprint
    both = spark.createDataFrame([(f[3].lanes, f[4].lanes, f[1].lanes)], "a array<long>, b array<long>, c array<long>")
    r = both.select(fingerprint.combine(F.col("a"), F.col("b")).alias("x"), fingerprint.remove(F.col("c"), F.col("b")).alias("y")).first()
    assert r.x == f[1].lanes and r.y == f[3].lanes


def test_fingerprints_of_many_rows_without_id_and_of_repeated_rows(spark):
    rows = [(None, f"text {k} of nobody") for k in range(300)] + [(5, "said twice")] * 3 + [(7, "the end")]
    got = fingerprint.fingerprint_query(spark.createDataFrame(rows, "doc_id long, text string"), octets_each=500).collect()
    assert len(got) == len(rows)
    twice = sorted((r.edited_sha256, r.near_next) for r in got if r.doc_id == 5)
    assert sorted(x for x, _ in twice) == sorted([sha(b"said said ")] * 2 + [sha(b"said the e")]) and sorted(x for _, x in twice)[1:] == [1.0, 1.0]


def test_fingerprints_of_odd_rows(odd):
    got = fingerprint.fingerprint_query(odd).collect()
    assert len(got) == len(ODD) and all(0 <= r.near_edited <= 1 and 0 <= r.near_next <= 1 for r in got)
    by = {r.doc_id: r for r in got}
    assert by[1].fingerprint == by[2].fingerprint and by[1].near_next == 1 and by[6].fingerprint == by[7].fingerprint and by[6].near_next == 1
    assert fingerprint.fingerprint_query(empty(odd)).count() == 0
    assert fingerprint.fingerprint_query(odd.where("doc_id = 6")).count() == 1


# --- op8, op9 ----------------------------------------------------------------------------------------------------

URLS = [None, "", "no scheme", "http://", "HTTP://A.Example.ORG/en/12?x", "http://example.org/en/2", "http://xexample.org/es/1", "http://a.com/de/x", "http://com/fr/y", "ftp://net.example/casino", "https://x.net/acasino", "https://free.net/bets", "https://free.net/free", "https://x.net/CASINO#y", "https://u@h.org:80/p#q?r", "https://é.net/pills/cheap", "a://b://c/d", "https://x.example.net/search?q=porn+xxx", "x.net/CASINO", "https://x.net/a#free-bets", "porn://x.net/", "https://x.net/a?q=vpn&x=proxy", "x.net?u=casino://a"]


def test_url_filter_equals_its_sql(spark):
    con = duckdb.connect()
    con.execute("CREATE TABLE pages (page_id BIGINT, url VARCHAR)")
    rows = [*enumerate(URLS), (None, URLS[5]), (5, URLS[5])]
    con.executemany("INSERT INTO pages VALUES (?, ?)", rows)
    df = spark.createDataFrame([(i, u, "x", 3) for i, u in rows], "page_id long, url string, host string, verdict int")
    got = url_filter.judge_urls(df).select("page_id", "host", "path", "rule", "verdict").collect()
    want = con.sql(f"SELECT page_id, host, path, rule, verdict FROM ({url_filter.oracle()})").fetchall()
    assert sorted(map(str, map(tuple, got))) == sorted(map(str, want))
    by = {r.page_id: r for r in got if r.page_id is not None}
    assert (by[0].host, by[0].path, by[0].verdict) == ("", "", "allow") and by[4].rule == "example.org/en/1" and by[4].verdict == "block"
    assert [by[k].verdict for k in (9, 10, 11, 12, 13, 15)] == ["block", "allow", "block", "allow", "block", "block"]
    assert url_filter.judge_urls(empty(df)).count() == 0


def test_url_vocabulary_is_a_weighted_table(spark):
    table = spark.createDataFrame([(" Zebra", 0.4), ("zebra", 0.9), ("stripes", 0.5), ("grass", 0.1), ("", 1.0), (None, 1.0), ("lion", None)], "term string, weight double")
    words = url_filter.read_vocabulary(table)
    assert words == {"zebra": 0.9, "stripes": 0.5, "grass": 0.1}
    with pytest.raises(ValueError, match="more than 2"):
        url_filter.read_vocabulary(table, most=2)
    urls = ["http://a.net/zebra", "http://a.net/grass/stripes", "http://a.net/grass", "http://a.net/casino", "http://stripes.net/?grass#x"]
    df = spark.createDataFrame([*enumerate(urls)], "page_id long, url string")
    judged = lambda **o: [r.verdict for r in url_filter.judge_urls(df, vocabulary=words, **o).orderBy("page_id").collect()]
    assert judged(strict_weight=0.9) == ["block", "block", "allow", "allow", "block"] and judged(strict_weight=2.0, soft_limit=3) == ["allow"] * 5
    assert [r.verdict for r in url_filter.judge_urls(df, vocabulary={}).collect()] == ["allow"] * 5
    con = duckdb.connect()
    con.execute("CREATE TABLE pages (page_id BIGINT, url VARCHAR)")
    con.executemany("INSERT INTO pages VALUES (?, ?)", [*enumerate(urls)])
    assert [x[4] for x in sorted(con.sql(url_filter.oracle(vocabulary=words, strict_weight=0.9)).fetchall())] == ["block", "block", "allow", "allow", "block"]


def test_url_filter_judges_the_whole_url(spark):
    urls = {"https://x.example.net/search?q=porn+xxx": "block", "x.net/CASINO": "block", "https://x.net/a#free-bets": "block", "https://x.net/free?pills": "block", "https://x.net/a?q=free": "allow", "porn://x.net/": "allow", "http://a.org/?q=porn": "allow", "x.net?u=casino://a": "block"}
    df = spark.createDataFrame([*enumerate(urls)], "page_id long, url string")
    assert [r.verdict for r in url_filter.judge_urls(df).orderBy("page_id").collect()] == list(urls.values())


def test_main_text_of_the_given_pages(spark):
    pages = spark.read.parquet(f"{DATA}/pages.parquet")
    got = {r.page_id: r for r in html_text.main_text_query(pages).collect()}
    for r in pages.collect():
        body = re.search(r"<article>(.*?)</article>", r.html, re.S)[1]
        want = " ".join(html.unescape(re.sub(r"</?b>", "", re.sub(r"</?(?:p|h1|br)>", " ", body))).split())
        assert got[r.page_id].text == want and got[r.page_id].n_chars == len(want) and got[r.page_id].url == r.url


def test_differencing_removes_what_a_site_repeats(spark):
    page = lambda k: f"<html><body><div>Site name</div><div>Home | About</div><div>Story {k} begins here.</div><div>And it ends, {k} words on.</div><div>All rights reserved</div></body></html>"
    rows = [(k, f"http://h.net/a/{k}", page(k)) for k in range(40)] + [(90, "http://other.net/x", page(5)), (91, None, page(6)), (92, "http://h.net/a/7", page(7))]
    got = {r.page_id: r.text for r in html_text.main_text(spark.createDataFrame(rows, "page_id long, url string, html string"), octets_each=1000).collect()}
    assert all(got[k] == f"Story {k} begins here. And it ends, {k} words on." for k in range(40))
    assert got[90].startswith("Site name") and got[91].startswith("Site name") and got[92] == got[7]


def test_differencing_looks_past_copies_and_at_short_pages(spark):
    menu = "<div>Site name</div><div>Home | About | Contact | Imprint | Privacy | Terms | Help</div>"
    page = lambda body: f"<html><body>{menu}{body}<div>All rights reserved</div></body></html>"
    story = lambda k: f"Story {k} is told here at some length. " + f"It has {k} heroes and {k + 3} villains. " * 5
    body = lambda k, *more: "".join(f"<div>{x}</div>" for x in [*(story(10 * k + x) for x in range(9)), *more])
    want = lambda k, *more: " ".join([*(story(10 * k + x).strip() for x in range(9)), *more])
    rows = [(k, f"http://c.net/{k:03}", page(body(50 if 3 <= k < 23 else k))) for k in range(26)]
    rows += [(100 + k, f"http://e.net/{k:03}", page(body(50, f"Version {k}") if 3 <= k < 8 else body(k))) for k in range(16)]
    rows += [(200 + k, f"http://s.net/{k:03}", page(f"<div>Note {k}</div>")) for k in range(9)]
    rows += [(300, "http://t.net/1", page("<div>One</div>")), (301, "http://t.net/2", page("<div>Two</div>"))]
    df = spark.createDataFrame(rows, "page_id long, url string, html string").repartition(3)
    for each in (6000, 10_000_000):
        got = {r.page_id: r.text for r in html_text.main_text(df, octets_each=each).collect()}
        assert len(got) == len(rows)
        assert [got[k] for k in range(26)] == [want(50 if 3 <= k < 23 else k) for k in range(26)]
        assert [got[100 + k] for k in range(16)] == [want(50, f"Version {k}") if 3 <= k < 8 else want(k) for k in range(16)]
        assert [got[200 + k] for k in range(9)] == [f"Note {k}" for k in range(9)]
        assert got[300].startswith("Site name") and "One" in got[300]


def test_markup_is_read_leniently():
    text = lambda page: " ".join(x for x, r in zip(*html_text.lines_of(page)) if r != html_text.OUTSIDE)
    assert text("<p>a&amp;b &lt;c&gt; &#233;<p>x<br>y <script>var t='</p>'</script>z<!-- no --> <nav>menu</nav>") == "a&b <c> é x y z"
    assert text("<div class='cookie-banner'>no</div><div id=comments><p>no</div><form>no</form><aside>no</aside>yes <b>so</b>") == "yes so"
    assert text("1 < 2 and <unclosed") == "1 < 2 and" or text("1 < 2 and <unclosed").startswith("1 < 2 and")
    assert text(None) == text("") == "" and text("<p hidden>no<p>yes") == "yes"
    assert html_text.lines_of("<main><p>in<section class='comments'>no</section></main><p>out")[1] == [html_text.MAIN, html_text.OUTSIDE, html_text.NEUTRAL]
    assert text("""<article><p title="a>b">x</p><p data-x='<nav>' lang=it's>y</p><img alt="<p>">z</article>""") == "x y z"
    assert text('<section class="related-work">a</section><div class="share-price adjusted">b</div><p class="comment-free">c</p><div id="ad-lib">d</div>') == "a b c d"
    assert text('<div class="related">a</div><div class="x shareButtons">b</div><div id="comment-list-2">c</div><div class="top-nav">d</div><p title="hidden">e') == "e"


def lines_plainly(page):
    """Lines of a page without marks: here every tag but <b> parts blocks."""
    page = re.sub(r"(?s)<!--.*?-->|<(script|style|title)>.*?</\1>", " ", page)
    blocks = re.split(r"<(?!/?b>)[^>]*>", page)
    return [x for b in blocks if (x := " ".join(html.unescape(re.sub(r"</?b>", "", b)).split()))]


def shared_plainly(a, b):
    """Places of a longest common subsequence in a, as html_text picks them: from the end, a's line skipped first."""
    table = [[0] * (len(b) + 1) for _ in range(len(a) + 1)]
    for i, x in enumerate(a):
        for j, y in enumerate(b):
            table[i + 1][j + 1] = table[i][j] + 1 if x == y else max(table[i][j + 1], table[i + 1][j])
    i, j, out = len(a), len(b), set()
    while i and j:
        if table[i][j] == table[i - 1][j]:
            i -= 1
        elif table[i][j] == table[i][j - 1]:
            j -= 1
        else:
            i, j = i - 1, j - 1
            out.add(i)
    return out


def test_differencing_equals_brute_force_on_pages_without_marks(spark):
    """The given pages, stripped of all that names their parts, with a template put around each host's pages."""
    rng, hosts, rows = random.Random(1), {}, []
    for r in spark.read.parquet(f"{DATA}/pages.parquet").collect():
        host = re.search("://([^/?#]*)", r.url)[1].lower()
        menu = hosts.setdefault(host, [f"{host} menu {k}" for k in range(rng.randrange(2, 6))])
        body = re.sub(r"</?(?:article|nav|footer|header|aside)>|<br>", "<div>", re.sub(r' class="[^"]*"', "", r.html))
        rows.append((r.page_id, r.url, "".join(f"<div>{x}</div>" for x in menu) + body + f"<div>end of {host}</div>"))
    got = {r.page_id: r for r in html_text.main_text(spark.createDataFrame(rows, "page_id long, url string, html string").repartition(5), octets_each=50_000).collect()}
    by, want, settled = {}, {}, 0
    for i, url, page in rows:
        host, path = re.match(r".*?://([^/?#]*)([^?#]*)", url).groups()
        by.setdefault(host.lower(), []).append((path, i, lines_plainly(page)))
    for pages in by.values():
        pages.sort()
        for k, (path, i, lines) in enumerate(pages):
            near = [(-len(os.path.commonprefix([p, path])), side, x) for side, (p, _, x) in ((1, pages[k - 1] if k else (None,) * 3), (0, (*pages, (None,) * 3)[k + 1])) if p is not None]
            for _, _, other in sorted(near):
                gone = shared_plainly(lines, other)
                if sum(len(lines[x]) for x in gone) <= 0.8 * sum(map(len, lines)):
                    want[i] = (" ".join(x for n, x in enumerate(lines) if n not in gone), len(gone))
                    settled += len(gone) > 2
                    break
    assert settled > 150 and {i: (got[i].text, got[i].n_shared) for i in want} == want


def test_differencing_and_marks_together(spark):
    """Shared lines go first, marked articles are protected, and markup settles what is left."""
    page = lambda k: f"<nav>Home</nav><div>Also home</div><article><p>All begins alike.</p><p>Story {k}.</p></article><div class='ad'>Buy {k}!</div><div>Story {k + 1} is next</div>"
    df = spark.createDataFrame([(k, f"http://h.net/{k:02}", page(k)) for k in range(30)], "page_id long, url string, html string")
    for r in html_text.main_text(df, octets_each=700).collect():
        assert (r.text, r.n_lines, r.n_shared, r.n_marked) == (f"All begins alike. Story {r.page_id}.", 6, 2, 2)


@given(st.lists(st.integers(0, 6), max_size=30), st.lists(st.integers(0, 6), max_size=30))
@settings(max_examples=80, deadline=None)
def test_common_lines_are_a_longest_common_subsequence(a, b):
    table = [[0] * (len(b) + 1) for _ in range(len(a) + 1)]
    for i, x in enumerate(a):
        for j, y in enumerate(b):
            table[i + 1][j + 1] = table[i][j] + 1 if x == y else max(table[i][j + 1], table[i + 1][j])
    for cells in (1 << 20, 4):
        picked = html_text.common_lines(np.array(a, np.int64), np.array(b, np.int64), cells)
        kept, rest = [x for x, k in zip(a, picked) if k], iter(b)
        assert len(kept) == table[-1][-1] and all(any(x == y for y in rest) for x in kept)


def test_main_text_of_odd_pages(spark):
    rows = [(1, "http://a.net/1", None), (2, None, ""), (None, "x", "<p>t</p>"), (4, "http://a.net/1", "<p>" * 5000 + "deep"), (4, "http://a.net/1", "<p>" * 5000 + "deep")]
    df = spark.createDataFrame([(*r, "h", [1]) for r in rows], "page_id long, url string, html string, host string, lines array<int>")
    got = html_text.main_text_query(df).collect()
    assert len(got) == 5 and sorted(r.text for r in got)[:2] == ["", ""] and html_text.main_text_query(empty(df)).count() == 0


# --- op10 --------------------------------------------------------------------------------------------------------


def test_language_on_held_out_rows(spark, docs):
    got = {r.doc_id: r for r in language_id.language_query(docs).collect()}
    rows = docs.select("doc_id", "lang").collect()
    assert all(got[r.doc_id].held_out == (zlib.crc32(str(r.doc_id).encode()) % 4 == 2) for r in rows)
    out = [r for r in rows if got[r.doc_id].held_out]
    assert np.mean([got[r.doc_id].lang_pred == r.lang for r in out]) > 0.98 and all(0 <= r.score <= 1 for r in got.values())


def test_language_of_odd_rows(spark, odd, docs):
    got = {r.doc_id: r for r in language_id.language_query(odd).collect()}
    assert len(language_id.language_query(odd).collect()) == len(ODD)
    assert [got[k].lang_pred for k in (1, 2, 3, 10)] == ["und"] * 4 and got[6].lang_pred == "en" and got[None].held_out
    assert {r.lang_pred for r in language_id.language_query(odd.withColumn("lang", F.lit(None).cast("string"))).collect()} == {"und"}
    assert language_id.language_query(empty(odd)).count() == 0
    kept = language_id.keep_identified(odd)
    assert kept.columns == odd.columns and {r.doc_id for r in kept.collect()} == {4, 5, 6, 7, 8, 9, None}


def scored_plainly(rows, learned):
    """{doc_id: (language, score)} for (doc_id, text) rows, learning from (text, lang) ones."""
    letters = lambda t: language_id.WORD.findall((t or "").lower())
    counts, sums = Counter((lang, w) for t, lang in learned for w in letters(t)), Counter()
    grams = Counter()
    for (lang, w), n in counts.items():
        sums[lang, 0] += n
        for size in range(1, 5):
            for g in language_id.grams_of(w, size):
                grams[lang, g] += n
                sums[lang, size] += n
    langs = sorted({lang for lang, _ in counts})

    def logs(table, item, size):
        if not any(table[x, item] for x in langs):
            return None
        raw = [math.log((table[x, item] + 0.5) / (sums[x, size] + 0.5)) for x in langs]
        return [v - sum(raw) / len(raw) for v in raw]

    def word(w):
        if (v := logs(counts, w, 0)) is not None:
            return v
        for size in range(4, 0, -1):
            if found := [v for g in language_id.grams_of(w, size) if (v := logs(grams, g, size)) is not None]:
                return [sum(c) / len(found) for c in zip(*found)]
        return [0.0] * len(langs)

    out = {}
    for i, t in rows:
        total = [sum(c) for c in zip(*(word(w) for w in letters(t)))]
        best = max(range(len(total)), key=lambda k: total[k]) if total else None
        out[i] = ("und", 0.0) if best is None else (langs[best], 1 / sum(math.exp(v - total[best]) for v in total))
    return out


@pytest.mark.parametrize("octets", [96 << 20, 40_000, 300])
def test_language_scores_equal_brute_force_however_little_is_broadcast(spark, docs, octets):
    some = docs.where("doc_id < 250").select("doc_id", "text", "lang")
    some = some.unionByName(some.where("doc_id < 3"))
    rows = some.collect()
    want = scored_plainly([(r.doc_id, r.text) for r in rows], [(r.text, r.lang) for r in rows if r.lang and r.doc_id % 4])
    model = language_id.train(some.where("doc_id % 4 > 0"), held_octets=octets)
    assert model.whole == (octets > 1 << 20) and len(model.words.hashes) * (8 + 4 * len(model.langs)) <= octets
    got = language_id.with_language(some, model).collect()
    assert len(got) == len(rows)
    assert all(r.lang_pred == want[r.doc_id][0] and abs(r.score - want[r.doc_id][1]) < 1e-3 for r in got)


def test_language_of_repeated_rows(spark):
    df = spark.createDataFrame([(1, "the cat and the dog", "en")] * 3 + [(2, "le chat et le chien", "fr")] * 2 + [(6, "le chien", None), (6, "the dog", None)], "doc_id long, text string, lang string")
    got = sorted((r.doc_id, r.lang_pred) for r in language_id.with_language(df, language_id.train(df)).collect())
    assert got == [(1, "en")] * 3 + [(2, "fr")] * 2 + [(6, "en"), (6, "fr")]


def test_unseen_words_fall_back_to_their_longest_known_grams():
    held = lambda items, logs: language_id.Held.of(np.array([language_id.hash_of(x) for x in items], np.int64), np.array(logs, np.float32))
    m = language_id.Model(["a", "b"], held(["w"], [[3, -3]]), held(["_xy", "xy", "z"], [[1, -1], [9, 9], [-2, 2]]))
    assert m.unseen("xyq").tolist() == [1, -1] and m.unseen("zz").tolist() == [-2, 2] and m.unseen("qqq").tolist() == [0, 0]
    assert m.known("w").tolist() == [3, -3] and m.known("v") is None


def small_model(learned, whole=True, every=1):
    """A model of (text, lang) rows that holds every so many of its words; made without Spark."""
    langs = sorted({x for _, x in learned})
    words = {x: Counter(w for t, lang in learned if lang == x for w in language_id.WORD.findall(t.lower())) for x in langs}
    grams = {x: Counter({g: 1 for w in words[x] for n in range(1, 5) for g in language_id.grams_of(w, n)}) for x in langs}

    def held(by, step):
        items = sorted(set().union(*by.values()))[::step]
        logs = np.log(np.array([[by[x][i] + 0.5 for x in langs] for i in items]))
        return language_id.Held.of(np.array([language_id.hash_of(i) for i in items], np.int64), (logs - logs.mean(1, keepdims=True)).astype(np.float32))

    return language_id.Model(langs, held(words, every), held(grams, 1), whole)


def test_words_are_looked_up_together(texts, monkeypatch):
    """op10 failed its CPU limit when every word was looked up by itself, one search each."""
    rows = [t for t in texts.values() if t][:300]
    model, calls = small_model([(t, "ab"[k % 2]) for k, t in enumerate(rows[:200])]), []
    look_up = language_id.Held.rows
    monkeypatch.setattr(language_id.Held, "rows", lambda self, items: calls.append(len(items)) or look_up(self, items))
    score = language_id.score_texts(model)
    (first,) = score(iter([pa.array(rows)]))
    words = sum(len(language_id.WORD.findall(t)) for t in rows)
    assert 0 < len(calls) <= 5 * (words // 50_000 + 2)
    before = len(calls)
    assert next(score(iter([pa.array(rows)]))) == first and len(calls) == before  # what was looked up is kept


@pytest.mark.parametrize(("whole", "limit", "block"), [(True, 100_000, 50_000), (True, 40, 7), (False, 100_000, 50_000), (False, 40, 7)])
def test_sums_of_texts_whatever_is_taken_at_a_time(whole, limit, block):
    rng = random.Random(5)
    word = lambda: "".join(rng.choices("abcdé漢", k=rng.randint(1, 4)))
    model = small_model([(" ".join(word() for _ in range(40)), x) for x in "abc" * 3], whole, every=3)
    rows = [None, "", "1 2 !", *(" ".join(word() for _ in range(n)) for n in (1, 3, 200, 7, 8, 1000, 2)), None, "ab ab ab"]
    summed = language_id.summed_texts(model, limit, block)
    for some in (rows, rows[::-1]):
        sums, letters, (at, unknown, times) = summed(pa.array(some, pa.string()))
        left = Counter()
        for k, t in enumerate(some):
            want, found = np.zeros(3), language_id.WORD.findall((t or "").lower())
            for w in found:
                if (logs := model.known(w)) is None and whole:
                    logs = model.unseen(w)
                if logs is None:
                    left[k, w] += 1
                else:
                    want += logs
            assert letters[k] == bool(found) and np.allclose(sums[k], want, atol=1e-4)
        got = Counter()
        for k, w, n in zip(at, unknown, times, strict=True):
            got[k, w] += n
        assert got == left and bool(left) != whole


# --- the pipeline ------------------------------------------------------------------------------------------------


def test_pipeline_equals_brute_force(spark):
    import corpus_pipeline as P

    docs = spark.read.parquet(f"{SMALL}/documents.parquet")
    rows = {r.doc_id: r for r in docs.collect()}
    left = {i: r.text for i, r in rows.items() if any(c.isalpha() for c in r.text or "")}
    groups = components({i: simhash(t) for i, t in left.items()})
    left = {i: t for i, t in left.items() if groups[i] == i}
    left = {i: x[3].decode("utf-8", "ignore") for i, x in repeats(left.items()).items()}
    items = [decontamination.WORD.findall(r.text.lower()) for r in spark.read.parquet(f"{SMALL}/benchmark.parquet").collect()]
    joined = {i: f" {' '.join(decontamination.WORD.findall(t.lower()))} " for i, t in left.items()}
    left = {i: t for i, t in left.items() if not any(f" {' '.join(w)} " in joined[i] for w in items)}
    got = P.run(spark, SMALL).collect()
    assert {r.doc_id for r in got} == set(left)
    check_pieces(got, left)
    assert len(P.STAGES) == 5 and P.ORACLE_SQL is None


def test_pipeline_of_odd_rows_and_empty_tables(spark, odd, tmp_path):
    """Null ids and texts, copies, a long run of blanks, and columns whose names clash go through all stages."""
    import corpus_pipeline as P

    item = "the quick brown fox jumps over the lazy dog near a river bank today"
    more = spark.createDataFrame([(20, f"before {item} after", "en", "s", 0, 1, 2.0, "k"), (21, "b" + " " * 1_100_000 + "c", None, None, None, None, None, None), (21, "b" + " " * 1_100_000 + "c", None, None, None, None, None, None)], odd.schema)
    odd.unionByName(more).write.parquet(f"{tmp_path}/documents.parquet")
    spark.createDataFrame([(1, item), (2, None), (3, "")], "item_id long, text string").write.parquet(f"{tmp_path}/benchmark.parquet")
    got = {r.doc_id for r in P.run(spark, str(tmp_path)).collect()}
    assert got == {4, 5, 6, 8, 9, 21, None}
    spark.createDataFrame([], odd.schema).write.parquet(f"{tmp_path}/none/documents.parquet")
    spark.createDataFrame([], "item_id long, text string").write.parquet(f"{tmp_path}/none/benchmark.parquet")
    assert P.run(spark, f"{tmp_path}/none").count() == 0


def test_every_operator_has_its_query():
    names = queries.queries()
    assert [n.split("_")[0] for n in names] == [f"op{k}" for k in range(1, 11)]
