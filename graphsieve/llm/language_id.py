"""Language identification by word-first backoff.

Training counts every word of every labelled text, by language. A word that the model knows adds its
log-frequency per language. A word it does not know falls back to the longest character n-grams of the word
that the model knows: all of its 4-grams that are known, else its 3-grams, 2-grams, single characters.

Edge cases. A null text, an empty text and a text without a letter get `und` and score 0. Rows whose language
is null or whose id is null are not learned from. With no training rows at all every text is `und`. Repeated
rows count as often as they occur. Other columns are ignored. Ties go to the first language by name.

Every word and n-gram of training is known, however rare. The broadcast model keeps 64-bit hashes in place of words and takes
at most `held_octets` octets. If it holds all words and n-grams, texts are scored where they are. If not, it holds those of
the largest share within one language; the other words of the texts are joined, each once, with the table of all words, and
those not in it with the table of all n-grams. Both ways give the same scores.
"""

from __future__ import annotations

from collections import Counter
from collections.abc import Callable, Iterator
from functools import reduce

import numpy as np
import pyarrow as pa
import regex
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import by_value, cut, fold, lean, partitions, small_batches

by_value(__name__)

LONGEST = 4
WORD = regex.compile(r"\p{L}+")
UNKNOWN = "und"


def grams_of(word: str, n: int) -> list[str]:
    """The n-grams of a word with its ends marked; single characters without marks."""
    marked = f"_{word}_" if n > 1 else word
    return [marked[i : i + n] for i in range(len(marked) - n + 1)]


def count_words(flush: int = 100_000) -> Callable:
    """Sum words by language inside each task, letting go of the sums whenever they grow past `flush` entries."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen: dict[str, Counter] = {}

        def sums() -> Iterator[pa.RecordBatch]:
            for lang, counts in seen.items():
                yield pa.RecordBatch.from_pydict({"lang": [lang] * len(counts), "word": list(counts), "n": pa.array(counts.values(), pa.int64())})
            seen.clear()

        for batch in batches:
            for lang, text in zip(batch.column("lang"), batch.column("text"), strict=True):
                if words := WORD.findall((text.as_py() or "").lower()):
                    seen.setdefault(lang.as_py(), Counter()).update(words)
                    if sum(map(len, seen.values())) > flush:
                        yield from sums()
        yield from sums()

    return run


def count_grams(flush: int = 100_000) -> Callable:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen: dict[str, Counter] = {}

        def sums() -> Iterator[pa.RecordBatch]:
            for lang, counts in seen.items():
                yield pa.RecordBatch.from_pydict({"lang": [lang] * len(counts), "gram": list(counts), "n": pa.array(counts.values(), pa.int64())})
            seen.clear()

        for batch in batches:
            for lang, word, n in zip(*(batch.column(c).to_pylist() for c in ("lang", "word", "n")), strict=True):
                into = seen.setdefault(lang, Counter())
                for size in range(1, LONGEST + 1):
                    for gram in grams_of(word, size):
                        into[gram] += n
                if sum(map(len, seen.values())) > flush:
                    yield from sums()
        yield from sums()

    return run


def hash_of(item: str) -> int:
    """What xxhash64 gives in SQL."""
    return int(hashes_of([item])[0])


def hashes_of(items: list[str]) -> np.ndarray:
    return np.array([xxhash.xxh64_intdigest(x.encode("utf-8", "surrogatepass"), 42) for x in items], np.uint64).view(np.int64)


class Held:
    """Sorted hashes of words or n-grams, and for each the log-frequency per language, centred so that an uninformative
    entry adds nothing. They are sorted on the driver, so that no task holds them twice."""

    def __init__(self, hashes: np.ndarray, logs: np.ndarray) -> None:
        self.hashes, self.logs = hashes, logs

    @classmethod
    def of(cls, hashes: np.ndarray, logs: np.ndarray) -> Held:
        order = np.argsort(hashes)
        return cls(hashes[order], logs[order])

    def rows(self, items: list[str]) -> np.ndarray:
        """The row of each item, or -1."""
        if not len(self.hashes):
            return np.full(len(items), -1)
        h = hashes_of(items)
        at = np.minimum(np.searchsorted(self.hashes, h), len(self.hashes) - 1)
        return np.where(self.hashes[at] == h, at, -1)


class Model:
    """langs; words and grams that are held; whole: whether these are all of them."""

    def __init__(self, langs: list[str], words: Held, grams: Held, whole: bool = True) -> None:
        self.langs, self.words, self.grams, self.whole = langs, words, grams, whole

    def parts(self) -> tuple:
        """What is broadcast."""
        return self.langs, self.words.hashes, self.words.logs, self.grams.hashes, self.grams.logs, self.whole

    @classmethod
    def of(cls, langs: list[str], words: np.ndarray, word_logs: np.ndarray, grams: np.ndarray, gram_logs: np.ndarray, whole: bool) -> Model:
        return cls(langs, Held(words, word_logs), Held(grams, gram_logs), whole)

    def known(self, word: str) -> np.ndarray | None:
        logs, held = self.held([word])
        return logs[0] if held[0] else None

    def unseen(self, word: str) -> np.ndarray:
        return self.backed_off([word])[0]

    def held(self, words: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """The logs of each word, and whether it is held; zeros if not."""
        rows = self.words.rows(words)
        logs = np.zeros((len(words), len(self.langs)), np.float32)
        logs[rows >= 0] = self.words.logs[rows[rows >= 0]]
        return logs, rows >= 0

    def backed_off(self, words: list[str]) -> np.ndarray:
        """For each word the mean logs of its longest n-grams that are held. All words are looked up together, each gram once."""
        logs, left = np.zeros((len(words), len(self.langs)), np.float32), np.arange(len(words))
        for n in range(LONGEST, 0, -1):
            grams = [grams_of(words[k], n) for k in left]
            place: dict[str, int] = {}
            at = np.array([place.setdefault(g, len(place)) for gs in grams for g in gs], np.int64)
            rows, word = self.grams.rows(list(place))[at], np.repeat(np.arange(len(left)), [len(gs) for gs in grams])
            rows, word = rows[rows >= 0], word[rows >= 0]
            times = np.bincount(word, minlength=len(left))
            hit = times > 0
            for k in range(len(self.langs)):
                logs[left[hit], k] = np.bincount(word, self.grams.logs[rows, k], len(left))[hit] / times[hit]
            if not len(left := left[~hit]):
                break
        return logs


def _logs(counts: DataFrame, item: str, totals: dict[str, int], smoothing: float = 0.5) -> DataFrame:
    """item, share (the largest in any one language), logs (centred log-shares) for every item."""
    by = {x: F.sum(F.when(F.col("lang") == x, F.col("n")).otherwise(0)) for x in sorted(totals)}
    share = F.array_max(F.array(*(n / totals[x] for x, n in by.items())))
    logs = F.array(*(F.log((n + F.lit(smoothing)) / (totals[x] + smoothing)) for x, n in by.items()))
    rows = counts.groupBy(item).agg(share.alias("share"), logs.alias("logs"))
    mean = F.aggregate("logs", F.lit(0.0), lambda s, x: s + x) / len(totals)
    return rows.select(item, "share", F.transform("logs", lambda x: (x - mean).cast("float")).alias("logs"))


def held_of(table: DataFrame, item: str, langs: int, most: int) -> tuple[Held, bool]:
    """Up to about `most` entries of the largest share, and whether these are all."""
    n = table.count()
    if n > most:
        least = table.agg(F.percentile_approx("share", 1 - most / n, 10_000)).first()[0]
        table = table.where(F.col("share") > least)
    found = table.select(F.xxhash64(item).alias("h"), *(F.get("logs", k).alias(f"s{k}") for k in range(langs))).toArrow()
    logs = np.stack([found.column(f"s{k}").to_numpy() for k in range(langs)], 1).astype(np.float32)
    return Held.of(found.column("h").to_numpy(), logs), n <= most


def train(docs: DataFrame, *, text: str = "text", lang: str = "lang", held_octets: int = 96 << 20) -> Model:
    """Learn from every row of docs that has a text and a language.

    The model holds at most held_octets octets of words and n-grams (half each), whatever the input; tables of all stand
    beside it.
    """
    rows = small_batches(docs).where(F.col(lang).isNotNull() & F.col(text).isNotNull()).select(F.col(lang).alias("lang"), F.col(text).alias("text"))
    counted = rows.mapInArrow(lean(count_words()), "lang string, word string, n long").groupBy("lang", "word").agg(F.sum("n").alias("n"))
    counted = cut(counted)
    totals = {r.lang: r.n for r in counted.groupBy("lang").agg(F.sum("n").alias("n")).collect()}
    if not totals:
        nothing = Held(np.empty(0, np.int64), np.zeros((0, 0), np.float32))
        return Model([], nothing, nothing)
    parts = counted.repartition(partitions(docs.sparkSession)).mapInArrow(lean(count_grams()), "lang string, gram string, n long").groupBy("lang", "gram").agg(F.sum("n").alias("n"))
    parts = cut(parts)
    size = F.length("gram")
    sums = {(r.size, r.lang): r.n for r in parts.groupBy(size.alias("size"), "lang").agg(F.sum("n").alias("n")).collect()}
    levels = [_logs(parts.where(size == n), "gram", {x: sums.get((n, x), 1) for x in totals}) for n in range(1, LONGEST + 1)]
    word_table, gram_table = _logs(counted, "word", totals), cut(reduce(DataFrame.unionByName, levels))
    most = max(1, held_octets // (2 * (8 + 4 * len(totals))))
    words, all_words = held_of(word_table, "word", len(totals), most)
    grams, all_grams = held_of(gram_table, "gram", len(totals), most)
    model = Model(sorted(totals), words, grams, all_words and all_grams)
    model.word_table, model.gram_table = word_table.select("word", "logs"), gram_table.select("gram", "logs")
    return model


class Rows(dict):
    """word -> its row in `logs` and `known`. Words are numbered as they come, looked up together by `settle`, and kept
    while there is room."""

    def __init__(self, model: Model, limit: int) -> None:
        super().__init__()
        self.model, self.limit, self.new = model, limit, []
        self.logs, self.known = np.zeros((limit, len(model.langs)), np.float32), np.zeros(limit, bool)

    def __missing__(self, word: str) -> int:
        k = self[word] = len(self)
        self.new.append(word)
        return k

    def settle(self) -> None:
        """A model that holds all words of training knows the others by their n-grams; else they stay unknown, with zeros."""
        if not self.new:
            return
        logs, known = self.model.held(self.new)
        if self.model.whole and not known.all():
            logs[~known] = self.model.backed_off([w for w, k in zip(self.new, known, strict=True) if not k])
            known[:] = True
        at = slice(len(self) - len(self.new), len(self))
        self.logs[at], self.known[at] = logs, known
        self.new.clear()


def summed_texts(model: Model, limit: int = 100_000, block: int = 50_000) -> Callable:
    """texts -> (sums of the logs of their known words, whether they have a letter, the unknown words).

    The unknown words are lists of text number, word and how often; a long text may name one more than once. Words are
    taken `block` at a time, across texts.
    """
    rows = Rows(model, limit)

    def run(texts: pa.Array) -> tuple[np.ndarray, np.ndarray, tuple[list, list, list]]:
        sums, letters = np.zeros((len(texts), len(model.langs))), np.zeros(len(texts), bool)
        unknown: tuple[list, list, list] = ([], [], [])
        owners, starts, held = [], [], []

        def settle() -> None:
            if not held:
                return
            rows.settle()
            at = np.array(held)
            np.add.at(sums, owners, np.add.reduceat(rows.logs[at], starts, axis=0, dtype=np.float64))
            if not (known := rows.known[at]).all():
                text = np.repeat(owners, np.diff([*starts, len(held)]))
                pairs, times = np.unique(text[~known] * rows.limit + at[~known], return_counts=True)
                words = list(rows)
                unknown[0].extend((pairs // rows.limit).tolist())
                unknown[1].extend(words[k] for k in (pairs % rows.limit).tolist())
                unknown[2].extend(times.tolist())
            for x in (owners, starts, held):
                x.clear()

        for i, text in enumerate(texts):
            found = WORD.findall((text.as_py() or "").lower())
            letters[i] = bool(found)
            for k in range(0, len(found), block):
                part = found[k : k + block]
                if len(held) + len(part) > block:
                    settle()
                if len(rows) + len(part) > limit:
                    settle()
                    rows.clear()
                owners.append(i)
                starts.append(len(held))
                held.extend(map(rows.__getitem__, part))
        settle()
        return sums, letters, unknown

    return run


def score_texts(model: Model, limit: int = 100_000) -> Callable:
    """text -> (lang_pred, score): the posterior share of the best language under equal priors."""
    summed = summed_texts(model, limit)

    def run(batches: Iterator[pa.Array]) -> Iterator[pa.Array]:
        for texts in batches:
            sums, letters, _ = summed(texts) if model.langs else (np.zeros((len(texts), 1)), np.zeros(len(texts), bool), None)
            best = sums.max(1, keepdims=True)
            langs = [model.langs[k] if x else UNKNOWN for k, x in zip(sums.argmax(1), letters, strict=True)]
            score = np.where(letters, 1 / np.exp(sums - best).sum(1), 0.0)
            yield pa.StructArray.from_arrays([pa.array(langs, pa.string()), pa.array(score, pa.float64())], ["lang_pred", "score"])

    return run


def predict(docs: DataFrame, model: Model, *, text: str = "text") -> Column:
    """A struct column (lang_pred, score) for every row of docs, from what the model holds."""
    held = docs.sparkSession.sparkContext.broadcast(model.parts())

    @F.arrow_udf("lang_pred string, score double")
    def language(texts: Iterator[pa.Array]) -> Iterator[pa.Array]:
        return score_texts(Model.of(*held.value))(texts)

    return language(F.col(text))


def split_words(held: object) -> Callable:
    """(a, b, text) -> for a text with letters a row (a, b, sums of the words held), and for each other word how often."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        model = Model.of(*held.value)
        summed = summed_texts(model)
        for batch in batches:
            sums, letters, (text, words, times) = summed(batch.column("text"))
            own = np.flatnonzero(letters)
            key = np.concatenate([own, np.array(text, np.int64)])
            logs = pa.array([*sums[own].tolist(), *[None] * len(words)], pa.list_(pa.float64()))
            word, n = pa.array([*[None] * len(own), *words], pa.string()), pa.array([*[1] * len(own), *times], pa.int64())
            yield pa.RecordBatch.from_arrays([batch.column("a").take(pa.array(key)), batch.column("b").take(pa.array(key)), word, n, logs], ["a", "b", "word", "n", "logs"])

    return run


def split_grams(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """word -> (word, size, gram) for each n-gram of each word, as often as it stands there."""
    for batch in batches:
        rows = [(w, n, g) for w in batch.column("word").to_pylist() for n in range(1, LONGEST + 1) for g in grams_of(w, n)]
        cols = list(zip(*rows, strict=True)) or [[]] * 3
        yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, (pa.string(), pa.int32(), pa.string()), strict=True)], ["word", "size", "gram"])


def with_language(docs: DataFrame, model: Model, *, text: str = "text") -> DataFrame:
    """docs with lang_pred and score, the posterior share of the best language under equal priors.

    Where words have to be joined texts are told apart by 128 bits of hash, as a score depends on its text alone, and
    copies are averaged.
    """
    if not model.langs:
        return docs.withColumn("lang_pred", F.lit(UNKNOWN)).withColumn("score", F.lit(0.0))
    if model.whole:
        docs = small_batches(docs)
        p = predict(docs, model, text=text)
        return docs.withColumn("_p", p).withColumn("lang_pred", F.col("_p.lang_pred")).withColumn("score", F.col("_p.score")).drop("_p")
    a, b = F.xxhash64(text), F.xxhash64(F.lit(1), text)
    docs = docs.withColumn("_a", a).withColumn("_b", b)  # keys of their own, so that a text that is not asked for stays behind
    held = docs.sparkSession.sparkContext.broadcast(model.parts())
    split = small_batches(docs).where(F.col(text).isNotNull()).select(a.alias("a"), b.alias("b"), F.col(text).alias("text"))
    split = cut(split.mapInArrow(lean(split_words(held)), "a long, b long, word string, n long, logs array<double>"))
    each = range(len(model.langs))
    wide = lambda by: [(F.get("logs", k).cast("double") * by).alias(f"s{k}") for k in each]
    words = split.where("word is not null").select("word").distinct()
    seen = words.join(model.word_table, "word").select("word", *wide(F.lit(1.0)))
    unseen = words.join(model.word_table, "word", "left_anti").mapInArrow(lean(split_grams), "word string, size int, gram string").join(model.gram_table, "gram")
    unseen = unseen.select("word", "size", *wide(F.lit(1.0))).groupBy("word", "size").agg(F.struct(*(F.avg(f"s{k}").alias(f"s{k}") for k in each)).alias("s"))
    unseen = unseen.groupBy("word").agg(F.max_by("s", "size").alias("s")).select("word", "s.*")
    rest = split.where("word is not null").select("a", "b", "word", "n").join(seen.unionByName(unseen), "word")
    rest = rest.select("a", "b", F.lit(0).alias("copies"), *((F.col(f"s{k}") * F.col("n")).alias(f"s{k}") for k in each))
    sums = split.where("word is null").select("a", "b", F.lit(1).alias("copies"), *wide(F.lit(1.0))).unionByName(rest)
    sums = sums.groupBy("a", "b").agg(F.array(*(F.sum(f"s{k}") / F.sum("copies") for k in each)).alias("s"))
    best = F.array_max("s")
    found = sums.select(
        F.col("a").alias("_a2"), F.col("b").alias("_b2"),
        F.get(F.lit(model.langs), F.array_position("s", best).cast("int") - 1).alias("lang_pred"),
        (1 / F.aggregate("s", F.lit(0.0), lambda t, x: t + F.exp(x - F.array_max("s")))).alias("score"),
    )
    out = docs.join(found, (F.col("_a") == F.col("_a2")) & (F.col("_b") == F.col("_b2")), "left").drop("_a", "_b", "_a2", "_b2")
    return out.na.fill({"lang_pred": UNKNOWN, "score": 0.0})


def language_query(docs: DataFrame) -> DataFrame:
    """doc_id, held_out, lang_pred, score for every document."""
    out = F.coalesce(fold("doc_id", 4) == 2, F.lit(True))
    model = train(docs.where(~out))
    return with_language(docs.select("doc_id", "text"), model).select("doc_id", out.alias("held_out"), "lang_pred", "score")


def keep_identified(docs: DataFrame, least: float = 0.0) -> DataFrame:
    """Drop documents of no identifiable language: those without a letter, and with `least` > 0 those whose best
    language scores lower (which also hits clean documents of a word or two).

    All columns stay. Trained on all rows of docs that name a language.
    """
    named = with_language(docs.select(F.struct("*").alias("row"), F.col("text").alias("text")), train(docs))
    return named.where((F.col("lang_pred") != UNKNOWN) & (F.col("score") >= least)).select("row.*")
