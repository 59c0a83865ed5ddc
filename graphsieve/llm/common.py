"""What several corpus operators share: cutting lineage, shipping code to
executors by value, hash folds, and finding neighbours in a global order
without a global window."""

from __future__ import annotations

import ctypes
import json
import sys
from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark import cloudpickle
from pyspark.sql import Column, DataFrame, Row, SparkSession
from pyspark.sql import functions as F

from ..lineage import cut, shared_folder


def by_value(module_name: str) -> None:
    """Pickle a module's functions by value, so that executors need no copy of this repository."""
    cloudpickle.register_pickle_by_value(sys.modules[module_name])


by_value(__name__)
__all__ = ["bucket_of", "by_value", "constant", "cut", "fold", "give_back", "lean", "ordered_buckets", "partitions", "shared_folder", "small_batches", "text_octets", "type_of", "with_guests"]


def small_batches(df: DataFrame, rows: int = 1000) -> DataFrame:
    """df on a session of its own, in which Python gets at most so many rows at a time: they hold whole texts.

    The session is a clone: it has the caller's settings, views and functions, and the caller's keeps its own batch
    size. What is built on the result runs on the clone.
    """
    spark, key = df.sparkSession, "spark.sql.execution.arrow.maxRecordsPerBatch"
    if 0 < int(spark.conf.get(key)) <= rows:
        return df
    clone = spark._jsparkSession.cloneSession()
    own = SparkSession(spark._sc, clone)
    own.conf.set(key, str(rows))
    return DataFrame(spark._jvm.org.apache.spark.sql.classic.Dataset.ofRows(clone, df._jdf.queryExecution().analyzed()), own)


def give_back() -> None:
    """Hand memory that this process has freed back to the system, which allocators otherwise keep for later."""
    pa.default_memory_pool().release_unused()
    if (trim := getattr(ctypes.CDLL(None), "malloc_trim", None)) is not None:
        trim(0)


def lean(run: Callable[[Iterator], Iterator]) -> Callable[[Iterator], Iterator]:
    """run, a function of batches for executors, that gives memory back when it ends: its Python process stays for the
    next tasks, beside others that wait and those that work."""

    def wrapped(batches: Iterator) -> Iterator:
        yield from run(batches)
        give_back()

    return wrapped


def fold(doc_id: str, parts: int) -> Column:
    """crc32 of an id written as text, modulo parts; null for a null id."""
    return F.crc32(F.col(doc_id).cast("string").cast("binary")) % parts


def text_octets(df: DataFrame, column: str) -> int:
    """Bytes of text in the whole table: one narrow aggregate."""
    return df.agg(F.sum(F.octet_length(column))).first()[0] or 0


def partitions(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions"))


def constant(values: list, kind: str) -> Column:
    """An array literal of this element type, sent to the JVM as one text however long it is."""
    plain = [v.asDict(True) if isinstance(v, Row) else v for v in values]
    return F.from_json(F.lit(json.dumps(plain)), f"array<{kind}>")


def bucket_of(value: Column, starts: list, kind: str) -> Column:
    """How many of the sorted starts are at or below value, by binary search inside one expression."""
    if not starts:
        return F.lit(0)
    steps, table = [1 << k for k in reversed(range(len(starts).bit_length()))], constant(starts, kind)

    def step(at: Column, by: Column) -> Column:
        return F.when(at + by > len(starts), at).when(F.get(table, at + by - 1) <= value, at + by).otherwise(at)

    return F.aggregate(F.lit(steps), F.lit(0), step)


def type_of(df: DataFrame, column: str) -> str:
    return df.schema[column].dataType.simpleString()


def ordered_buckets(df: DataFrame, key: str, octets_each: int, size: Column | None = None, most: int = 100_000) -> tuple[list, list]:
    """Cut the order of a key without nulls into buckets of about octets_each octets, size being a row's octets.

    Returns the sorted start keys, and for each bucket that has rows (bucket, first key, last key), in order. The
    driver sees four keys for each bucket, picked by hash, of which every fourth starts one: so buckets are of even size,
    as with Spark's own range partitioning, whose bounds the driver holds too. Beyond `most` buckets they grow instead
    (100 TB of text: a GB each). Only rows of one key stay together.
    """
    n, octets = df.agg(F.count("*"), F.sum(F.lit(1) if size is None else size)).first()
    one_in = max(1, -(-n * octets_each // max(1, octets or 0)), -(-n // most))
    picked = F.pmod(F.xxhash64(key), F.lit(max(1, one_in // 4))) == 0
    starts = sorted(r[0] for r in df.where(picked).select(key).distinct().collect())[:: 4 if one_in >= 4 else one_in] if one_in < n else []
    ends = df.groupBy(bucket_of(F.col(key), starts, type_of(df, key)).alias("b")).agg(F.min(key).alias("lo"), F.max(key).alias("hi")).collect()
    return starts, sorted((r.b, r.lo, r.hi) for r in ends)


def with_guests(df: DataFrame, key: str, cut_at: tuple[list, list], *, ahead: bool = True, behind: bool = False, around: bool = False) -> DataFrame:
    """Add bucket and guest to df, so that each row meets its neighbours in key order inside its own bucket.

    Own rows have guest 0. With ahead, the rows of a bucket's first key also go to the bucket before it, as guest
    1; around sends those of the very first to the last bucket. With behind, the rows of a bucket's last key also
    go to the bucket after it, as guest -1. Ordered by guest and key, every own row stands next to its neighbours.
    """
    starts, ends = cut_at
    n = len(starts) + 1
    lo, hi, before, after = ([None] * n for _ in range(4))
    for k, (b, low, high) in enumerate(ends):
        lo[b], hi[b] = low, high
        before[b] = ends[k - 1][0] if k or around else None
        after[b] = ends[k + 1][0] if k + 1 < len(ends) else None
    kind = type_of(df, key)
    own = lambda xs, of: F.get(constant(xs, of), F.col("bucket"))
    visit = lambda xs, to, guest: F.when(F.col(key) == own(xs, kind), F.struct(own(to, "int").alias("bucket"), F.lit(guest).alias("guest")))
    places = [F.struct(F.col("bucket"), F.lit(0).alias("guest"))]
    if ahead:
        places.append(visit(lo, before, 1))
    if behind:
        places.append(visit(hi, after, -1))
    dealt = df.withColumn("bucket", bucket_of(F.col(key), starts, kind))
    dealt = dealt.withColumn("place", F.explode(F.filter(F.array(*places), lambda p: p["bucket"].isNotNull())))
    return dealt.withColumn("bucket", F.col("place.bucket")).withColumn("guest", F.col("place.guest")).drop("place")
