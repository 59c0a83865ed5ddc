"""Cost and accuracy measures."""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.pattern import Pattern
from ..sources.graphs import LabeledGraph
from . import bloom
from .candidates import vertex_candidates
from .index import NeighbourhoodIndex, class_bits, two_hop_labels
from .matching import mapping_columns
from .results import MatchResult


def timed(action: Callable[[], object]) -> tuple[float, object]:
    began = time.perf_counter()
    out = action()
    return time.perf_counter() - began, out


def index_build(build: Callable[[], NeighbourhoodIndex | DataFrame], path: str) -> float:
    """Seconds to build an index and write it."""

    def run() -> None:
        made = build()
        made.save(path) if isinstance(made, NeighbourhoodIndex) else made.write.mode("overwrite").parquet(path)

    return timed(run)[0]


def index_size(spark: object, path: str) -> int:
    """Bytes of a written index, through the file system that Spark uses for the path."""
    place = spark._jvm.org.apache.hadoop.fs.Path(path)
    return place.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).getContentSummary(place).getLength()


def query_time(search: Callable[[], MatchResult], repeats: int = 3) -> float:
    """Median seconds from the call to the last row, results thrown away; one run before that does not count."""

    def run() -> None:
        search().found.write.format("noop").mode("overwrite").save()

    run()
    return sorted(timed(run)[0] for _ in range(repeats))[repeats // 2]


def recall(found: MatchResult, truth: MatchResult) -> DataFrame:
    """One row: found, truth, hit, and hit / truth in thousandths (null without truth)."""
    cols = mapping_columns(truth.pattern)
    t, f = truth.found.select(*cols), found.found.select(*cols)
    one = lambda df, name: df.agg(F.count("*").alias(name))
    rows = one(f, "found").crossJoin(one(t, "truth")).crossJoin(one(t.join(f, cols, "left_semi"), "hit"))  # one row each
    return rows.withColumn("recall_thousandths", F.when(F.col("truth") > 0, F.floor(F.col("hit") * 1000 / F.col("truth"))).cast("long"))


def precision(found: MatchResult, truth: MatchResult) -> DataFrame:
    """One row: found and how many of them are not true answers."""
    cols = mapping_columns(truth.pattern)
    f = found.found.select(*cols)
    wrong = f.join(truth.found.select(*cols), cols, "left_anti")
    return f.agg(F.count("*").alias("found")).crossJoin(wrong.agg(F.count("*").alias("wrong")))  # one row each


def completeness(found: MatchResult, truth: DataFrame) -> DataFrame:
    """One row: mappings missing from found, and mappings that found has beyond the truth."""
    cols = mapping_columns(found.pattern)
    f, t = found.found.select(*cols), truth.select(*cols)
    return t.exceptAll(f).agg(F.count("*").alias("missing")).crossJoin(f.exceptAll(t).agg(F.count("*").alias("surplus")))  # one row each


def recovered(results: dict[int, MatchResult], planted: dict[int, tuple[int, ...]]) -> dict[int, bool]:
    """For each query, whether its planted mapping is among the answers."""
    out = {}
    for qid, r in results.items():
        ok = F.lit(True)
        for c, v in zip(mapping_columns(r.pattern), planted[qid], strict=True):
            ok &= F.col(c) == v
        out[qid] = not r.found.where(ok).isEmpty()
    return out


def bloom_tests(graph: LabeledGraph, index: NeighbourhoodIndex) -> DataFrame:
    """size_class, tests, members, false_negatives, false_positives over every vertex and label of the graph."""
    labels = graph.vertices.select("label").distinct().agg(F.collect_list("label").alias("all"))  # one row, the alphabet
    exact = two_hop_labels(graph).groupBy("id").agg(F.collect_set("label").alias("n2"))
    bits = class_bits(index.layout, F.col("size_class"))
    rows = index.rows.select("id", "size_class", "words").join(exact, "id", "left").crossJoin(F.broadcast(labels))
    each = rows.select("size_class", "words", F.coalesce("n2", F.array().cast("array<string>")).alias("n2"), F.explode("all").alias("x"))
    each = each.select("size_class", F.array_contains("n2", F.col("x")).alias("member"), bloom.might_contain(F.col("words"), F.col("x"), bits, index.layout.hashes).alias("said"))
    n = lambda c: F.sum(c.cast("long"))
    return each.groupBy("size_class").agg(F.count("*").alias("tests"), n(F.col("member")).alias("members"), n(F.col("member") & ~F.col("said")).alias("false_negatives"), n(~F.col("member") & F.col("said")).alias("false_positives"))


def candidate_fpr(e: float, tests: int) -> float:
    """How likely one of so many membership tests is wrong."""
    return 1 - (1 - e) ** tests


def measured_candidate_surplus(filtered: NeighbourhoodIndex, exact: NeighbourhoodIndex, p: Pattern, theta: int, mode: str = "relaxed") -> DataFrame:
    """qv, filtered, exact: candidates with the filter and with exact label sets."""
    count = lambda ix, name: vertex_candidates(ix, p, theta, mode).groupBy("qv").agg(F.count("*").alias(name))
    both = count(filtered, "filtered").join(count(exact, "exact"), "qv", "left")
    return both.select("qv", "filtered", F.coalesce("exact", F.lit(0)).alias("exact"))


def speedup(seconds: dict[str, float], of: str) -> dict[str, float]:
    """How many times longer the other methods take."""
    return {k: v / seconds[of] for k, v in seconds.items() if k != of}


def plan_costs(df: DataFrame) -> dict[str, int]:
    """Operators of the physical plan that cost most on a cluster."""
    text = df._jdf.queryExecution().executedPlan().toString()
    return {k: text.count(k) for k in ("Exchange hashpartitioning", "BroadcastExchange", "SortMergeJoin", "BroadcastHashJoin", "BroadcastNestedLoopJoin", "CartesianProduct", "BatchEvalPython", "ArrowEvalPython")}
