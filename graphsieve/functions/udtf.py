"""Table functions for SQL users, and the search as a view."""

from __future__ import annotations

import sys
from collections.abc import Iterator

from pyspark import cloudpickle
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.engine import mask_match
from ..operators.index import NeighbourhoodIndex
from ..plans.enumeration import DepthFirstEnumerator
from ..plans.pattern import Pattern, edge_edit_distance
from ..plans.trees import spanning_trees
from ..sources.graphs import LabeledGraph

# Executors need no copy of this repository: what runs there is sent along.
cloudpickle.register_pickle_by_value(sys.modules["graphsieve"])


@F.udtf(returnType="mask bigint, edges string, absent int")
class NearGraphs:
    """near_graphs(pattern_json, theta)"""

    def eval(self, pattern: str, theta: int) -> Iterator[tuple[int, str, int]]:
        p = Pattern.from_json(pattern)
        for x in p.near_graphs(theta):
            yield x, ",".join(str(e) for e in range(p.z) if x >> e & 1), p.z - x.bit_count()


@F.udtf(returnType="turn int, edges string")
class EnumerationOrder:
    """enumeration_order(z, theta): the sequences in depth-first order, ranks counted from 1"""

    def eval(self, z: int, theta: int) -> Iterator[tuple[int, str]]:
        for k, s in enumerate(DepthFirstEnumerator(z, theta)):
            yield k, ",".join(str(r + 1) for r in s)


@F.udtf(returnType="tree int, edges string")
class SpanningTrees:
    """spanning_trees(pattern_json, count, seed)"""

    def eval(self, pattern: str, count: int, seed: int) -> Iterator[tuple[int, str]]:
        p = Pattern.from_json(pattern)
        for k, t in enumerate(spanning_trees(p, count, seed)):
            yield k, ",".join(str(e) for e in range(p.z) if t >> e & 1)


def edit_distance(one: str, other: str) -> float:
    """edge_edit_distance of two small patterns in JSON; for tests and reports, not for hot paths."""
    return float(edge_edit_distance(Pattern.from_json(one), Pattern.from_json(other)))


def register(spark: SparkSession) -> None:
    """Make the functions known to SQL."""
    spark.udtf.register("near_graphs", NearGraphs)
    spark.udtf.register("enumeration_order", EnumerationOrder)
    spark.udtf.register("spanning_trees", SpanningTrees)
    spark.udf.register("edge_edit_distance", edit_distance, "double")


def match_view(spark: SparkSession, name: str, graph: LabeledGraph, index: NeighbourhoodIndex, pattern: str, theta: int) -> DataFrame:
    """Run a search (pattern in the text form of Pattern.from_text) and give its mappings as a temporary view."""
    found = mask_match(graph, index, Pattern.from_text(pattern), theta).mappings
    found.createOrReplaceTempView(name)
    return found
