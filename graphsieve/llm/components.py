"""Connected components by contraction, on tables only.

Every round hooks each node to its smallest neighbour, shortens the chains of hooks twice, and replaces the
links by links between the nodes they hang from. A round at least halves the nodes that still have links, so
the number of rounds grows with the logarithm of the input. Star centres with many links are pre-aggregated
(the hook is a minimum) and otherwise meet only joins that Spark may split.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import cut


def connected_components(links: DataFrame, a: str = "a", b: str = "b") -> DataFrame:
    """(node, component) for every node of links; component is the smallest node it reaches.

    Self-links and repeated links are harmless, links with a null end are ignored. No links give no rows.
    """
    edges = cut(links.where(F.col(a) != F.col(b)).select(F.least(a, b).alias("a"), F.greatest(a, b).alias("b")).distinct())
    labels = None
    while not edges.isEmpty():
        both = edges.unionByName(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))
        hooks = cut(both.groupBy(F.col("a").alias("node")).agg(F.least(F.min("b"), F.first("a")).alias("up")))
        for _ in range(2):
            above = hooks.select(F.col("node").alias("up"), F.col("up").alias("top"))
            hooks = hooks.join(above, "up").select("node", F.col("top").alias("up"))
        hooks = cut(hooks)
        if labels is None:
            labels = hooks.select("node", F.col("up").alias("component"))
        else:
            moved = labels.join(hooks.select(F.col("node").alias("component"), "up"), "component", "left")
            labels = moved.select("node", F.coalesce("up", "component").alias("component"))
        labels = cut(labels)
        at = lambda end: hooks.select(F.col("node").alias(end), F.col("up").alias(f"{end}_up"))  # noqa: B023, E731
        moved = edges.join(at("a"), "a").join(at("b"), "b").where("a_up != b_up")
        edges = cut(moved.select(F.least("a_up", "b_up").alias("a"), F.greatest("a_up", "b_up").alias("b")).distinct())
    if labels is None:
        kind = links.schema[a].dataType.simpleString()
        return links.sparkSession.createDataFrame([], f"node {kind}, component {kind}")
    return labels
