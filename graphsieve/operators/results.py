"""Results of a search, and what a user of the matches asks next."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.pattern import Pattern
from .matching import has_edge, m, mapping_columns, mask_type, mask_value, with_distance


@dataclass
class MatchResult:
    """found: (m0.., present), one row per mapping; stats: what the search did."""

    pattern: Pattern
    theta: int
    found: DataFrame
    stats: dict[str, object] = field(default_factory=dict)

    @property
    def mappings(self) -> DataFrame:
        """m0.., present, distance."""
        return with_distance(self.found, self.pattern)

    @property
    def pairs(self) -> DataFrame:
        """near_graph, m0..: every connected near graph with each of its mappings."""
        p = self.pattern
        masks = list(p.near_graphs(self.theta))
        rows = [(mask_value(p, y), ",".join(str(e) for e in range(p.z) if x >> e & 1)) for y in masks for x in masks if x & y == x]
        names = self.found.sparkSession.createDataFrame(rows, f"present {mask_type(p)}, near_graph string")
        return self.found.join(F.broadcast(names), "present").select("near_graph", *mapping_columns(p))

    @property
    def occurrences(self) -> DataFrame:
        """edges, distance: the subgraphs of the graph that are matched, mappings forgotten."""
        p = self.pattern

        def name(e: int) -> object:
            a, b, _ = p.edges[e]
            x, y = F.col(m(a)), F.col(m(b))
            if not p.directed:
                x, y = F.least(x, y), F.greatest(x, y)
            return F.when(has_edge(p, F.col("present"), e), F.concat_ws("-", x.cast("string"), y.cast("string")))

        edges = F.array_join(F.array_sort(F.filter(F.array(*map(name, range(p.z))), lambda x: x.isNotNull())), ",")
        return self.mappings.withColumn("edges", edges).groupBy("edges").agg(F.min("distance").alias("distance"))

    def exists(self) -> bool:
        return not self.found.isEmpty()

    def explain(self) -> str:
        return "\n".join(f"{k}: {v}" for k, v in self.stats.items())


def missing_edges(r: MatchResult) -> DataFrame:
    """m0.., eid, a, b, src, dst: the query edges that each match lacks, as pairs of graph vertices."""
    p = r.pattern
    rows = F.array(*(F.when(~has_edge(p, F.col("present"), e), F.struct(F.lit(e).alias("eid"), F.lit(a).alias("a"), F.lit(b).alias("b"), F.col(m(a)).alias("src"), F.col(m(b)).alias("dst"))) for e, (a, b, _) in enumerate(p.edges)))
    return r.found.select(*mapping_columns(p), F.explode(F.filter(rows, lambda x: x.isNotNull())).alias("x")).select(*mapping_columns(p), "x.*")


def annotate(r: MatchResult, attributes: DataFrame, key: str = "id") -> DataFrame:
    """m0.., qv, id and the attributes of each matched vertex."""
    cols = mapping_columns(r.pattern)
    rows = r.found.select(*cols, F.posexplode(F.array(*cols)).alias("qv", "id"))
    return rows.join(attributes.withColumnRenamed(key, "id"), "id", "left")


def top_matches(r: MatchResult, k: int) -> DataFrame:
    """The k matches of smallest distance, ties by ids."""
    return r.mappings.orderBy("distance", *mapping_columns(r.pattern)).limit(k)


def missing_profile(r: MatchResult) -> DataFrame:
    """eid, missing: how many matches lack each query edge; eid null is the total."""
    return missing_edges(r).rollup("eid").agg(F.count("*").alias("missing"))


def distance_histogram(r: MatchResult) -> DataFrame:
    return r.mappings.groupBy("distance").agg(F.count("*").alias("matches"))


def coverage(r: MatchResult) -> DataFrame:
    """id, matches: in how many matches each vertex takes part."""
    return r.found.select(F.explode(F.array(*mapping_columns(r.pattern))).alias("id")).groupBy("id").agg(F.count("*").alias("matches"))


def estimate(frequencies: list[int], degrees: dict[str, float], p: Pattern) -> float:
    """A rough number of matches of the pattern's cheapest tree: edge frequencies over label counts, no joins."""
    total, bound = 1.0, set()
    for e in sorted(range(p.z), key=lambda e: frequencies[e]):
        a, b, _ = p.edges[e]
        if not bound:
            total, bound = frequencies[e], {a, b}
        elif (a in bound) != (b in bound):
            old = a if a in bound else b
            total *= frequencies[e] / max(1.0, degrees.get(p.labels[old], 1.0))
            bound |= {a, b}
    return total


def mappings_of_many(results: dict[int, MatchResult]) -> DataFrame:
    """qid, mapping, distance of several searches; the mapping is an array of ids."""
    out = None
    for qid, r in results.items():
        rows = r.mappings.select(F.lit(qid).alias("qid"), F.array(*mapping_columns(r.pattern)).alias("mapping"), "distance")
        out = rows if out is None else out.unionByName(rows)
    return out
