"""Relaxed problems: matches that fall apart, and graph edges that the pattern does not have."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..lineage import cut
from ..plans.pattern import Pattern
from ..sources.graphs import LabeledGraph
from .baselines import label_candidates
from .matching import distinct_from, has_edge, join_chain, keep_near_graphs, m, mapping_columns, presence, reduced_edges
from .results import MatchResult


def match_disconnected(graph: LabeledGraph, p: Pattern, theta: int, *, most_rows: float = 1e9) -> MatchResult:
    """All mappings that lack at most theta edges, connected or not.

    Each way to drop theta edges leaves components, which are matched on their own and combined. The combinations
    multiply; if their number, estimated from the components' sizes, exceeds most_rows, this refuses to start.
    """
    cands = cut(label_candidates(graph, p))
    red = cut(reduced_edges(graph, cands, p))
    rank = list(range(p.z))
    gone = min(theta, p.z)
    chains: dict[tuple[int, tuple[int, ...]], DataFrame] = {}
    sizes: dict[tuple[int, tuple[int, ...]], int] = {}
    out = None
    for mask in p.near_graphs(theta, connected=False):
        if p.z - mask.bit_count() != gone:
            continue
        rows, bound, total = None, [], 1.0
        for part in sorted(p.components(mask), key=min):
            inside = sum(1 << e for e, (a, b, _) in enumerate(p.edges) if mask >> e & 1 and a in part)
            key = (inside, tuple(sorted(part)))
            if key not in chains:
                chains[key] = cut(join_chain(red, p, inside, rank, prime=min(part), cands=cands) if not inside else join_chain(red, p, inside, rank))
                sizes[key] = chains[key].count()
            total *= max(1, sizes[key])
            if total > most_rows:
                raise ValueError(f"about {total:.3g} combinations of components; the limit is {most_rows:.3g}")
            if rows is None:
                rows, bound = chains[key], sorted(part)
                continue
            ok = F.lit(True)
            for v in part:
                ok &= distinct_from(p, v, bound)
            rows = rows.crossJoin(chains[key]).where(ok)
            bound += sorted(part)
        rows = rows.select(*mapping_columns(p))
        out = rows if out is None else out.unionByName(rows)
    whole = presence(out.distinct(), red, p)
    return MatchResult(p, theta, keep_near_graphs(whole, p, theta, connected=False), {"connected": False})


def extra_edges(graph: LabeledGraph, r: MatchResult) -> DataFrame:
    """m0.., present, distance, extra: how many graph edges join matched vertices that the pattern does not join."""
    p = r.pattern
    cols = mapping_columns(p)
    joined = {(a, b) for a, b, _ in p.edges} | (set() if p.directed else {(b, a) for a, b, _ in p.edges})
    free = [(a, b) for a in range(p.n) for b in range(p.n) if a != b and (p.directed or a < b) and (a, b) not in joined]
    base = r.mappings
    if not free:
        return base.withColumn("extra", F.lit(0).cast("long"))
    asks = F.array(*(F.struct(F.col(m(a)).alias("src"), F.col(m(b)).alias("dst")) for a, b in free))
    rows = base.select(*cols, F.explode(asks).alias("q")).select(*cols, "q.src", "q.dst")
    edges = (graph.both_ways.where("forward") if p.directed else graph.both_ways).select("src", "dst")
    counts = rows.join(edges, ["src", "dst"]).groupBy(*cols).agg(F.count("*").alias("extra"))
    return base.join(counts, cols, "left").withColumn("extra", F.coalesce("extra", F.lit(0)).cast("long"))


def induced(graph: LabeledGraph, r: MatchResult) -> DataFrame:
    """Only matches without extra edges."""
    return extra_edges(graph, r).where("extra = 0").drop("extra")


def within_weight(graph: LabeledGraph, r: MatchResult, weights: dict[int, float], tolerance: float) -> DataFrame:
    """Matches whose present edges weigh what the pattern's do, up to a tolerance. weights: by query edge."""
    p = r.pattern
    cols = mapping_columns(p)
    asks = F.array(*(F.struct(F.lit(e).alias("eid"), F.lit(float(weights[e])).alias("want"), F.least(m(a), m(b)).alias("src"), F.greatest(m(a), m(b)).alias("dst")) for e, (a, b, _) in enumerate(p.edges)))
    rows = r.mappings.select(*cols, "present", "distance", F.explode(F.filter(F.array(*(F.when(has_edge(p, F.col("present"), e), F.get(asks, e)) for e in range(p.z))), lambda x: x.isNotNull())).alias("q")).select(*cols, "present", "distance", "q.*")
    off = rows.join(graph.edges.select("src", "dst", "weight"), ["src", "dst"]).where(F.abs(F.col("weight") - F.col("want")) > tolerance)
    return r.mappings.join(off.select(*cols).distinct(), cols, "left_anti")
