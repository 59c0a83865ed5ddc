"""The methods that the search is compared with: straightforward, enumerate-all, level-wise, heuristic."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..lineage import cut
from ..plans.pattern import Pattern
from ..sources.graphs import LabeledGraph
from .engine import nothing, prepare
from .index import NeighbourhoodIndex
from .matching import edge_table, extend_matches, join_chain, keep_near_graphs, m, mapping_columns, mask_type, mask_value, presence, reduced_edges, union_of
from .results import MatchResult


def label_candidates(graph: LabeledGraph, p: Pattern) -> DataFrame:
    """(qv, id) by label alone, without an index."""
    want = graph.vertices.sparkSession.createDataFrame(list(enumerate(p.labels)), "qv int, label string")
    return graph.vertices.join(F.broadcast(want), "label").select("qv", "id")


def union_of_masks(found: list[tuple[int, DataFrame]], p: Pattern, like: DataFrame) -> DataFrame:
    out = None
    for mask, rows in found:
        part = rows.select(*mapping_columns(p), F.lit(mask_value(p, mask)).cast(mask_type(p)).alias("present"))
        out = part if out is None else out.unionByName(part)
    return nothing(p, like) if out is None else out.groupBy(*mapping_columns(p)).agg(union_of(p, "present").alias("present"))


def naive(graph: LabeledGraph, p: Pattern, theta: int) -> MatchResult:
    """Match every connected near graph on its own, with labels as the only filter."""
    cands = cut(label_candidates(graph, p))
    red = cut(reduced_edges(graph, cands, p))
    rank = list(range(p.z))
    masks = list(p.near_graphs(theta))
    found = [(x, join_chain(red, p, x, rank, cands=cands)) for x in masks]
    return MatchResult(p, theta, union_of_masks(found, p, cands), {"evaluated": len(masks)})


def build_distance_index(graph: LabeledGraph) -> DataFrame:
    """(a, b, adjacent, common): pairs of vertices within two edges, with their number of common neighbours.

    Common neighbours only grow when edges are added, so a query pair never has more than its image.
    """
    both = graph.both_ways.select("src", "dst")
    mid = both.select(F.col("dst").alias("mid"), F.col("src").alias("a")).join(both.select(F.col("dst").alias("mid"), F.col("src").alias("b")), "mid").where("a < b")
    common = mid.groupBy("a", "b").agg(F.count("*").alias("common"))
    near = graph.edges.select(F.least("src", "dst").alias("a"), F.greatest("src", "dst").alias("b")).distinct().withColumn("adjacent", F.lit(True))
    rows = common.join(near, ["a", "b"], "full")
    return rows.select("a", "b", F.coalesce("adjacent", F.lit(False)).alias("adjacent"), F.coalesce("common", F.lit(0)).cast("long").alias("common"))


def enumerate_all(graph: LabeledGraph, distances: DataFrame, p: Pattern, theta: int) -> MatchResult:
    """Match every connected near graph on its own, with pairs filtered by the distance index; nothing is shared."""
    cands = cut(label_candidates(graph, p))
    red = cut(reduced_edges(graph, cands, p))
    masks, found = list(p.near_graphs(theta)), []
    rank = list(range(p.z))
    both = distances.select(F.col("a").alias("s"), F.col("b").alias("d"), "common").unionByName(distances.select(F.col("b").alias("s"), F.col("a").alias("d"), "common"))
    known = cut(red.join(both, ["s", "d"]).select("eid", "s", "d", "common"))
    for x in masks:
        near = [{w for _, w in row} for row in p.incident(x)]
        need = {e: len(near[a] & near[b]) for e, (a, b, _) in enumerate(p.edges)}
        wanted = F.lit(False)
        for e in range(p.z):
            if x >> e & 1:
                wanted |= (F.col("eid") == e) & (F.col("common") >= need[e])
        rows = join_chain(known.where(wanted).select("eid", "s", "d"), p, x, rank, cands=cands)
        for a in range(p.n):
            for b in range(a + 1, p.n):
                if b not in near[a] and len(near[a] & near[b]) > 1:
                    pairs = both.where(F.col("common") >= len(near[a] & near[b])).select(F.col("s").alias(m(a)), F.col("d").alias(m(b)))
                    rows = rows.join(pairs, [m(a), m(b)], "left_semi")
        found.append((x, rows))
    return MatchResult(p, theta, union_of_masks(found, p, cands), {"evaluated": len(masks)})


def levelwise(graph: LabeledGraph, index: NeighbourhoodIndex, p: Pattern, theta: int, *, mode: str = "relaxed") -> MatchResult:
    """Breadth-first search on the same index, without trees: one job for each number of absent edges.

    A near graph is tried if each of its subgraphs one edge smaller has a match or is not connected.
    """
    have = prepare(graph, index, p, theta, mode, "input")
    stats: dict[str, object] = {"evaluated": 0, "skipped": 0, "levels": []}
    if have.hopeless:
        return MatchResult(p, theta, nothing(p, have.cands), stats)
    masks = list(p.near_graphs(theta))
    effective = p.effective_theta(theta)
    matched: dict[int, DataFrame] = {}
    levels, alive = [], set()
    for absent in range(effective, -1, -1):
        level, plans = [x for x in masks if p.z - x.bit_count() == absent], []
        for x in level:
            below = [x & ~(1 << e) for e in range(p.z) if x >> e & 1] if absent < effective else []
            joined = [y for y in below if p.is_connected(y)]
            if any(y not in alive for y in joined):
                stats["skipped"] += 1
                continue
            if joined:
                y = joined[0]
                rows = extend_matches(matched[y], have.red, p, [(x ^ y).bit_length() - 1])
            else:
                rows = join_chain(have.red, p, x, have.rank, cands=have.cands)
            plans.append((x, rows.select(*mapping_columns(p), F.lit(len(plans)).alias("gid"), F.lit(mask_value(p, x)).cast(mask_type(p)).alias("present"))))
        stats["evaluated"] += len(plans)
        stats["levels"].append(len(plans))
        if not plans:
            break
        whole = plans[0][1]
        for _, rows in plans[1:]:
            whole = whole.unionByName(rows)
        whole = cut(whole)
        levels.append(whole)
        seen = {r.gid for r in whole.select("gid").distinct().collect()}
        matched = {x: whole.where(F.col("gid") == k).drop("gid", "present") for k, (x, _) in enumerate(plans) if k in seen}
        alive = set(matched)
        if not alive:
            break
    out = levels[0]
    for whole in levels[1:]:
        out = out.unionByName(whole)
    return MatchResult(p, theta, out.groupBy(*mapping_columns(p)).agg(union_of(p, "present").alias("present")), stats)


def heuristic(graph: LabeledGraph, index: NeighbourhoodIndex, p: Pattern, theta: int, *, rho: float = 0.25, seeds: int = 20) -> MatchResult:
    """A quick look: seeds with similar neighbourhoods for the busiest query vertex, grown greedily.

    A vertex may lack a share rho of the labels and of the degree it should have. Each seed keeps its best
    neighbour at every step, so most answers are missed; those returned are true answers.
    """
    near = p.incident()
    first = max(range(p.n), key=lambda v: (len(near[v]), -v))
    need = graph.vertices.sparkSession.createDataFrame([(v, p.labels[v], len(near[v]), sorted({p.labels[w] for _, w in near[v]})) for v in range(p.n)], "qv int, label string, need_degree int, need_n1 array<string>")
    met = F.size(F.array_intersect("need_n1", "n1")) / F.greatest(F.size("need_n1"), F.lit(1))
    scored = index.rows.join(F.broadcast(need), "label").withColumn("score", met)
    scored = cut(scored.where((F.col("score") >= 1 - rho) & (F.col("degree") >= F.col("need_degree") * (1 - rho))).select("qv", "id", "score"))
    red = cut(reduced_edges(graph, scored, p))
    rows = scored.where(F.col("qv") == first).orderBy(F.desc("score"), "id").limit(seeds).select(F.col("id").alias(m(first)))
    bound = [first]
    while len(bound) < p.n:
        v, (e, w) = max(((v, x) for v in bound for x in near[v] if x[1] not in bound), key=lambda c: (len(near[c[1][1]]), -c[1][1], -c[1][0]))
        a, b, _ = p.edges[e]
        step = rows.join(edge_table(red, e, m(a), m(b)), m(v))
        fresh = F.lit(True)
        for u in bound:
            fresh &= F.col(m(u)) != F.col(m(w))
        step = step.where(fresh).join(scored.where(F.col("qv") == w).select(F.col("id").alias(m(w)), "score"), m(w))
        best = F.row_number().over(W.partitionBy(*(m(u) for u in bound)).orderBy(F.desc("score"), m(w)))
        rows = step.withColumn("turn", best).where("turn = 1").drop("turn", "score")
        bound.append(w)
    found = keep_near_graphs(presence(rows.select(*mapping_columns(p)), red, p), p, theta)
    return MatchResult(p, theta, found, {"seed_vertex": first})
