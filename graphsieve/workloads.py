"""Query generation and the experiment workloads on the given tables."""

from __future__ import annotations

import random
from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .lineage import cut
from .operators import baselines as B
from .operators import engine as E
from .operators import measures as M
from .operators.index import NeighbourhoodIndex, build_index, build_unit_index
from .operators.matching import mapping_columns
from .operators.results import MatchResult
from .plans.pattern import Pattern
from .sources.graphs import LabeledGraph, copart_graph, graph_stats, random_graph

METHODS = ("tree_dfs", "mask", "levelwise", "enumerate_all", "naive", "heuristic")


def neighbourhood(graph: LabeledGraph, start: int, least: int, most: int = 100_000) -> tuple[dict[int, str], set[tuple[int, int]]]:
    """Labels and edges around a vertex, grown edge by edge until `least` vertices are in.

    The driver holds them; where hubs make them more than `most` edges, this raises.
    """

    def bounded(rows: DataFrame) -> list:
        got = rows.select("src", "dst").limit(most + 1).collect()
        if len(got) > most:
            raise ValueError(f"more than {most} edges around vertex {start}")
        return got

    ids = {start}
    while True:
        grown = ids | {r.dst for r in bounded(graph.both_ways.where(F.col("src").isin(sorted(ids))))}
        if len(grown) >= least or grown == ids:
            break
        ids = grown
    inside = bounded(graph.both_ways.where(F.col("src").isin(sorted(grown)) & F.col("dst").isin(sorted(grown))))
    labels = {r.id: r.label for r in graph.vertices.where(F.col("id").isin(sorted(grown))).collect()}
    return labels, {(min(r.src, r.dst), max(r.src, r.dst)) for r in inside}


def sample_query(graph: LabeledGraph, n: int, degree: float | None = None, extra_absent: int = 0, seed: int = 1) -> tuple[Pattern, tuple[int, ...]]:
    """A pattern of n vertices that lies in the graph, but for extra_absent edges, and where it lies.

    It grows from a seeded vertex by the vertex with most links into it. degree drops edges (never a bridge), or
    adds absent ones, until the pattern has that mean degree. Edges that the graph lacks come last.
    """
    rng = random.Random(seed)
    start = graph.vertices.orderBy(F.xxhash64("id", F.lit(seed)), "id").select("id").first().id
    labels, edges = neighbourhood(graph, start, 6 * n)
    near: dict[int, set[int]] = {}
    for a, b in edges:
        near.setdefault(a, set()).add(b)
        near.setdefault(b, set()).add(a)
    chosen = [start]
    while len(chosen) < n:
        fringe = {w for v in chosen for w in near.get(v, ()) if w not in chosen and w in labels}
        if not fringe:
            raise ValueError(f"vertex {start} lies in a component of fewer than {n} vertices")
        chosen.append(max(sorted(fringe), key=lambda w: len(near[w] & set(chosen))))
    at = {v: k for k, v in enumerate(chosen)}
    held = sorted((at[a], at[b]) if at[a] < at[b] else (at[b], at[a]) for a, b in edges if a in at and b in at)
    free = [(a, b) for a in range(n) for b in range(a + 1, n) if (a, b) not in set(held)]
    rng.shuffle(free)
    pairs = list(held)
    if degree is not None:
        want = round(degree * n / 2)
        while len(pairs) > want:
            p = Pattern.of([labels[v] for v in chosen], pairs)
            loose = [e for e in range(p.z) if not p.bridges >> e & 1]
            if not loose:
                break
            pairs.pop(rng.choice(loose))
        while len(pairs) < want and free:
            pairs.append(free.pop())
    pairs += [free.pop() for _ in range(min(extra_absent, len(free)))]
    return Pattern.of([labels[v] for v in chosen], pairs), tuple(chosen)


def plant(graph: LabeledGraph, p: Pattern, where: tuple[int, ...], absent: int = 0) -> LabeledGraph:
    """The graph with the pattern's edges added at these vertices, but for the last `absent` ones."""
    rows = [(min(where[a], where[b]), max(where[a], where[b]), x) for a, b, x in p.edges[: p.z - absent]]
    new = graph.edges.sparkSession.createDataFrame(rows, "src long, dst long, elabel string")
    return LabeledGraph.of(graph.vertices, graph.edges.select("src", "dst", "elabel").unionByName(new), graph.directed)


@dataclass
class Bed:
    """A graph with the indexes of all methods, built once and queried often."""

    graph: LabeledGraph
    index: NeighbourhoodIndex
    units: NeighbourhoodIndex
    distances: DataFrame | None

    @classmethod
    def of(cls, graph: LabeledGraph, distances: bool = True) -> Bed:
        graph = LabeledGraph(cut(graph.vertices), cut(graph.edges), graph.directed)
        full, units = build_index(graph), build_unit_index(graph)
        return cls(graph, NeighbourhoodIndex(cut(full.rows), full.layout), NeighbourhoodIndex(cut(units.rows), units.layout), cut(B.build_distance_index(graph)) if distances else None)

    def search(self, method: str, p: Pattern, theta: int, **options: object) -> MatchResult:
        run: dict[str, Callable[[], MatchResult]] = {
            "tree_dfs": lambda: E.tree_dfs(self.graph, self.index, p, theta, **options),
            "mask": lambda: E.mask_match(self.graph, self.index, p, theta, **options),
            "levelwise": lambda: B.levelwise(self.graph, self.index, p, theta, **options),
            "enumerate_all": lambda: B.enumerate_all(self.graph, self.distances, p, theta),
            "naive": lambda: B.naive(self.graph, p, theta),
            "heuristic": lambda: B.heuristic(self.graph, self.units, p, theta, **options),
        }
        return run[method]()


def compare(bed: Bed, name: str, queries: dict[str, tuple[Pattern, tuple[int, ...], int]], methods: tuple[str, ...] = METHODS) -> list[dict[str, object]]:
    """One row of run statistics for each query and method; recall is against all answers of the mask plan."""
    out = []
    for q, (p, where, theta) in queries.items():
        truth = cut(bed.search("mask", p, theta).found)
        n = truth.count()
        for method in methods:
            seconds, r = M.timed(lambda: bed.search(method, p, theta))  # noqa: B023
            more, found = M.timed(lambda: cut(r.found))  # noqa: B023
            cols = mapping_columns(p)
            hit = truth.join(found.select(*cols), cols, "left_semi").count()
            ok = F.lit(True)
            for c, v in zip(cols, where, strict=True):
                ok &= F.col(c) == v
            out.append({"workload": name, "query": q, "vertices": p.n, "edges": p.z, "theta": theta, "method": method, "seconds": round(seconds + more, 3), "matches": found.count(), "truth": n, "recall": round(hit / n, 4) if n else None, "planted_found": not found.where(ok).isEmpty(), "evaluated": r.stats.get("evaluated"), "skipped": r.stats.get("skipped")})
    return out


PATHWAY_SIZES = (9, 9, 10, 10, 11, 11, 12, 14)


def pathways(graph: LabeledGraph, seed: int = 1) -> dict[str, tuple[Pattern, tuple[int, ...], int]]:
    """Eight sampled queries of the sizes of known pathways, each with one or two edges that the graph lacks."""
    return {f"path{k}_{n}": (*sample_query(graph, n, None, 1 + k % 2, seed + k), 2) for k, n in enumerate(PATHWAY_SIZES)}


def protein_like(spark: SparkSession, sf_dir: str) -> LabeledGraph:
    """The stand-in for a protein network: about 6,400 vertices, mean degree 16.6, 625 labels (at sf0.1)."""
    return copart_graph(spark, sf_dir, 18, 6400, "brand_size25")


def default_synthetic(spark: SparkSession, sf_dir: str) -> LabeledGraph:
    """About 5,000 vertices of mean degree 8 with 250 labels (at sf0.1)."""
    return copart_graph(spark, sf_dir, 25, 5000, "brand_size10")


RIVALS = ("tree_dfs", "mask", "levelwise", "enumerate_all", "heuristic")


def completeness_contrast(spark: SparkSession, sf_dir: str) -> list[dict[str, object]]:
    """Recall of the heuristic on the eight pathway queries and on the default synthetic one."""
    real, made = Bed.of(protein_like(spark, sf_dir), distances=False), default_synthetic(spark, sf_dir)
    p, where = sample_query(made, 20, 4.0, 1, 3)
    wide = Bed.of(plant(made, p, where, 1), distances=False)
    return compare(real, "pathways", pathways(real.graph), ("heuristic",)) + compare(wide, "synthetic", {"default20": (p, where, 1)}, ("heuristic",))


def sweep(spark: SparkSession, sf_dir: str, what: str, rivals: tuple[str, ...] = RIVALS) -> list[dict[str, object]]:
    """One experiment: vertices, query, labels, theta, degree, query_degree or random."""
    out = []

    def run(name: str, graph: LabeledGraph, n: int = 8, degree: float | None = 3.0, theta: int = 1) -> None:
        graph = LabeledGraph(cut(graph.vertices), cut(graph.edges))
        p, where = sample_query(graph, n, degree, 1, 3)
        bed = Bed.of(plant(graph, p, where, min(1, theta)), distances="enumerate_all" in rivals)
        out.extend(compare(bed, f"{what}={name}", {name: (p, where, theta)}, rivals))

    if what == "vertices":
        for q, n in ((38, 200), (38, 1000), (38, 2000), (25, 5000), (33, 10_000), (38, 20_000)):
            run(str(n), copart_graph(spark, sf_dir, q, n, "brand_size10"))
    elif what == "query":
        for n in (5, 10, 20, 40):
            run(str(n), default_synthetic(spark, sf_dir), n)
    elif what == "labels":
        for kind in ("type", "brand", "brand_size2", "brand_type", "brand_size10", "brand_size20", "brand_size"):
            run(kind, copart_graph(spark, sf_dir, 25, 5000, kind))
    elif what == "theta":
        for t in range(4):
            run(str(t), default_synthetic(spark, sf_dir), theta=t)
    elif what == "degree":
        for q in (44, 39, 33, 25, 19, 14):
            run(str(q), copart_graph(spark, sf_dir, q, 5000, "brand_size10"))
    elif what == "query_degree":
        for d in (2.0, 3.0, 4.0, 6.0):
            run(str(d), default_synthetic(spark, sf_dir), degree=d)
    elif what == "random":
        run("random", random_graph(spark, 5000, 8, 250))
    else:
        raise ValueError(f"no experiment is named {what}")
    return out


def index_costs(spark: SparkSession, graph: LabeledGraph, folder: str) -> list[dict[str, object]]:
    """Seconds and bytes of the three indexes of one graph."""
    graph = LabeledGraph(cut(graph.vertices), cut(graph.edges), graph.directed)
    size = graph_stats(graph).first()
    made = {"neighbourhood": lambda: build_index(graph), "unit": lambda: build_unit_index(graph), "distance": lambda: B.build_distance_index(graph)}
    return [
        {"index": name, "vertices": size.vertices, "edges": size.edges, "seconds": round(M.index_build(build, f"{folder}/{name}"), 2), "bytes": M.index_size(spark, f"{folder}/{name}")}
        for name, build in made.items()
    ]
