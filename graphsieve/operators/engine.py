"""The two complete searches on the neighbourhood index.

tree_dfs tries the near graphs one after the other, depth first, starting from spanning-tree matches and reusing
the matches of prefixes. mask_match answers all near graphs in one plan: it matches a few trees that cover every near
graph and reads off which edges are present; it needs no driver round trip per near graph.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..lineage import cut
from ..plans import trees as T
from ..plans.enumeration import DepthFirstEnumerator, edge_frequencies, edge_order
from ..plans.pattern import Pattern
from ..sources.graphs import LabeledGraph
from .candidates import candidates_of_many, vertex_candidates
from .index import NeighbourhoodIndex
from .matching import TreeMatcher, closed_text, edge_sizes, extend_matches, holds_text, join_chain, mapping_columns, mask_of_value, mask_type, presence, reduced_edges, tree_text
from .results import MatchResult


@dataclass
class Prepared:
    """What all searches share: candidates, the cut edge table, and the edges' order."""

    cands: DataFrame
    red: DataFrame
    counts: dict[int, int]
    order: list[int]
    rank: list[int]

    @property
    def hopeless(self) -> bool:
        return any(n == 0 for n in self.counts.values())


def prepare(graph: LabeledGraph, index: NeighbourhoodIndex | None, p: Pattern, theta: int, mode: str = "relaxed", order_by: str = "frequency", cands: DataFrame | None = None) -> Prepared:
    """cands: the candidates, if they are already there as a table; the index is not read then."""
    cands = cut(vertex_candidates(index, p, theta, mode)) if cands is None else cands
    counts = dict.fromkeys(range(p.n), 0) | {r.qv: r["count"] for r in cands.groupBy("qv").count().collect()}
    frequencies = [counts[a] * counts[b] for a, b, _ in p.edges] if order_by == "candidates" else edge_frequencies(graph, p)
    order = edge_order(p, frequencies, order_by)
    rank = [order.index(e) for e in range(p.z)]
    red = reduced_edges(graph, cands, p).sortWithinPartitions("eid", "s")  # a scan for one query edge then skips the rest
    return Prepared(cands, cut(red), counts, order, rank)


def nothing(p: Pattern, like: DataFrame) -> DataFrame:
    return like.sparkSession.createDataFrame([], ", ".join(f"{c} long" for c in mapping_columns(p)) + f", present {mask_type(p)}")


class TreeRows:
    """Matches of spanning trees, found some at a time; what a near graph matches is a filter on the rows of any tree in it.

    A tree's rows start from the images of the prime vertex around which the tree fits, and carry all query edges that
    exist under a mapping. Which near graphs are left without a matched tree follows from the pattern alone, so the
    trees that the next ones need are matched in the same job.
    """

    def __init__(self, have: Prepared, p: Pattern, theta: int, prime: int, forest: list[int], tree_how: str, most_at_once: int) -> None:
        self.have, self.p, self.theta, self.prime, self.forest, self.most, self.how = have, p, theta, prime, forest, most_at_once, tree_how
        self.matcher = TreeMatcher(have.red, have.cands, p, prime, have.rank, tree_how)
        self.batches: list[DataFrame] = []
        self.counts: dict[int, dict[int, int]] = {}

    def holder(self, mask: int) -> int | None:
        """A matched tree inside a near graph."""
        return next((t for t in self.counts if mask & t == t), None)

    def needed(self, masks: list[int]) -> list[int]:
        """Trees such that each of these near graphs contains one: of the forest if any fits, those first that fit most."""
        left, chosen = list(masks), []
        while left and len(chosen) < self.most:
            fits = [t for t in self.forest if left[0] & t == t] or [T.tree_of(self.p, left[0], self.have.rank)]
            best = max(fits, key=lambda t: sum(x & t == t for x in left))
            chosen.append(best)
            left = [x for x in left if x & best != best]
        return chosen

    def match(self, masks: list[int]) -> None:
        """Match trees for the first of these near graphs and as many of the others as fit in one job."""
        p, texts, tables = self.p, [], {"red": self.have.red}
        for k, t in enumerate(chosen := self.needed(masks)):
            if self.how == "reduce":
                start, tables["cands"] = f"({self.matcher.images_sql(t, self.prime)})", self.have.cands
            else:
                start, tables[f"start{k}"] = f"{{start{k}}}", self.matcher.match(t)
            texts.append(f"SELECT {k} AS tree, * FROM ({tree_text(p, t, self.theta, self.have.rank, self.prime, start)})")
        rows = cut(self.have.red.sparkSession.sql(" UNION ALL ".join(texts), **tables))
        self.counts |= {t: {} for t in chosen}
        for r in rows.groupBy("tree", "present").count().collect():
            self.counts[chosen[r.tree]][mask_of_value(r.present)] = r["count"]
        self.batches.append(rows.drop("tree"))

    def matches(self, mask: int) -> bool:
        return any(x & mask == mask for x in self.counts[self.holder(mask)])


class Roots:
    """Matches of the sequences that extend no evaluated prefix, each on its own, found some at a time.

    A root starts from the prime vertex's images that all trees inside it allow. Which sequences are roots follows from
    the pattern alone, so the next ones in the order are matched in the same job. With extend, an extension
    of a root is matched by joining the new edge to the matches of its prefix, a job each; without, each match
    comes with all query edges that exist under it, and an extension is a filter on the rows.
    """

    def __init__(self, have: Prepared, p: Pattern, prime: int, forest: list[int], tree_how: str, most_at_once: int, extend: bool) -> None:
        self.have, self.p, self.prime, self.forest, self.most, self.extend = have, p, prime, forest, most_at_once, extend
        self.matcher = TreeMatcher(have.red, have.cands, p, prime, have.rank, tree_how)
        self.images: DataFrame | None = None
        self.batches: list[DataFrame] = []
        self.counts: dict[int, dict[int, int]] = {}
        self.of: dict[int, DataFrame] = {}
        self.prefixes: list[tuple[int, DataFrame]] = []

    def inside(self, mask: int) -> list[int]:
        return [t for t in self.forest if mask & t == t]

    def start(self, trees: list[int]) -> DataFrame:
        """Images of the prime vertex that all of these trees allow; all trees are matched in one job."""
        if self.images is None:
            self.images = cut(self.matcher.match_all(self.forest))
        numbers = [self.forest.index(t) for t in trees]
        rows = self.images.where(F.col("tree").isin(numbers)).groupBy("id").agg(F.countDistinct("tree").alias("n"))
        return rows.where(F.col("n") == len(trees)).select("id")

    def chain(self, mask: int) -> DataFrame:
        trees = self.inside(mask)
        start = self.start(trees) if trees else None
        return join_chain(self.have.red, self.p, mask, self.have.rank, start, self.prime if trees else None, self.have.cands)

    def match(self, masks: list[int]) -> None:
        """Match the first of these roots and some of those that follow."""
        out, chosen = None, masks[: self.most]
        for k, mask in enumerate(chosen):
            part = presence(self.chain(mask).select(*mapping_columns(self.p)), self.have.red, self.p).withColumn("root", F.lit(k))
            out = part if out is None else out.unionByName(part)
            self.counts[mask] = {}
        rows = cut(out)
        for r in rows.groupBy("root", "present").count().collect():
            self.counts[chosen[r.root]][mask_of_value(r.present)] = r["count"]
        self.of |= {mask: rows.where(F.col("root") == k).drop("root") for k, mask in enumerate(chosen)}
        self.batches.append(rows.drop("root"))

    def matches(self, mask: int, root: int) -> bool:
        if not self.extend or mask == root:
            self.prefixes = [(root, self.of[root])]
            return any(x & mask == mask for x in self.counts[root])
        while mask & self.prefixes[-1][0] != self.prefixes[-1][0]:
            self.prefixes.pop()
        known, rows = self.prefixes[-1]
        more = cut(extend_matches(rows, self.have.red, self.p, [e for e in range(self.p.z) if (mask & ~known) >> e & 1]))
        self.prefixes.append((mask, more))
        return not more.isEmpty()


def tree_dfs(
    graph: LabeledGraph,
    index: NeighbourhoodIndex,
    p: Pattern,
    theta: int,
    *,
    mode: str = "relaxed",
    use_trees: bool = True,
    order_by: str = "frequency",
    tree_how: str = "reduce",
    prime_policy: str = "random",
    seed: int = 0,
    exists_only: bool = False,
    limit: int | None = None,
    most_at_once: int = 8,
    share: str = "trees",
) -> MatchResult:
    """All mappings within theta absent edges, by tree-guided depth-first search.

    share: what near graphs have in common. trees: the matches of a spanning tree serve every near graph that contains
    it; roots: every root is matched on its own, from the images that all its trees allow; extend: as roots, and extensions join
    their new edge to the matches of their prefix. limit: stop once so many mappings are found, and return that many.
    """
    have = prepare(graph, index, p, theta, mode, order_by)
    stats: dict[str, object] = {"order": have.order, "evaluated": 0, "skipped": 0, "disconnected": 0, "from_trees": 0, "from_vertices": 0, "from_prefix": 0, "candidates": have.counts}
    if have.hopeless or limit == 0:
        return MatchResult(p, theta, nothing(p, have.cands), stats)
    drawn = T.spanning_trees(p, seed=seed) if use_trees else []
    forest = sorted(set(drawn))
    prime = T.prime_vertex(p, seed, prime_policy, [have.counts[v] for v in range(p.n)])
    at_once = 1 if exists_only or limit else most_at_once
    rows = TreeRows(have, p, theta, prime, forest, tree_how, at_once) if share == "trees" and p.z else Roots(have, p, prime, forest, tree_how, at_once, share == "extend")
    stats |= {"trees": drawn, "prime": prime}
    effective = p.effective_theta(theta)

    def mask_of(s: tuple[int, ...]) -> int:
        return sum(1 << have.order[r] for r in s)

    def feasible(s: tuple[int, ...]) -> bool:
        rest = range(s[-1] + 1 if s else 0, p.z)
        return p.is_connected(mask_of(s) | mask_of(tuple(rest)))

    def ahead(s: tuple[int, ...], most: int) -> list[int]:
        """The roots from s on, in order: connected sequences none of whose prefixes is long enough and connected."""
        walk, out = DepthFirstEnumerator(p.z, effective, feasible), []
        walk.current = s
        while walk.current is not None and len(out) < most:
            x = mask_of(walk.current)
            if p.is_connected(x):
                out.append(x)
                walk.skip()
            else:
                walk.advance()
        return out

    walk = DepthFirstEnumerator(p.z, effective, feasible)
    root: tuple[tuple[int, ...], int] | None = None
    found = 0
    while (s := walk.current) is not None:
        mask = mask_of(s)
        if root is not None and s[: len(root[0])] != root[0]:
            root = None
        if root is None and not p.is_connected(mask):
            stats["disconnected"] += 1
            walk.advance()
            continue
        if root is None:
            root = (s, mask)
            if share == "trees" and p.z:
                if rows.holder(mask) is None:
                    rows.match(ahead(s, 64 * at_once))
            elif mask not in rows.counts:
                rows.match(ahead(s, at_once))
            stats["from_trees" if any(mask & t == t for t in forest) else "from_vertices"] += 1
        else:
            stats["from_prefix"] += 1
        stats["evaluated"] += 1
        if not (rows.matches(mask) if share == "trees" and p.z else rows.matches(mask, root[1])):
            stats["skipped"] += 1
            walk.skip()
            continue
        found += 1
        if exists_only or limit and sum(n for by in rows.counts.values() for n in by.values()) >= limit * len(rows.counts):
            break  # one of the matched trees or roots alone holds so many
        walk.advance()
    stats["jobs"] = len(rows.batches)
    out = None
    for part in rows.batches:
        out = part if out is None else out.unionByName(part)
    if out is None or not found:
        return MatchResult(p, theta, nothing(p, have.cands), stats)
    out = out.select(*mapping_columns(p), "present").distinct()
    return MatchResult(p, theta, out if limit is None else out.limit(limit), stats)


def mask_match(graph: LabeledGraph, index: NeighbourhoodIndex | None, p: Pattern, theta: int, *, mode: str = "relaxed", order_by: str = "frequency", limit: int | None = None, cands: DataFrame | None = None) -> MatchResult:
    """All mappings within theta absent edges, or any `limit` of them, in one plan. index: not needed where cands are given.

    Where no edge may be absent, all edges are joined in an order that follows from their numbers; else trees that cover
    the near graphs are matched, and the other edges looked up.
    """
    have = prepare(graph, index, p, theta, mode, order_by, cands)
    stats: dict[str, object] = {"order": have.order, "candidates": have.counts}
    if have.hopeless:
        return MatchResult(p, theta, nothing(p, have.cands), stats)
    if p.z and not p.effective_theta(theta):
        found = have.red.sparkSession.sql(closed_text(p, edge_sizes(have.red, p)), red=have.red)
        return MatchResult(p, theta, found if limit is None else found.limit(limit), stats | {"trees": [], "evaluated": 1})
    chosen = T.covering_trees(p, theta, have.rank)
    stats |= {"trees": chosen, "evaluated": len(chosen)}
    if p.z:
        texts = [f"({tree_text(p, t, theta, have.rank)})" for t in chosen]
        for k in range(1, len(chosen)):  # a mapping is handed out by the first of its trees
            texts[k] = f"(SELECT * FROM {texts[k]} WHERE NOT ({' OR '.join(holds_text(p, t) for t in chosen[:k])}))"
        found = have.red.sparkSession.sql(" UNION ALL ".join(texts), red=have.red)
    else:
        found = join_chain(have.red, p, 0, have.rank, cands=have.cands).withColumn("present", F.lit(0).cast("long"))
    return MatchResult(p, theta, found if limit is None else found.limit(limit), stats)


def match_many(graph: LabeledGraph, index: NeighbourhoodIndex, patterns: dict[int, Pattern], theta: int, mode: str = "relaxed") -> dict[int, MatchResult]:
    """Several patterns, whose candidates come from one scan of the index."""
    cands = cut(candidates_of_many(index, patterns, theta, mode), ("qid",))
    return {qid: mask_match(graph, index, p, theta, cands=cands.where(F.col("qid") == qid).select("qv", "id")) for qid, p in patterns.items()}


def match_new_edges(graph: LabeledGraph, index: NeighbourhoodIndex, p: Pattern, theta: int, new: DataFrame) -> MatchResult:
    """The mappings on a graph, within theta absent edges, that use one of its edges in new (src, dst).

    The search is anchored: for each query edge it starts from the new edges alone, along a spanning tree that begins with it, so its
    cost follows the new edges and what surrounds them.
    """
    have = prepare(graph, index, p, theta)
    stats: dict[str, object] = {"order": have.order, "candidates": have.counts}
    if have.hopeless:
        return MatchResult(p, theta, nothing(p, have.cands), stats)
    fresh = new.select("src", "dst") if p.directed else new.select("src", "dst").unionByName(new.select(F.col("dst").alias("src"), F.col("src").alias("dst")))
    first = cut(have.red.join(fresh.distinct(), (F.col("s") == F.col("src")) & (F.col("d") == F.col("dst")), "left_semi"))
    texts = []
    for e in range(p.z):
        rank = [-1 if k == e else r for k, r in enumerate(have.rank)]
        masks = [x for x in p.near_graphs(theta) if x >> e & 1]
        for t in T.covering_trees(p, theta, rank, masks):
            texts.append(tree_text(p, t, theta, rank, first="{first}"))
    found = have.red.sparkSession.sql(" UNION ALL ".join(f"({x})" for x in texts), red=have.red, first=first).distinct()
    return MatchResult(p, theta, found, stats | {"evaluated": len(texts)})


def exact_match(graph: LabeledGraph, index: NeighbourhoodIndex, p: Pattern, **options: object) -> MatchResult:
    """All mappings that lack no edge."""
    return tree_dfs(graph, index, p, 0, **options)
