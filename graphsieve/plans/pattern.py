"""Query graphs: small labelled graphs that live on the driver.

Sets of query edges are bit masks (bit e for edge e), so a near graph is one integer. A pattern has at most a few dozen
vertices.
"""

from __future__ import annotations

import json
import math
from collections.abc import Iterator
from dataclasses import dataclass
from functools import cached_property
from itertools import combinations

from pyspark.sql import DataFrame

INFINITE = math.inf


@dataclass(frozen=True)
class Pattern:
    """labels of the vertices 0..n-1, and edges (a, b, edge label or None). Undirected unless directed is set."""

    labels: tuple[str, ...]
    edges: tuple[tuple[int, int, str | None], ...]
    directed: bool = False

    def __post_init__(self) -> None:
        seen = set()
        for a, b, _ in self.edges:
            if not (0 <= a < self.n and 0 <= b < self.n) or a == b:
                raise ValueError(f"edge ({a}, {b}) is not between two vertices of the pattern")
            key = (a, b) if self.directed else (min(a, b), max(a, b))
            if key in seen:
                raise ValueError(f"edge ({a}, {b}) occurs twice")
            seen.add(key)

    @classmethod
    def of(cls, labels: list[str] | tuple[str, ...], pairs: list[tuple[int, int]], elabels: list[str] | None = None, directed: bool = False) -> Pattern:
        named = elabels or [None] * len(pairs)
        edges = [(a, b, x) if directed or a < b else (b, a, x) for (a, b), x in zip(pairs, named, strict=True)]
        return cls(tuple(labels), tuple(edges), directed)

    @classmethod
    def from_text(cls, text: str) -> Pattern:
        """Paths of `name:label` steps: "a:X-b:Y-c:Z, c-a" is a triangle. Labels are given once per name."""
        names: dict[str, int] = {}
        labels: dict[int, str] = {}
        pairs: list[tuple[int, int]] = []
        for path in text.split(","):
            last = None
            for step in path.strip().split("-"):
                name, _, label = step.strip().partition(":")
                at = names.setdefault(name, len(names))
                if label:
                    labels[at] = label
                if last is not None:
                    pairs.append((last, at))
                last = at
        return cls.of([labels[k] for k in range(len(names))], pairs)

    @classmethod
    def from_json(cls, text: str) -> Pattern:
        d = json.loads(text)
        return cls(tuple(d["labels"]), tuple((a, b, x) for a, b, x in d["edges"]), d.get("directed", False))

    def to_json(self) -> str:
        return json.dumps({"labels": self.labels, "edges": self.edges, "directed": self.directed})

    @classmethod
    def from_dataframes(cls, vertices: DataFrame, edges: DataFrame) -> Pattern:
        """(qv, label) and (eid, a, b, elabel): tables of one pattern, so of a few dozen rows."""
        labels = {r.qv: r.label for r in vertices.collect()}
        rows = sorted(edges.collect(), key=lambda r: r.eid)
        elabels = [getattr(r, "elabel", None) for r in rows]
        return cls.of([labels[k] for k in range(len(labels))], [(r.a, r.b) for r in rows], elabels)

    @property
    def n(self) -> int:
        return len(self.labels)

    @property
    def z(self) -> int:
        return len(self.edges)

    @property
    def full(self) -> int:
        return (1 << self.z) - 1

    def incident(self, mask: int | None = None) -> list[list[tuple[int, int]]]:
        """For each vertex its (edge, other end) pairs among the edges of mask."""
        out: list[list[tuple[int, int]]] = [[] for _ in self.labels]
        for e, (a, b, _) in enumerate(self.edges):
            if mask is None or mask >> e & 1:
                out[a].append((e, b))
                out[b].append((e, a))
        return out

    def components(self, mask: int) -> list[set[int]]:
        near, left, out = self.incident(mask), set(range(self.n)), []
        while left:
            found, open_ = set(), [min(left)]
            while open_:
                v = open_.pop()
                if v not in found:
                    found.add(v)
                    open_ += [w for _, w in near[v]]
            left -= found
            out.append(found)
        return out

    def is_connected(self, mask: int | None = None) -> bool:
        """Whether the edges of mask connect all vertices of the pattern."""
        mask = self.full if mask is None else mask
        return mask.bit_count() >= self.n - 1 and len(self.components(mask)) == 1

    @cached_property
    def bridges(self) -> int:
        """The edges that every connected near graph holds."""
        return sum(1 << e for e in range(self.z) if not self.is_connected(self.full & ~(1 << e)))

    def effective_theta(self, theta: int) -> int:
        """Near graphs keep all vertices and stay connected, so no more than z - n + 1 edges can be absent."""
        return max(0, min(theta, self.z - self.n + 1))

    def near_graphs(self, theta: int, connected: bool = True) -> Iterator[int]:
        """Masks of all near graphs: the pattern itself first, then with ever more edges absent."""
        loose = [e for e in range(self.z) if not (connected and self.bridges >> e & 1)]
        for k in range((self.effective_theta(theta) if connected else min(theta, self.z)) + 1):
            for gone in combinations(loose, k):
                mask = self.full & ~sum(1 << e for e in gone)
                if not connected or self.is_connected(mask):
                    yield mask

    def profile(self, v: int, mask: int, edge_labels: bool = False) -> tuple[int, frozenset[str], frozenset[str]]:
        """Degree, labels one edge away, labels at the ends of simple two-edge paths, within the edges of mask.

        With edge_labels the labels one edge away carry those of their edges.
        """
        near = self.incident(mask)
        one = {w for _, w in near[v]}
        two = {w for u in one for _, w in near[u] if w != v}
        name = lambda e, w: self.labels[w] + ("\u001f" + self.edges[e][2] if edge_labels and self.edges[e][2] is not None else "")
        return len(near[v]), frozenset(name(e, w) for e, w in near[v]), frozenset(self.labels[w] for w in two)

    def profiles(self, theta: int, mode: str = "relaxed", edge_labels: bool = False) -> list[tuple[int, int, frozenset[str], frozenset[str]]]:
        """(vertex, degree, one-hop labels, two-hop labels): what a vertex of the graph must have one of.

        literal: of the whole pattern; relaxed: the smallest profiles among all connected near graphs, which
        every approximate match meets; label: nothing beyond the label.
        """
        out = []
        masks = list(self.near_graphs(theta)) if mode == "relaxed" else [self.full]
        for v in range(self.n):
            if mode == "label":
                out.append((v, 0, frozenset(), frozenset()))
                continue
            found = {self.profile(v, m, edge_labels) for m in masks}
            below = lambda x, y: x != y and x[0] <= y[0] and x[1] <= y[1] and x[2] <= y[2]
            out += sorted(((v, *p) for p in found if not any(below(other, p) for other in found)), key=lambda p: (p[1], sorted(p[2]), sorted(p[3])))
        return out


def near_graph_bound(z: int, theta: int) -> int:
    """How many edge subsets lack at most theta edges."""
    return sum(math.comb(z, k) for k in range(theta + 1))


def edge_edit_distance(g1: Pattern, g2: Pattern) -> float:
    """The fewest edges to add to g1 so that it is isomorphic to g2; infinite if adding edges cannot do it."""
    if sorted(g1.labels) != sorted(g2.labels) or g1.z > g2.z:
        return INFINITE
    have = {}
    for a, b, x in g2.edges:
        have[a, b] = x
        if not g2.directed:
            have[b, a] = x
    near = g1.incident()
    target_near = g2.incident()
    order = sorted(range(g1.n), key=lambda v: -len(near[v]))

    def place(k: int, image: dict[int, int]) -> bool:
        if k == len(order):
            return True
        v = order[k]
        for w in range(g2.n):
            if w in image.values() or g2.labels[w] != g1.labels[v] or len(target_near[w]) < len(near[v]):
                continue
            ends = [(v, b, x) if a == v else (a, v, x) for a, b, x in g1.edges if v in (a, b)]
            at = image | {v: w}
            if all(a not in at or b not in at or ((at[a], at[b]) in have and have[at[a], at[b]] == x) for a, b, x in ends) and place(k + 1, at):
                return True
        return False

    return g2.z - g1.z if place(0, {}) else INFINITE


def is_approximate_match(found: Pattern, query: Pattern, theta: int) -> bool:
    """Whether found is connected and lacks at most theta edges of query."""
    return found.is_connected() and edge_edit_distance(found, query) <= theta


def is_exact_match(found: Pattern, query: Pattern) -> bool:
    return is_approximate_match(found, query, 0)


def label_mismatch_count(n: int, m: int, ordered: bool = True) -> int:
    """Label sequences that differ from a given one in two of n places with m labels; ordered counts place pairs twice."""
    return (n * (n - 1) if ordered else math.comb(n, 2)) * (m - 1) ** 2


def automorphisms(p: Pattern) -> list[tuple[int, ...]]:
    """All label- and edge-preserving permutations of a small pattern."""
    have = {(a, b): x for a, b, x in p.edges}
    if not p.directed:
        have |= {(b, a): x for a, b, x in p.edges}
    out: list[tuple[int, ...]] = []

    def place(image: tuple[int, ...]) -> None:
        v = len(image)
        if v == p.n:
            out.append(image)
            return
        for w in range(p.n):
            if w not in image and p.labels[w] == p.labels[v] and all(have.get((u, v)) == have.get((image[u], w)) and ((u, v) in have) == ((image[u], w) in have) and ((v, u) in have) == ((w, image[u]) in have) for u in range(v)):
                place((*image, w))

    place(())
    return out
