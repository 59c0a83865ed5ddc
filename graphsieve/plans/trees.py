"""Spanning trees of a query graph, and the formulas about them."""

from __future__ import annotations

import random
from fractions import Fraction

from .pattern import Pattern


def random_spanning_tree(p: Pattern, rng: random.Random) -> int:
    """A uniform random spanning tree, as an edge mask: the first-entry edges of a random walk over the pattern."""
    near = p.incident()
    at, seen, tree = rng.randrange(p.n), set(), 0
    seen.add(at)
    while len(seen) < p.n:
        e, to = rng.choice(near[at])
        if to not in seen:
            seen.add(to)
            tree |= 1 << e
        at = to
    return tree


def spanning_trees(p: Pattern, count: int | None = None, seed: int = 0) -> list[int]:
    """One more tree than the pattern has vertices, unless count says otherwise; repeats are possible."""
    if not p.is_connected():
        raise ValueError("only a connected pattern has spanning trees")
    rng = random.Random(seed)
    return [random_spanning_tree(p, rng) for _ in range(p.n + 1 if count is None else count)]


def tree_count(p: Pattern) -> int:
    """The number of distinct spanning trees: a cofactor of the degree-minus-adjacency matrix."""
    m = [[Fraction(0)] * p.n for _ in range(p.n)]
    for a, b, _ in p.edges:
        m[a][a] += 1
        m[b][b] += 1
        m[a][b] -= 1
        m[b][a] -= 1
    m = [row[1:] for row in m[1:]]
    det = Fraction(1)
    for k in range(len(m)):
        pivot = next((r for r in range(k, len(m)) if m[r][k]), None)
        if pivot is None:
            return 0
        if pivot != k:
            m[k], m[pivot], det = m[pivot], m[k], -det
        det *= m[k][k]
        for r in range(k + 1, len(m)):
            f = m[r][k] / m[k][k]
            m[r] = [x - f * y for x, y in zip(m[r], m[k], strict=True)]
    return int(det)


def prime_vertex(p: Pattern, seed: int = 0, policy: str = "random", counts: list[int] | None = None) -> int:
    """The vertex from which all trees are matched; `rarest` takes the one with the fewest candidates."""
    if policy == "rarest":
        return min(range(p.n), key=lambda v: (counts[v], v))
    return random.Random(seed).randrange(p.n)


def tree_of(p: Pattern, mask: int, rank: list[int]) -> int:
    """The spanning tree of a connected near graph that takes edges of low rank first."""
    root = list(range(p.n))

    def find(v: int) -> int:
        while root[v] != v:
            v = root[v]
        return v

    tree = 0
    for e in sorted((e for e in range(p.z) if mask >> e & 1), key=lambda e: rank[e]):
        a, b = find(p.edges[e][0]), find(p.edges[e][1])
        if a != b:
            root[a] = b
            tree |= 1 << e
    return tree


def covering_trees(p: Pattern, theta: int, rank: list[int], masks: list[int] | None = None) -> list[int]:
    """A small family of spanning trees such that every connected near graph (of masks) contains one of them."""
    open_ = sorted(p.near_graphs(theta) if masks is None else masks, key=int.bit_count)
    chosen: list[int] = []
    while open_:
        trees = {tree_of(p, m, rank) for m in open_[: 4 * p.z]}
        best = max(sorted(trees), key=lambda t: sum(m & t == t for m in open_))
        chosen.append(best)
        open_ = [m for m in open_ if m & best != best]
    return chosen


def containment_probability(n: int, z: int, theta: int, trees: int | None = None) -> float:
    """How likely a near graph that lacks theta of z edges contains one of the trees (n + 1 by default)."""
    one = ((z - theta) / z) ** (n - 1)
    return 1 - (1 - one) ** (n + 1 if trees is None else trees)


def edge_coverage(n: int, z: int, trees: int | None = None) -> float:
    """How likely an average edge is in one of the trees (n + 1 by default)."""
    return 1 - (1 - (n - 1) / z) ** (n + 1 if trees is None else trees)


def measured_coverage(p: Pattern, trees: list[int]) -> float:
    union = 0
    for t in trees:
        union |= t
    return union.bit_count() / p.z


def measured_containment(p: Pattern, theta: int, trees: list[int]) -> float:
    """The share of connected near graphs with exactly theta edges absent that contain one of the trees."""
    masks = [m for m in p.near_graphs(theta) if p.z - m.bit_count() == p.effective_theta(theta)]
    return sum(any(m & t == t for t in trees) for m in masks) / max(1, len(masks))
