"""The order in which near graphs are tried.

A near graph is the ascending sequence of its edges' ranks. Sequences are compared like words: a prefix comes
before what extends it, otherwise the first difference decides. Depth-first enumeration visits them in that order;
after a sequence without matches it leaves out everything that extends it.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

from pyspark.sql import functions as F

from ..sources.graphs import LabeledGraph
from .pattern import Pattern


def compare_sequences(a: tuple[int, ...], b: tuple[int, ...]) -> int:
    return (a > b) - (a < b)


class DepthFirstEnumerator:
    """Walks the sequences of z ranked edges that lack at most theta of them; ranks count from 0.

    `current` is None at the end. `advance` follows a sequence that may have matches, `skip` one that has none.
    feasible, if given, says whether any sequence that starts like this one can still matter; those that cannot
    are passed over without being shown.
    """

    def __init__(self, z: int, theta: int, feasible: Callable[[tuple[int, ...]], bool] | None = None) -> None:
        self.z, self.least = z, max(0, z - theta)
        self.feasible = feasible or (lambda _: True)
        self.current: tuple[int, ...] | None = tuple(range(self.least))
        self._settle()

    def _settle(self) -> None:
        while self.current is not None and not self.feasible(self.current):
            self.current = self._after(self.current)

    def _after(self, s: tuple[int, ...]) -> tuple[int, ...] | None:
        """The smallest sequence that is larger than s and does not start with it."""
        for k in range(len(s) - 1, -1, -1):
            head, edge = s[:k], s[k] + 1
            short = max(0, self.least - k)  # edges still needed, this one included
            if edge < self.z and edge + short <= self.z:
                return head + tuple(range(edge, edge + max(1, short)))
        return None

    def advance(self) -> None:
        s = self.current
        last = s[-1] if s else -1
        self.current = (*s, last + 1) if last + 1 < self.z else self._after(s)
        self._settle()

    def skip(self) -> None:
        self.current = self._after(self.current)
        self._settle()

    def __iter__(self) -> Iterator[tuple[int, ...]]:
        """All sequences, as if every one had a match."""
        while self.current is not None:
            yield self.current
            self.advance()


def breadth_first_order(z: int, theta: int) -> list[tuple[int, ...]]:
    """All sequences by length, then in word order: the order of level-wise search."""
    return sorted(DepthFirstEnumerator(z, theta), key=lambda s: (len(s), s))


def edge_frequencies(graph: LabeledGraph, p: Pattern) -> list[int]:
    """How many edges of the graph fit each query edge by its end labels and its edge label: one aggregation."""
    pairs = {(p.labels[a], p.labels[b]) for a, b, _ in p.edges}
    pairs |= {(b, a) for a, b in pairs} if not p.directed else set()
    ends = lambda c: graph.vertices.select(F.col("id").alias(c), F.col("label").alias(f"{c}_label")).where(F.col(f"{c}_label").isin(*set(p.labels)))
    counted = graph.edges.join(ends("src"), "src").join(ends("dst"), "dst").groupBy("src_label", "dst_label", "elabel").count()
    found = {(r.src_label, r.dst_label, r.elabel): r["count"] for r in counted.collect() if (r.src_label, r.dst_label) in pairs}
    out = []
    for a, b, x in p.edges:
        la, lb = p.labels[a], p.labels[b]
        ways = {(la, lb)} if p.directed else {(la, lb), (lb, la)}
        out.append(sum(n for (s, d, e), n in found.items() if (s, d) in ways and e == x))
    return out


def edge_order(p: Pattern, frequencies: list[int], by: str = "frequency") -> list[int]:
    """Edge ids from first to last: rarest first, or as given, or most frequent first. Ties go by edge id."""
    if by == "input":
        return list(range(p.z))
    sign = {"frequency": 1, "candidates": 1, "frequency_desc": -1}[by]
    return sorted(range(p.z), key=lambda e: (sign * frequencies[e], e))
