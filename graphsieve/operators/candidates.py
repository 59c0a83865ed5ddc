"""Candidate vertices of the graph for every vertex of a pattern."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.pattern import Pattern
from . import bloom
from .index import NeighbourhoodIndex, class_bits


def profile_table(index: NeighbourhoodIndex, patterns: dict[int, Pattern], theta: int, mode: str) -> DataFrame:
    """(qid, qv, label, need_degree, need_n1, need_n2): a few rows for each pattern vertex, whatever the graph."""
    spark = index.rows.sparkSession
    rows = []
    for qid, p in patterns.items():
        rows += [(qid, v, p.labels[v], degree, sorted(one), sorted(two)) for v, degree, one, two in p.profiles(theta, mode, index.layout.edge_labels)]
    return spark.createDataFrame(rows, "qid int, qv int, label string, need_degree int, need_n1 array<string>, need_n2 array<string>")


def candidates_of_many(index: NeighbourhoodIndex, patterns: dict[int, Pattern], theta: int, mode: str = "relaxed") -> DataFrame:
    """(qid, qv, id) for several patterns in one pass over the index.

    The profiles are broadcast: their number depends on the patterns alone. Cheap conditions stand first.
    """
    need = profile_table(index, patterns, theta, mode)
    layout = index.layout
    rows = index.of_labels({x for p in patterns.values() for x in p.labels})
    ok = (F.col("degree") >= F.col("need_degree")) & (F.size(F.array_except("need_n1", "n1")) == 0)
    if mode != "label":
        if layout.n2 == "exact":
            ok &= F.size(F.array_except("need_n2", "n2")) == 0
        elif layout.n2 == "bitmap":
            names = [r.label for r in index.rows.select("label").distinct().orderBy("label").collect()]
            at = {x: k for k, x in enumerate(names)}
            lit = {x: [1 << (at[x] & 63) if w == at[x] >> 6 else 0 for w in range(layout.bits // 64)] for p in patterns.values() for x in p.labels if x in at}
            signed = lambda x: x - (1 << 64) if x >> 63 else x
            words = F.create_map(*(y for x, m in lit.items() for y in (F.lit(x), F.array(*(F.lit(signed(b)).cast("long") for b in m))))) if lit else None
            if words is not None:
                ok &= F.forall("need_n2", lambda x: bloom.might_contain_all(F.col("words"), F.coalesce(F.try_element_at(words, x), F.array_repeat(F.lit(-1).cast("long"), layout.bits // 64))))
        elif layout.n2 == "bloom" and not layout.classes:
            n = -(-layout.bits // 64)
            need = need.withColumn("mask", bloom.masks(F.col("need_n2"), layout.bits, layout.hashes, n))
            ok &= bloom.might_contain_all(F.col("words"), F.col("mask"))
        elif layout.n2 == "bloom":
            of = class_bits(layout, F.col("size_class"))
            ok &= F.forall("need_n2", lambda x: bloom.might_contain(F.col("words"), x, of, layout.hashes))
    return rows.join(F.broadcast(need), "label").where(ok).select("qid", "qv", "id").distinct()


def vertex_candidates(index: NeighbourhoodIndex, p: Pattern, theta: int, mode: str = "relaxed") -> DataFrame:
    """(qv, id). mode: label, literal (the whole pattern's profile), or relaxed (loses no approximate match)."""
    return candidates_of_many(index, {0: p}, theta, mode).select("qv", "id")


def near_graph_candidates(index: NeighbourhoodIndex, p: Pattern, mask: int) -> DataFrame:
    """(qv, id) by the profiles of one near graph: its own edges are all required, absent ones are not."""
    own = Pattern(p.labels, tuple(edge for e, edge in enumerate(p.edges) if mask >> e & 1), p.directed)
    return vertex_candidates(index, own, 0, "literal")
