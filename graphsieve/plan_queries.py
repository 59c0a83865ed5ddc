"""Registered queries about the query graph itself and its measures: distances, orders, trees, sizes and plan costs.

The engine's functions give the rows; the SQL counts the same by enumeration, not by the functions' formulas.
"""

from __future__ import annotations

import uuid
from collections.abc import Callable
from itertools import combinations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import oracles as O
from .lineage import discard_at_exit, shared_folder
from .operators import bloom
from .operators import engine as E
from .operators import measures as M
from .operators.index import NeighbourhoodIndex, build_index
from .operators.matching import full_reduce
from .plans import trees as T
from .plans.enumeration import DepthFirstEnumerator, compare_sequences
from .plans.pattern import INFINITE, Pattern, edge_edit_distance, is_approximate_match, label_mismatch_count
from .sources.graphs import LabeledGraph

PAIRS = Pattern.of(["a", "a", "b", "b"], list(combinations(range(4), 2)))
REACHED = """r(pid, mask, v) AS (SELECT pid, mask, 0 FROM masks UNION
        SELECT r.pid, r.mask, CASE WHEN e.a = r.v THEN e.b ELSE e.a END FROM r JOIN e ON e.pid = r.pid AND (e.a = r.v OR e.b = r.v) AND (r.mask >> e.eid) & 1 = 1),
        whole AS (SELECT r.pid, r.mask FROM r JOIN sizes USING (pid) GROUP BY r.pid, r.mask, sizes.n HAVING COUNT(DISTINCT r.v) = sizes.n)"""


def subsets(*patterns: Pattern) -> str:
    """e (pid, eid, a, b), sizes (pid, n, z), masks (pid, mask) of all edge subsets, whole: those that connect all vertices."""
    edges = ", ".join(f"({k}, {e}, {a}, {b})" for k, p in enumerate(patterns) for e, (a, b, _) in enumerate(p.edges))
    sizes = ", ".join(f"({k}, {p.n}, {p.z})" for k, p in enumerate(patterns))
    return f"WITH RECURSIVE e(pid, eid, a, b) AS (VALUES {edges}), sizes(pid, n, z) AS (VALUES {sizes}), masks AS (SELECT pid, range AS mask FROM sizes, range(256) WHERE range < 1 << z), {REACHED}"


def part(p: Pattern, mask: int) -> Pattern:
    return Pattern(p.labels, tuple(e for k, e in enumerate(p.edges) if mask >> k & 1))


def distances(spark: SparkSession, _: str) -> DataFrame:
    """Edit distance and match test at theta 1 between any two edge subsets of a clique with two pairs of equal labels."""
    parts = [part(PAIRS, x) for x in range(1 << PAIRS.z)]
    rows = []
    for x, found in enumerate(parts):
        for y, query in enumerate(parts):
            d = edge_edit_distance(found, query)
            rows.append((x, y, -1 if d == INFINITE else int(d), is_approximate_match(found, query, 1)))
    return spark.createDataFrame(rows, "found long, query long, distance int, matches boolean")


DISTANCES = subsets(PAIRS) + """, perms(k, m) AS (VALUES (0, [0, 1, 2, 3]), (1, [1, 0, 2, 3]), (2, [0, 1, 3, 2]), (3, [1, 0, 3, 2])),
        moved AS (SELECT k, x.eid AS old, y.eid AS new FROM perms, e x, e y WHERE y.a = LEAST(m[x.a + 1], m[x.b + 1]) AND y.b = GREATEST(m[x.a + 1], m[x.b + 1])),
        images AS (SELECT mask, k, COALESCE(CAST(SUM(1 << new) FILTER ((mask >> old) & 1 = 1) AS BIGINT), 0) AS image FROM masks, moved GROUP BY 1, 2),
        d AS (SELECT i.mask AS found, q.mask AS query, MIN(CASE WHEN image & q.mask = image THEN bit_count(q.mask) - bit_count(image) END) AS apart FROM images i, masks q GROUP BY 1, 2)
        SELECT CAST(found AS BIGINT) AS found, CAST(query AS BIGINT) AS query, CAST(COALESCE(apart, -1) AS INTEGER) AS distance,
               COALESCE(apart <= 1, FALSE) AND found IN (SELECT mask FROM whole) AS matches FROM d"""


def tree_facts(patterns: tuple[Pattern, ...]) -> Callable[[SparkSession, str], DataFrame]:
    """Per pattern: how many spanning trees it has, whether all drawn ones are such, and near graphs that lack one edge, in all and without a covering tree."""

    def run(spark: SparkSession, _: str) -> DataFrame:
        rows = []
        for k, p in enumerate(patterns):
            near, family = list(p.near_graphs(1)), T.covering_trees(p, 1, list(range(p.z)))
            valid = all(t.bit_count() == p.n - 1 and p.is_connected(t) for t in T.spanning_trees(p, seed=5))
            rows.append((k, T.tree_count(p), valid, len(near), sum(not any(m & t == t for t in family) for m in near)))
        return spark.createDataFrame(rows, "pattern int, trees long, drawn_are_trees boolean, near_graphs long, uncovered long")

    return run


def tree_sql(patterns: tuple[Pattern, ...]) -> str:
    return subsets(*patterns) + """ SELECT CAST(pid AS INTEGER) AS pattern, COUNT(*) FILTER (bit_count(mask) = n - 1) AS trees, TRUE AS drawn_are_trees,
        COUNT(*) FILTER (bit_count(mask) >= z - 1) AS near_graphs, CAST(0 AS BIGINT) AS uncovered FROM whole JOIN sizes USING (pid) GROUP BY pid"""


def compared(spark: SparkSession, _: str) -> DataFrame:
    seqs = list(DepthFirstEnumerator(4, 2))
    text = lambda s: ",".join(map(str, s))
    return spark.createDataFrame([(text(a), text(b), compare_sequences(a, b)) for a in seqs for b in seqs], "a string, b string, sign int")


def words(z: int, least: int) -> str:
    return f"WITH k AS (SELECT [x FOR x IN range({z}) IF (b.range >> x) & 1 = 1] AS seq FROM range(1 << {z}) b WHERE bit_count(b.range) >= {least})"


COMPARED = words(4, 2) + " SELECT array_to_string(x.seq, ',') AS a, array_to_string(y.seq, ',') AS b, CAST(CASE WHEN x.seq > y.seq THEN 1 WHEN x.seq < y.seq THEN -1 ELSE 0 END AS INTEGER) AS sign FROM k x, k y"


def skipping(spark: SparkSession, _: str) -> DataFrame:
    """The order of six edges at theta 3 when every sequence that holds edges 1 and 3 has no match."""
    walk, shown = DepthFirstEnumerator(6, 3), []
    while (s := walk.current) is not None:
        shown.append(s)
        if {1, 3} <= set(s):
            walk.skip()
        else:
            walk.advance()
    return spark.createDataFrame([(k, ",".join(map(str, s))) for k, s in enumerate(shown)], "turn int, edges string")


SKIPPING = words(6, 3) + """ SELECT CAST(ROW_NUMBER() OVER (ORDER BY seq) - 1 AS INTEGER) AS turn, array_to_string(seq, ',') AS edges FROM k
        WHERE len([n FOR n IN range(3, len(seq)) IF list_has_all(seq[1:n], [1, 3])]) = 0"""
PLACES = ((3, 2), (4, 3), (5, 2), (6, 4))


def mismatches(spark: SparkSession, _: str) -> DataFrame:
    return spark.createDataFrame([(n, m, label_mismatch_count(n, m, False), label_mismatch_count(n, m)) for n, m in PLACES], "n int, m int, sequences long, ordered long")


MISMATCHES = f"""WITH q(n, m) AS (VALUES {", ".join(map(str, PLACES))}),
        c AS (SELECT n, m, COUNT(*) AS sequences FROM q, range(4096) t WHERE t.range < CAST(POW(m, n) AS BIGINT)
              AND len([k FOR k IN range(n) IF (t.range // CAST(POW(m, k) AS BIGINT)) % m <> 0]) = 2 GROUP BY 1, 2)
        SELECT CAST(n AS INTEGER) AS n, CAST(m AS INTEGER) AS m, sequences, 2 * sequences AS ordered FROM c"""
SIZES = tuple((n, f) for n in (3, 70, 283, 1000) for f in (0.01, 0.001, 0.0001))


def sizing(spark: SparkSession, _: str) -> DataFrame:
    """Bits and hash functions for so many labels and such a rate of false positives."""
    return spark.createDataFrame([(n, f, b := bloom.size(n, f), bloom.optimal_hashes(b, n)) for n, f in SIZES], "elements int, rate double, bits long, hashes int")


SIZING = f"""WITH q(n, f) AS (VALUES {", ".join(map(str, SIZES))}),
        s AS (SELECT n, f, GREATEST(64, CAST(CEIL(ROUND(n * (9.6 + 4.8 * (-2 - LOG10(CAST(f AS DOUBLE)))), 6)) AS BIGINT)) AS bits FROM q)
        SELECT CAST(n AS INTEGER) AS elements, CAST(f AS DOUBLE) AS rate, CAST(bits AS BIGINT) AS bits, CAST(ROUND(0.7 * bits / n) AS INTEGER) AS hashes FROM s"""


def reloaded(base: Callable) -> Callable[[SparkSession, str], DataFrame]:
    """Sums by label over an index that was written to the shared folder and read back."""

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        path = f"{shared_folder(spark)}/index-{uuid.uuid4().hex}"
        build_index(base(spark, sf_dir, "brand"), "exact").save(path)
        discard_at_exit(spark, path)
        rows = NeighbourhoodIndex.load(spark, path).rows
        return rows.groupBy("label").agg(F.count("*").alias("vertices"), F.sum(F.col("degree").cast("long")).alias("degrees"), F.sum(F.size("n2").cast("long")).alias("labels"))

    return run


RELOADED = O.graph("brand") + O.INDEX + " SELECT label, COUNT(*) AS vertices, CAST(SUM(degree) AS BIGINT) AS degrees, CAST(SUM(len(n2)) AS BIGINT) AS labels FROM ix GROUP BY 1"


def set_sizes(base: Callable, p: Pattern, theta: int, tree: int) -> Callable[[SparkSession, str], DataFrame]:
    """Per query vertex: its candidates, and how many of them are in a match of the tree whose vertices all are candidates.

    Below the theta at which the tree alone is an answer, the graph also has matches of it by other vertices.
    """

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        g: LabeledGraph = base(spark, sf_dir)
        have = E.prepare(g, build_index(g, "exact"), p, theta, "relaxed")
        kept = full_reduce(have.red, have.cands, p, tree, theta, have.rank).groupBy("qv").agg(F.count("*").alias("in_tree"))
        every = spark.createDataFrame(list(have.counts.items()), "qv int, candidates long")
        return every.join(kept, "qv", "left").na.fill(0)

    return run


def set_sizes_sql(p: Pattern, theta: int, tree: int) -> str:
    known = " AND ".join(f"EXISTS (SELECT 1 FROM c WHERE c.qv = {v} AND c.id = m{v})" for v in range(p.n))
    images = " UNION ".join(f"SELECT {v} AS qv, m{v} AS id FROM t" for v in range(p.n))
    return f"""{O.graph()}{O.INDEX}, c AS ({O.candidates(p, theta, "relaxed")}), t AS (SELECT * FROM ({O.branch(p, tree)}) WHERE {known}), i AS ({images})
        SELECT c.qv, COUNT(*) AS candidates, COUNT(i.id) AS in_tree FROM c LEFT JOIN i ON i.qv = c.qv AND i.id = c.id GROUP BY 1"""


COSTLY = ("CartesianProduct", "BroadcastNestedLoopJoin", "BatchEvalPython", "ArrowEvalPython")


def plan_costs(found: Callable) -> Callable[[SparkSession, str], DataFrame]:
    """How often the plan of a search has operators that do not scale."""

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        costs = M.plan_costs(found(spark, sf_dir).found)
        return spark.createDataFrame([(k, costs[k]) for k in COSTLY], "operator string, n int")

    return run


PLAN_COSTS = f"SELECT operator, CAST(0 AS INTEGER) AS n FROM (VALUES {', '.join(f'({k!r})' for k in COSTLY)}) t(operator)"


def register(add: Callable, base: Callable, search: Callable, patterns: tuple[Pattern, ...], chord: Pattern, tree: int) -> None:
    add("edit_distances", distances, DISTANCES)
    add("spanning_trees", tree_facts(patterns), tree_sql(patterns))
    add("sequence_comparison", compared, COMPARED)
    add("enumeration_with_skips", skipping, SKIPPING)
    add("label_mismatches", mismatches, MISMATCHES)
    add("bloom_sizing", sizing, SIZING)
    add("index_saved_and_loaded", reloaded(base), RELOADED)
    add("candidate_set_sizes", set_sizes(base, chord, 1, tree), set_sizes_sql(chord, 1, tree))
    add("plan_costs", plan_costs(search("mask", chord, 2)), PLAN_COSTS)
