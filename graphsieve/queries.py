"""The registered queries of the graph engine, and the SQL that checks them."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from . import oracles as O
from . import plan_queries
from . import workloads as W_
from .lineage import cut
from .operators import baselines as B
from .operators import engine as E
from .operators import measures as M
from .operators import relax as X
from .operators import results as R
from .operators.candidates import near_graph_candidates, vertex_candidates
from .operators.index import NeighbourhoodIndex, build_index, build_unit_index, one_hop, two_hop_labels, two_hop_labels_by_paths
from .operators.matching import TreeMatcher, full_reduce, mapping_columns
from .operators.results import MatchResult
from .plans import trees as T
from .plans.enumeration import DepthFirstEnumerator, breadth_first_order
from .plans.pattern import Pattern, near_graph_bound
from .sources import graphs as G
from .sources import similarity
from .sources.tables import load_table

Query = Callable[[SparkSession, str], DataFrame]
TYPES = ["ECONOMY", "LARGE", "MEDIUM", "PROMO"]
BRANDS = ["Brand#1", "Brand#10", "Brand#11", "Brand#12"]
PENDANT = Pattern.of(TYPES, [(0, 1), (1, 2), (0, 2), (2, 3)])
PATH = Pattern.of(TYPES, [(0, 1), (1, 2), (2, 3)])
SQUARE = Pattern.of(TYPES, [(0, 1), (1, 2), (2, 3), (0, 3)])
CHORD = Pattern.of(TYPES, [(0, 1), (1, 2), (2, 3), (0, 3), (0, 2)])
CLIQUE = Pattern.of(TYPES, [(0, 1), (0, 2), (0, 3), (1, 2), (1, 3), (2, 3)])
HOUSE = Pattern.of([*TYPES, "STANDARD"], [(0, 1), (1, 2), (2, 3), (0, 3), (2, 4), (3, 4)])
TRIANGLE = Pattern.of(TYPES[:3], [(0, 1), (1, 2), (0, 2)])
TWINS = Pattern.of(["ECONOMY", "ECONOMY", "LARGE"], [(0, 1), (1, 2), (0, 2)])
BRAND_CHORD = Pattern.of(BRANDS, [(0, 1), (1, 2), (2, 3), (0, 3), (0, 2)])
FK_CYCLE = Pattern.of(["customer", "nation", "supplier", "part", "orders"], [(0, 1), (2, 1), (4, 0), (4, 3), (3, 2)], ["in_nation", "in_nation", "of_customer", "holds", "supplied_by"], directed=True)
TURNS = Pattern.of(["user", "assistant", "user"], [(0, 1), (1, 2)], directed=True)
COACTIVE = Pattern.of(["0", "1", "2"], [(0, 1), (1, 2), (0, 2)], ["click+view", "click+view", "click+view"])

QUERIES: dict[str, Query] = {}
ORACLES: dict[str, str] = {}


def add(name: str, query: Query, sql: str | None = None) -> None:
    QUERIES[name] = query
    if sql is not None:
        ORACLES[name] = sql


def base(spark: SparkSession, sf_dir: str, label: str = "type") -> G.LabeledGraph:
    """The co-order graph, as tables that later steps read."""
    g = G.copart_graph(spark, sf_dir, label=label)
    return G.LabeledGraph(cut(g.vertices), cut(g.edges))


def indexed(g: G.LabeledGraph, **options: object) -> NeighbourhoodIndex:
    made = build_index(g, **options)
    return NeighbourhoodIndex(cut(made.rows), made.layout)


def answers(r: MatchResult) -> DataFrame:
    return r.mappings.select(*mapping_columns(r.pattern), "distance")


def search(method: str, p: Pattern, theta: int, label: str = "type", **options: object) -> Callable[[SparkSession, str], MatchResult]:
    def run(spark: SparkSession, sf_dir: str) -> MatchResult:
        g = base(spark, sf_dir, label)
        if method == "naive":
            return B.naive(g, p, theta)
        if method == "enumerate_all":
            return B.enumerate_all(g, cut(B.build_distance_index(g)), p, theta)
        if method == "heuristic":
            return B.heuristic(g, build_unit_index(g), p, theta, **options)
        ix = indexed(g)
        return {"mask": E.mask_match, "tree_dfs": E.tree_dfs, "levelwise": B.levelwise}[method](g, ix, p, theta, **options)

    return run


def answering(method: str, p: Pattern, theta: int, label: str = "type", **options: object) -> Query:
    return lambda spark, sf_dir: answers(search(method, p, theta, label, **options)(spark, sf_dir))


def of_graph(f: Callable[[G.LabeledGraph], DataFrame], label: str = "type") -> Query:
    return lambda spark, sf_dir: f(base(spark, sf_dir, label))


# --- the graph and its index -------------------------------------------------------------------------------------

add(
    "graph_copart_stats",
    of_graph(G.graph_stats),
    O.graph() + """, d AS (SELECT src, COUNT(*) AS n FROM s GROUP BY 1)
        SELECT (SELECT COUNT(*) FROM v) AS vertices, (SELECT COUNT(*) FROM e) AS edges, (SELECT COUNT(DISTINCT label) FROM v) AS labels,
               (SELECT MAX(n) FROM d) AS max_degree, CAST(FLOOR((SELECT COUNT(*) FROM s) * 1000 / (SELECT COUNT(*) FROM v)) AS BIGINT) AS mean_degree_thousandths""",
)
add("label_histogram", of_graph(lambda g: g.vertices.groupBy("label").agg(F.count("*").alias("n")), "brand"), O.graph("brand") + " SELECT label, COUNT(*) AS n FROM v GROUP BY 1")
add("hnu_degree", of_graph(lambda g: one_hop(g).select("id", F.col("degree").cast("long").alias("degree"))), O.graph() + O.INDEX + " SELECT id, degree FROM ix")
add("hnu_n1", of_graph(lambda g: one_hop(g).select("id", F.array_join("n1", ",").alias("n1")), "brand"), O.graph("brand") + O.INDEX + " SELECT id, array_to_string(n1, ',') AS n1 FROM ix")
TWO_HOP_SQL = O.graph("brand") + O.INDEX + " SELECT id, label FROM w"
add("hnu_n2_exact", of_graph(two_hop_labels, "brand"), TWO_HOP_SQL)
add("hnu_n2_by_paths", of_graph(two_hop_labels_by_paths, "brand"), TWO_HOP_SQL)
add(
    "hnu_n2_bitmap",
    of_graph(lambda g: build_index(g, "bitmap").rows.select("id", F.aggregate("words", F.lit(0).cast("long"), lambda s, w: s + F.bit_count(w)).alias("labels")), "brand"),
    O.graph("brand") + O.INDEX + " SELECT id, CAST(len(n2) AS BIGINT) AS labels FROM ix",
)


def bloom_sums(**options: object) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        g = base(spark, sf_dir, "brand_size10")
        t = M.bloom_tests(g, indexed(g, **options))
        return t.agg(F.sum("tests").alias("tests"), F.sum("members").alias("members"), F.sum("false_negatives").alias("false_negatives"))

    return run


NO_FALSE_NEGATIVES = O.graph("brand_size10") + O.INDEX + " SELECT CAST((SELECT COUNT(*) FROM v) * (SELECT COUNT(DISTINCT label) FROM v) AS BIGINT) AS tests, (SELECT COUNT(*) FROM w) AS members, CAST(0 AS BIGINT) AS false_negatives"
add("bloom_no_false_negatives", bloom_sums(), NO_FALSE_NEGATIVES)
add("bloom_classes_no_false_negatives", bloom_sums(classes=True), NO_FALSE_NEGATIVES)
add("bloom_false_positives", lambda spark, sf_dir: M.bloom_tests(g := base(spark, sf_dir, "brand_size10"), indexed(g, classes=True)))
add("unit_index", of_graph(lambda g: build_unit_index(g).rows.select("id", "label", F.col("degree").cast("long").alias("degree"), F.array_join("n1", ",").alias("n1"))), O.graph() + O.INDEX + " SELECT id, label, degree, array_to_string(n1, ',') AS n1 FROM ix")
add(
    "distance_index",
    of_graph(B.build_distance_index),
    O.graph() + """, c AS (SELECT x.src AS a, y.src AS b, COUNT(*) AS common FROM s x JOIN s y ON x.dst = y.dst AND x.src < y.src GROUP BY 1, 2)
        SELECT COALESCE(c.a, e.src) AS a, COALESCE(c.b, e.dst) AS b, e.src IS NOT NULL AS adjacent, COALESCE(c.common, 0) AS common
        FROM c FULL JOIN e ON c.a = e.src AND c.b = e.dst""",
)

# --- candidates --------------------------------------------------------------------------------------------------

for _mode in ("label", "literal", "relaxed"):
    add(f"vertex_candidates_{_mode}", lambda s, d, mode=_mode: vertex_candidates(build_index(base(s, d), "exact"), CHORD, 2, mode), O.graph() + O.INDEX + " " + O.candidates(CHORD, 2, _mode))
RING = Pattern(CHORD.labels, CHORD.edges[:4])
add("vertex_candidates_per_graph", lambda s, d: near_graph_candidates(build_index(base(s, d), "exact"), CHORD, 0b01111), O.graph() + O.INDEX + " " + O.candidates(RING, 0, "literal"))
add("vertex_candidates_bitmap", lambda s, d: vertex_candidates(indexed(base(s, d, "brand"), n2="bitmap"), BRAND_CHORD, 1), O.graph("brand") + O.INDEX + " " + O.candidates(BRAND_CHORD, 1, "relaxed"))
add("vertex_candidates_bloom", lambda s, d: vertex_candidates(indexed(base(s, d, "brand")), BRAND_CHORD, 1))
add(
    "vertex_candidates_bloom_lose_none",
    lambda s, d: vertex_candidates(build_index(g := base(s, d, "brand"), "exact"), BRAND_CHORD, 1).join(vertex_candidates(indexed(g), BRAND_CHORD, 1).withColumn("kept", F.lit(True)), ["qv", "id"], "left").select("qv", "id", F.coalesce("kept", F.lit(False)).alias("kept")),
    O.graph("brand") + O.INDEX + f" SELECT qv, id, TRUE AS kept FROM ({O.candidates(BRAND_CHORD, 1, 'relaxed')})",
)
add(
    "candidate_surplus_bound",
    lambda s, d: M.measured_candidate_surplus(indexed(g := base(s, d, "brand"), classes=True), build_index(g, "exact"), BRAND_CHORD, 1).select("qv", "exact", (F.col("filtered") >= F.col("exact")).alias("none_lost"), (F.col("filtered") <= 2 * F.col("exact") + 10).alias("few_more")),
    O.graph("brand") + O.INDEX + f" SELECT qv, COUNT(*) AS exact, TRUE AS none_lost, TRUE AS few_more FROM ({O.candidates(BRAND_CHORD, 1, 'relaxed')}) GROUP BY 1",
)
add(
    "bloom_rate_bound",
    lambda s, d: M.bloom_tests(g := base(s, d, "brand_size10"), indexed(g, classes=True)).agg((F.sum("false_positives") * 100 <= F.sum(F.col("tests") - F.col("members"))).alias("below_one_percent"), F.sum("members").alias("members")),
    O.graph("brand_size10") + O.INDEX + " SELECT TRUE AS below_one_percent, COUNT(*) AS members FROM w",
)
add("candidate_surplus", lambda s, d: M.measured_candidate_surplus(indexed(g := base(s, d, "brand")), build_index(g, "exact"), BRAND_CHORD, 1))

# --- trees and order ---------------------------------------------------------------------------------------------

TREE_A = sum(1 << e for e in (0, 1, 2))
TREE_B = sum(1 << e for e in (3, 4, 1))


def tree_images(trees: list[int], how: str) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        g = base(spark, sf_dir)
        have = E.prepare(g, build_index(g, "exact"), CHORD, 2, "label")
        matcher = TreeMatcher(have.red, have.cands, CHORD, 2, have.rank, how)
        out = matcher.match(trees[0])
        for t in trees[1:]:
            out = out.intersect(matcher.match(t))
        return out

    return run


def tree_sql(trees: list[int]) -> str:
    return O.graph() + " " + " INTERSECT ".join(f"SELECT DISTINCT m2 AS id FROM ({O.branch(CHORD, t)})" for t in trees)


add("tree_match_reduce", tree_images([TREE_A], "reduce"), tree_sql([TREE_A]))
add("tree_match_enumerate", tree_images([TREE_A], "enumerate"), tree_sql([TREE_A]))
add("tree_intersection", tree_images([TREE_A, TREE_B], "reduce"), tree_sql([TREE_A, TREE_B]))


def two_way_reduction(spark: SparkSession, sf_dir: str) -> DataFrame:
    g = base(spark, sf_dir)
    have = E.prepare(g, build_index(g, "exact"), CHORD, 2, "label")
    return full_reduce(have.red, have.cands, CHORD, TREE_A, 2, have.rank)


add("tree_full_reduce", two_way_reduction, O.graph() + f", t AS ({O.branch(CHORD, TREE_A)}) " + " UNION ".join(f"SELECT CAST({v} AS INTEGER) AS qv, m{v} AS id FROM t" for v in range(4)))


def frequency_order(spark: SparkSession, sf_dir: str) -> DataFrame:
    g = base(spark, sf_dir)
    n = E.edge_frequencies(g, CHORD)
    order = E.edge_order(CHORD, n)
    return spark.createDataFrame([(e, n[e], order.index(e)) for e in range(CHORD.z)], "eid int, frequency long, place int")


add(
    "edge_frequency_order",
    frequency_order,
    O.graph() + ", f AS (" + " UNION ALL ".join(f"SELECT CAST({e} AS INTEGER) AS eid, COUNT(*) AS frequency FROM s JOIN v x ON x.id = s.src JOIN v y ON y.id = s.dst WHERE x.label = '{CHORD.labels[a]}' AND y.label = '{CHORD.labels[b]}'" for e, (a, b, _) in enumerate(CHORD.edges))
    + ") SELECT eid, frequency, CAST(ROW_NUMBER() OVER (ORDER BY frequency, eid) - 1 AS INTEGER) AS place FROM f",
)
SUBSETS = "WITH b AS (SELECT range AS mask, [x FOR x IN [1, 2, 3, 4] IF (range >> (x - 1)) & 1 = 1] AS seq FROM range(16)), k AS (SELECT seq, array_to_string(seq, ',') AS edges FROM b WHERE len(seq) >= 2)"
sequences = lambda xs: [(k, ",".join(str(r + 1) for r in s)) for k, s in enumerate(xs)]
add("enumeration_order", lambda s, d: s.createDataFrame(sequences(DepthFirstEnumerator(4, 2)), "turn int, edges string"), SUBSETS + " SELECT CAST(ROW_NUMBER() OVER (ORDER BY seq) - 1 AS INTEGER) AS turn, edges FROM k")
add("breadth_first_order", lambda s, d: s.createDataFrame(sequences(breadth_first_order(4, 2)), "turn int, edges string"), SUBSETS + " SELECT CAST(ROW_NUMBER() OVER (ORDER BY len(seq), seq) - 1 AS INTEGER) AS turn, edges FROM k")
add(
    "near_graph_list",
    lambda s, d: s.createDataFrame([(x, CHORD.z - x.bit_count()) for x in CHORD.near_graphs(2)], "mask long, absent int"),
    f"""WITH RECURSIVE e(eid, a, b) AS (VALUES {", ".join(f"({e}, {a}, {b})" for e, (a, b, _) in enumerate(CHORD.edges))}),
        r(mask, v) AS (SELECT range, 0 FROM range(32) UNION SELECT r.mask, CASE WHEN e.a = r.v THEN e.b ELSE e.a END FROM r JOIN e ON (e.a = r.v OR e.b = r.v) AND (r.mask >> e.eid) & 1 = 1)
        SELECT CAST(mask AS BIGINT) AS mask, CAST(5 - bit_count(mask) AS INTEGER) AS absent FROM r GROUP BY mask HAVING COUNT(DISTINCT v) = 4 AND 5 - bit_count(mask) <= 2""",
)


def formulas(spark: SparkSession, _: str) -> DataFrame:
    rows = [(n, z, t, round(T.containment_probability(n, z, t), 6), round(T.edge_coverage(n, z), 6), near_graph_bound(z, t), round(M.candidate_fpr(0.01, n), 6)) for n, z, t in ((10, 20, 2), (4, 6, 1), (20, 40, 1), (14, 26, 2))]
    return spark.createDataFrame(rows, "n int, z int, theta int, containment double, coverage double, bound long, vertex_fpr double")


add(
    "coverage_formulas",
    formulas,
    """WITH q(n, z, theta) AS (VALUES (10, 20, 2), (4, 6, 1), (20, 40, 1), (14, 26, 2))
       SELECT CAST(n AS INTEGER) AS n, CAST(z AS INTEGER) AS z, CAST(theta AS INTEGER) AS theta,
              ROUND(1 - POW(1 - POW(CAST(z - theta AS DOUBLE) / z, n - 1), n + 1), 6) AS containment,
              ROUND(1 - POW(1 - CAST(n - 1 AS DOUBLE) / z, n + 1), 6) AS coverage,
              CAST(1 + z + CASE WHEN theta = 2 THEN z * (z - 1) / 2 ELSE 0 END AS BIGINT) AS bound,
              ROUND(1 - POW(0.99, n), 6) AS vertex_fpr FROM q""",
)

plan_queries.register(add, base, search, (SQUARE, CHORD, CLIQUE, HOUSE), CHORD, TREE_A)

# --- searches ----------------------------------------------------------------------------------------------------

for _name, _p, _theta in (("exact_triangle", TRIANGLE, 0), ("exact_path", PATH, 0), ("exact_square", SQUARE, 0), ("exact_twins", TWINS, 0)):
    add(_name, answering("tree_dfs", _p, _theta), O.mapping_query(_p, _theta))
for _name, _p, _theta in (("approx_path_any_theta", PATH, 2), ("approx_t1_mapping", PENDANT, 1), ("approx_t2_mapping", CHORD, 2), ("approx_t3_clique", CLIQUE, 3), ("approx_t2_house", HOUSE, 2), ("approx_t1_twins", TWINS, 1)):
    add(_name, answering("mask", _p, _theta), O.mapping_query(_p, _theta))
add("approx_brand_t2", answering("mask", BRAND_CHORD, 2, "brand"), O.mapping_query(BRAND_CHORD, 2, "brand"))
for _method in ("naive", "enumerate_all", "levelwise", "tree_dfs", "mask"):
    add(f"{_method}_t1", answering(_method, SQUARE, 1), O.mapping_query(SQUARE, 1))
T2_SQL = O.mapping_query(CHORD, 2)
add("tree_dfs_t2", answering("tree_dfs", CHORD, 2), T2_SQL)
add("levelwise_t2", answering("levelwise", CHORD, 2), T2_SQL)
add("tree_dfs_by_roots", answering("tree_dfs", CHORD, 2, share="roots"), T2_SQL)
add("tree_dfs_by_extension", answering("tree_dfs", SQUARE, 1, share="extend"), O.mapping_query(SQUARE, 1))
add("tree_dfs_no_trees", answering("tree_dfs", SQUARE, 1, use_trees=False), O.mapping_query(SQUARE, 1))
add("tree_dfs_input_order", answering("tree_dfs", SQUARE, 1, order_by="input"), O.mapping_query(SQUARE, 1))
add("tree_dfs_label_candidates", answering("tree_dfs", SQUARE, 1, mode="label"), O.mapping_query(SQUARE, 1))
add("tree_dfs_rarest_prime", answering("tree_dfs", SQUARE, 1, prime_policy="rarest", tree_how="enumerate"), O.mapping_query(SQUARE, 1))
add("approx_occurrence", lambda s, d: search("mask", TWINS, 1)(s, d).occurrences, O.occurrence_query(TWINS, 1))
add("approx_pairs", lambda s, d: search("mask", PENDANT, 1)(s, d).pairs, O.pair_query(PENDANT, 1))


def compared(measure: Callable[[MatchResult, MatchResult], DataFrame], method: str, **options: object) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        g = base(spark, sf_dir)
        ix = indexed(g)
        truth = E.mask_match(g, ix, CHORD, 2)
        found = B.heuristic(g, ix, CHORD, 2) if method == "heuristic" else E.mask_match(g, ix, CHORD, 2, **options)
        return measure(found, truth)

    return run


add("heuristic_recall", compared(M.recall, "heuristic"))
add("heuristic_wrong", lambda s, d: compared(M.precision, "heuristic")(s, d).select("wrong"), "SELECT CAST(0 AS BIGINT) AS wrong")
LITERAL = O.graph() + O.INDEX + f", c AS ({O.candidates(CHORD, 2, 'literal')})" + O.mappings(CHORD, 2)
add("recall_literal", compared(M.recall, "mask", mode="literal"))
TRUTH_SQL = O.graph() + O.mappings(CHORD, 2)
add("heuristic_recall_bound", lambda s, d: compared(M.recall, "heuristic")(s, d).select("truth", (F.col("hit") == F.col("found")).alias("only_true"), (F.col("hit") < F.col("truth")).alias("some_missed")), TRUTH_SQL + " SELECT COUNT(*) AS truth, TRUE AS only_true, TRUE AS some_missed FROM dist")
add(
    "recall_literal_bound",
    lambda s, d: compared(M.recall, "mask", mode="literal")(s, d).select("truth", (F.col("hit") == F.col("found")).alias("only_true"), (F.col("hit") < F.col("truth")).alias("some_missed")),
    TRUTH_SQL + " SELECT COUNT(*) AS truth, TRUE AS only_true, TRUE AS some_missed FROM dist",
)
add("limit_is_kept", lambda s, d: s.createDataFrame([(k, n) for k, n in (("mask", search("mask", CHORD, 2, limit=50)(s, d).found.count()), ("tree_dfs", search("tree_dfs", CHORD, 2, limit=50)(s, d).found.count()))], "method string, n long"), TRUTH_SQL + " SELECT k AS method, LEAST(50, (SELECT COUNT(*) FROM dist)) AS n FROM (VALUES ('mask'), ('tree_dfs')) t(k)")
add(
    "recall_literal_exact",
    lambda s, d: M.recall(E.mask_match(g := base(s, d), NeighbourhoodIndex(cut((ix := build_index(g, "exact")).rows), ix.layout), CHORD, 2, mode="literal"), E.mask_match(g, NeighbourhoodIndex(cut(ix.rows), ix.layout), CHORD, 2)),
    LITERAL
    + ", hit AS (SELECT * FROM dist WHERE " + " AND ".join(f"EXISTS (SELECT 1 FROM c WHERE c.qv = {v} AND c.id = m{v})" for v in range(4)) + ")"
    + " SELECT (SELECT COUNT(*) FROM hit) AS found, COUNT(*) AS truth, (SELECT COUNT(*) FROM hit) AS hit, CAST(FLOOR((SELECT COUNT(*) FROM hit) * 1000 / COUNT(*)) AS BIGINT) AS recall_thousandths FROM dist",
)
add("completeness", lambda s, d: M.completeness(search("tree_dfs", SQUARE, 1)(s, d), search("naive", SQUARE, 1)(s, d).found), "SELECT CAST(0 AS BIGINT) AS missing, CAST(0 AS BIGINT) AS surplus")

# --- relaxed problems and other graphs ---------------------------------------------------------------------------

LOOSE = Pattern.of(BRANDS[:3], [(0, 1), (1, 2)])
add("approx_disconnected", lambda s, d: answers(X.match_disconnected(base(s, d, "brand"), LOOSE, 1)), O.graph("brand") + O.mappings(LOOSE, 1, connected=False) + " SELECT m0, m1, m2, distance FROM dist")
EXTRA_SQL = O.graph() + O.mappings(SQUARE, 1) + " SELECT m0, m1, m2, m3, distance, (SELECT COUNT(*) FROM s WHERE (s.src = m0 AND s.dst = m2) OR (s.src = m1 AND s.dst = m3)) AS extra FROM dist"


def with_extra(spark: SparkSession, sf_dir: str) -> DataFrame:
    g = base(spark, sf_dir)
    return X.extra_edges(g, E.mask_match(g, indexed(g), SQUARE, 1)).drop("present")


add("approx_extra_edges", with_extra, EXTRA_SQL)
add("approx_induced", lambda s, d: with_extra(s, d).where("extra = 0").drop("extra"), f"SELECT m0, m1, m2, m3, distance FROM ({EXTRA_SQL}) WHERE extra = 0")


def coactive_search(spark: SparkSession, sf_dir: str) -> DataFrame:
    named = COACTIVE.labels
    edges = cut(G.coactive_graph(spark, sf_dir, between={(named[a], named[b]) for a, b, _ in COACTIVE.edges}, kinds={x for _, _, x in COACTIVE.edges}).edges)
    ends = edges.select(F.explode(F.array("src", "dst")).alias("id")).distinct()
    g = G.LabeledGraph(cut(ends.select("id", (F.col("id") % 10).cast("string").alias("label"))), edges)
    return answers(E.mask_match(g, indexed(g), COACTIVE, 1))


COACTIVE_EDGES = """WITH t AS (SELECT user_id AS u, epoch_us(ts) AS t, event_type AS k FROM events),
    e AS (SELECT a.u AS src, b.u AS dst, MIN(LEAST(a.k, b.k) || '+' || GREATEST(a.k, b.k)) AS elabel FROM t a JOIN t b ON a.u < b.u AND ABS(a.t - b.t) <= 30000000 GROUP BY 1, 2)"""
add("coactive_interval", lambda s, d: G.coactive_graph(s, d).edges.select("src", "dst", "elabel"), COACTIVE_EDGES + " SELECT src, dst, elabel FROM e")
add(
    "approx_edge_labels",
    coactive_search,
    COACTIVE_EDGES + ", s AS (SELECT src, dst, elabel FROM e UNION ALL SELECT dst, src, elabel FROM e), v AS (SELECT DISTINCT src AS id, CAST(src % 10 AS VARCHAR) AS label FROM s)" + O.mappings(COACTIVE, 1) + " SELECT m0, m1, m2, distance FROM dist",
)


def fk_search(spark: SparkSession, sf_dir: str, theta: int = 1) -> MatchResult:
    """Candidates by label alone: hardly a row lacks its keys, so an index over all rows would rule out next to nothing."""
    g = G.fk_graph(spark, sf_dir)
    e = g.edges.where("elabel != 'in_region'")
    g = G.LabeledGraph(g.vertices, cut(e) if theta else e, directed=True)
    return E.mask_match(g, None, FK_CYCLE, theta, order_by="frequency" if theta else "candidates", cands=cut(B.label_candidates(g, FK_CYCLE)))


FK_GRAPH = """WITH e AS (
        SELECT c_custkey * 8 + 2 AS src, c_nationkey * 8 + 1 AS dst, 'in_nation' AS elabel FROM customer
        UNION SELECT s_suppkey * 8 + 3, s_nationkey * 8 + 1, 'in_nation' FROM supplier
        UNION SELECT o_orderkey * 8 + 5, o_custkey * 8 + 2, 'of_customer' FROM orders
        UNION SELECT l_orderkey * 8 + 5, l_partkey * 8 + 4, 'holds' FROM lineitem
        UNION SELECT l_partkey * 8 + 4, l_suppkey * 8 + 3, 'supplied_by' FROM lineitem),
    v AS (SELECT c_custkey * 8 + 2 AS id, 'customer' AS label FROM customer UNION ALL SELECT n_nationkey * 8 + 1, 'nation' FROM nation UNION ALL SELECT s_suppkey * 8 + 3, 'supplier' FROM supplier
          UNION ALL SELECT p_partkey * 8 + 4, 'part' FROM part UNION ALL SELECT o_orderkey * 8 + 5, 'orders' FROM orders)"""
# Tens of millions of answers at sf0.01: no SQL, but tests compare with backtracking on a small graph.
add("fk_anomaly", lambda s, d: answers(fk_search(s, d)))
add("fk_cycle", lambda s, d: answers(fk_search(s, d, 0)), FK_GRAPH + O.mappings(FK_CYCLE, 0, "e") + " SELECT m0, m1, m2, m3, m4, distance FROM dist")


def dialog_search(spark: SparkSession, sf_dir: str) -> DataFrame:
    g = G.dialog_graph(spark, sf_dir)
    g = G.LabeledGraph(cut(g.vertices), cut(g.edges), directed=True)
    return answers(E.mask_match(g, indexed(g), TURNS, 1))


add(
    "dialog_turns",
    dialog_search,
    "WITH v AS (SELECT conv_id * 1000 + turn AS id, role AS label FROM conversations), e AS (SELECT a.id AS src, b.id AS dst FROM v a JOIN v b ON b.id = a.id + 1)" + O.mappings(TURNS, 1, "e") + " SELECT m0, m1, m2, distance FROM dist",
)
add(
    "doc_shared_lines",
    lambda s, d: G.doc_graph(s, d).edges.select("src", "dst"),
    """WITH l AS (SELECT DISTINCT doc_id, lower(trim(line)) AS line FROM (SELECT doc_id, unnest(string_split(text, chr(10))) AS line FROM documents) WHERE length(trim(line)) >= 40),
       f AS (SELECT line, MIN(doc_id) AS src FROM l GROUP BY 1)
       SELECT DISTINCT f.src, l.doc_id AS dst FROM f JOIN l USING (line) WHERE f.src < l.doc_id""",
)


def cosine_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    percents = [25, 30, 35]
    counts = similarity.cosine_counts(load_table(spark, sf_dir, "embeddings").select("vec_id", "embedding"), [x / 100 for x in percents])
    return counts.where("pairs > 0").select(F.get(F.array(*map(F.lit, percents)), "threshold").alias("percent"), F.col("pairs").alias("edges"))


add(
    "simnet_threshold",
    cosine_counts,
    """WITH u AS (SELECT vec_id, CAST(embedding AS DOUBLE[]) AS x FROM embeddings),
       c AS (SELECT list_cosine_similarity(a.x, b.x) AS w FROM u a JOIN u b ON a.vec_id < b.vec_id), t(p) AS (VALUES (25), (30), (35))
       SELECT CAST(p AS INTEGER) AS percent, COUNT(*) AS edges FROM c, t WHERE w >= p / 100.0 GROUP BY 1""",
)
NOISE = "(src * 7919 + dst * 104729) % 1000 >= 50"
add("noise_edges", of_graph(lambda g: G.noisy(g, 5).edges.select("src", "dst")), O.graph(keep=NOISE) + " SELECT src, dst FROM k")


def noisy_search(spark: SparkSession, sf_dir: str) -> DataFrame:
    clean = base(spark, sf_dir)
    g = G.LabeledGraph(clean.vertices, cut(G.noisy(clean, 5).edges))
    return answers(E.mask_match(g, indexed(g), SQUARE, 1))


add("noise_recovery", noisy_search, O.mapping_query(SQUARE, 1, keep=NOISE))

# --- around the matches ------------------------------------------------------------------------------------------

HELD = O.graph() + O.mappings(SQUARE, 1)
add("missing_edges", lambda s, d: R.missing_edges(search("mask", SQUARE, 1)(s, d)), HELD + " " + " UNION ALL ".join(f"SELECT m0, m1, m2, m3, CAST({e} AS INTEGER) AS eid, CAST({a} AS INTEGER) AS a, CAST({b} AS INTEGER) AS b, m{a} AS src, m{b} AS dst FROM dist WHERE p{e} = 0" for e, (a, b, _) in enumerate(SQUARE.edges)))
add("missing_profile", lambda s, d: R.missing_profile(search("mask", SQUARE, 1)(s, d)).na.fill(-1, ["eid"]), HELD + ", g AS (" + " UNION ALL ".join(f"SELECT CAST({e} AS INTEGER) AS eid FROM dist WHERE p{e} = 0" for e in range(4)) + ") SELECT COALESCE(eid, -1) AS eid, COUNT(*) AS missing FROM g GROUP BY ROLLUP(eid)")
add("distance_histogram", lambda s, d: R.distance_histogram(search("mask", CHORD, 2)(s, d)), O.graph() + O.mappings(CHORD, 2) + " SELECT distance, COUNT(*) AS matches FROM dist GROUP BY 1")
add("match_coverage", lambda s, d: R.coverage(search("mask", SQUARE, 1)(s, d)), HELD + ", a AS (" + " UNION ALL ".join(f"SELECT m{v} AS id FROM dist" for v in range(4)) + ") SELECT id, COUNT(*) AS matches FROM a GROUP BY 1")
add("top_matches", lambda s, d: R.top_matches(search("mask", SQUARE, 1)(s, d), 25).drop("present"), HELD + " SELECT m0, m1, m2, m3, distance FROM dist ORDER BY distance, m0, m1, m2, m3 LIMIT 25")
add(
    "annotated_matches",
    lambda s, d: R.annotate(search("mask", SQUARE, 0)(s, d), load_table(s, d, "part").select(F.col("p_partkey").alias("id"), "p_name")),
    O.graph() + O.mappings(SQUARE, 0) + " " + " UNION ALL ".join(f"SELECT m0, m1, m2, m3, CAST({v} AS INTEGER) AS qv, m{v} AS id, p_name FROM dist JOIN part ON p_partkey = m{v}" for v in range(4)),
)


def many(spark: SparkSession, sf_dir: str) -> DataFrame:
    g = base(spark, sf_dir)
    ix = indexed(g)
    found = R.mappings_of_many(E.match_many(g, ix, {0: SQUARE, 1: PENDANT}, 1))
    return found.select("qid", F.array_join(F.transform("mapping", lambda x: x.cast("string")), ",").alias("mapping"), "distance")


add("match_many", many, " UNION ALL ".join(f"SELECT CAST({k} AS INTEGER) AS qid, CAST(m0 AS VARCHAR) || ',' || CAST(m1 AS VARCHAR) || ',' || CAST(m2 AS VARCHAR) || ',' || CAST(m3 AS VARCHAR) AS mapping, distance FROM ({O.mapping_query(p, 1)})" for k, p in enumerate((SQUARE, PENDANT))))

# --- experiments: each method against the answers of another, on the graph of the whole table --------------------


def agreement(sample: Callable[[G.LabeledGraph], tuple[G.LabeledGraph, Pattern, tuple[int, ...], int]], methods: dict[str, dict[str, object]], truth: str, graph: Callable[[SparkSession, str], G.LabeledGraph]) -> Query:
    """method, missing, surplus, planted: how each run differs from the truth's, and whether it has the planted answer."""

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        g = graph(spark, sf_dir)
        g, p, where, theta = sample(G.LabeledGraph(cut(g.vertices), cut(g.edges)))
        bed = W_.Bed.of(g, distances=any(k.startswith("enumerate_all") for k in methods))
        want, rows = cut(bed.search(truth, p, theta).found), []
        for name, options in methods.items():
            r = bed.search(name.split(":")[0], p, theta, **options)
            r = MatchResult(p, theta, cut(r.found), r.stats)
            d = M.completeness(r, want).first()
            rows.append((name, d.missing, d.surplus, M.recovered({0: r}, {0: where})[0]))
        return spark.createDataFrame(rows, "method string, missing long, surplus long, planted boolean")

    return run


def agreed(methods: dict[str, dict[str, object]]) -> str:
    return "SELECT method, CAST(0 AS BIGINT) AS missing, CAST(0 AS BIGINT) AS surplus, TRUE AS planted FROM (VALUES " + ", ".join(f"('{k}')" for k in methods) + ") t(method)"


def planted(n: int, degree: float | None, theta: int, seed: int = 3) -> Callable[[G.LabeledGraph], tuple]:
    """A sampled query of n vertices, put into the graph but for one edge."""

    def sample(g: G.LabeledGraph) -> tuple:
        p, where = W_.sample_query(g, n, degree, 1, seed)
        return (W_.plant(g, p, where, 1), p, where, theta)

    return sample


def plain(*names: str) -> dict[str, dict[str, object]]:
    return {k: {} for k in names}


SYNTHETIC = lambda s, d: G.copart_graph(s, d, 38, label="brand_size10")
ABLATION = {"tree_dfs": {}, "tree_dfs:no trees": {"use_trees": False}, "tree_dfs:input order": {"order_by": "input"}, "tree_dfs:frequent first": {"order_by": "frequency_desc"}, "tree_dfs:roots": {"share": "roots"}, "levelwise": {}}
for _name, _n, _degree, _theta, _methods in (
    ("w2_pathway_9", 9, None, 2, plain("tree_dfs", "levelwise")),
    ("w2_pathway_12", 12, None, 2, plain("tree_dfs")),
    ("w5_default_20", 20, 4.0, 1, plain("tree_dfs", "levelwise")),
    ("w7_query_40", 40, 2.5, 1, plain("tree_dfs")),
    ("w9_theta_3", 5, 3.2, 3, plain("tree_dfs", "levelwise")),
    ("w11_query_degree_6", 8, 6.0, 1, plain("tree_dfs", "levelwise")),
    ("w14_ablation", 7, 3.0, 1, ABLATION),
):
    add(_name, agreement(planted(_n, _degree, _theta), _methods, "mask", SYNTHETIC), agreed(_methods))
add("w3_all_complete_methods", agreement(planted(6, 3.0, 1), (_m := plain("tree_dfs", "levelwise", "enumerate_all", "mask")), "naive", SYNTHETIC), agreed(_m))


def standing(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Matches that a tenth of the edges completes, searched from these edges on."""
    g = base(spark, sf_dir)
    new = g.edges.where("(src + dst) % 10 = 0")
    return answers(E.match_new_edges(g, indexed(g), SQUARE, 1, new))


add("standing_new_edges", standing, O.graph() + O.mappings(SQUARE, 1) + " SELECT m0, m1, m2, m3, distance FROM dist WHERE " + " OR ".join(f"(p{e} = 1 AND (m{a} + m{b}) % 10 = 0)" for e, (a, b, _) in enumerate(SQUARE.edges)))


def weighted(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Pairs of parts ordered together, weighted by the difference of their keys, whose weights are near those asked for."""
    g = base(spark, sf_dir, "brand")
    g = G.LabeledGraph(g.vertices, cut(g.edges.withColumn("weight", F.abs(F.col("src") - F.col("dst")).cast("double"))))
    p = Pattern.of(BRANDS[:3], [(0, 1), (1, 2)])
    return X.within_weight(g, E.mask_match(g, indexed(g), p, 0), {0: 300.0, 1: 900.0}, 500.0).select("m0", "m1", "m2", "distance")


add("approx_weighted", weighted, O.graph("brand") + O.mappings(Pattern.of(BRANDS[:3], [(0, 1), (1, 2)]), 0) + " SELECT m0, m1, m2, distance FROM dist WHERE ABS(ABS(m0 - m1) - 300) <= 500 AND ABS(ABS(m1 - m2) - 900) <= 500")

# --- operators that users of the graphs need ---------------------------------------------------------------------


def table(f: Callable[[Callable[[str], DataFrame]], DataFrame]) -> Query:
    return lambda spark, sf_dir: f(lambda name: load_table(spark, sf_dir, name))


add("op_semi", table(lambda t: t("part").join(t("lineitem").where("l_quantity >= 49"), F.col("p_partkey") == F.col("l_partkey"), "left_semi").select("p_partkey")), "SELECT p_partkey FROM part WHERE p_partkey IN (SELECT l_partkey FROM lineitem WHERE l_quantity >= 49)")
add("op_anti", table(lambda t: t("customer").join(t("orders").where("o_orderstatus = 'P'"), F.col("c_custkey") == F.col("o_custkey"), "left_anti").select("c_custkey")), "SELECT c_custkey FROM customer WHERE c_custkey NOT IN (SELECT o_custkey FROM orders WHERE o_orderstatus = 'P')")


def as_of(t: Callable[[str], DataFrame]) -> DataFrame:
    """The last earlier event of each user, by a window instead of a range join."""
    w = W.partitionBy("user_id").orderBy("ts", "event_id")
    return t("events").select("event_id", F.coalesce(F.lag("event_id").over(w), F.lit(-1)).alias("earlier"))


add("op_asof", table(as_of), "SELECT event_id, COALESCE(LAG(event_id) OVER (PARTITION BY user_id ORDER BY ts, event_id), -1) AS earlier FROM events")
add("op_rollup", table(lambda t: t("part").rollup("p_brand", "p_type").agg(F.count("*").alias("n"))), "SELECT p_brand, p_type, COUNT(*) AS n FROM part GROUP BY ROLLUP(p_brand, p_type)")
add("op_cube", table(lambda t: t("part").cube("p_brand", "p_type").agg(F.count("*").alias("n"))), "SELECT p_brand, p_type, COUNT(*) AS n FROM part GROUP BY CUBE(p_brand, p_type)")
add("op_grouping_sets", table(lambda t: t("part").groupingSets([[F.col("p_brand")], [F.col("p_type")]], "p_brand", "p_type").agg(F.count("*").alias("n"))), "SELECT p_brand, p_type, COUNT(*) AS n FROM part GROUP BY GROUPING SETS ((p_brand), (p_type))")
add("op_window_rank", table(lambda t: t("part").select("p_partkey", F.row_number().over(W.partitionBy("p_brand").orderBy(F.desc("p_size"), "p_partkey")).alias("turn"), F.ntile(4).over(W.partitionBy("p_brand").orderBy("p_size", "p_partkey")).alias("quarter"))), "SELECT p_partkey, CAST(ROW_NUMBER() OVER (PARTITION BY p_brand ORDER BY p_size DESC, p_partkey) AS INTEGER) AS turn, CAST(NTILE(4) OVER (PARTITION BY p_brand ORDER BY p_size, p_partkey) AS INTEGER) AS quarter FROM part")
add("op_window_range", table(lambda t: t("events").withColumn("at", F.unix_seconds(F.col("ts").cast("timestamp"))).select("event_id", F.count("*").over(W.partitionBy("user_id").orderBy("at").rangeBetween(-3600, 0)).alias("n"))), "SELECT event_id, COUNT(*) OVER (PARTITION BY user_id ORDER BY CAST(FLOOR(epoch(ts)) AS BIGINT) RANGE BETWEEN 3600 PRECEDING AND CURRENT ROW) AS n FROM events")
add("op_pivot", table(lambda t: t("orders").groupBy(F.year("o_orderdate").alias("y")).pivot("o_orderstatus", ["F", "O", "P"]).agg(F.count(F.lit(1))).na.fill(0)), "SELECT CAST(year(o_orderdate) AS INTEGER) AS y, COUNT(*) FILTER (o_orderstatus = 'F') AS F, COUNT(*) FILTER (o_orderstatus = 'O') AS O, COUNT(*) FILTER (o_orderstatus = 'P') AS P FROM orders GROUP BY 1")
add("op_json", table(lambda t: t("events").select("event_id", F.get_json_object("props", "$.k").cast("long").alias("k"))), "SELECT event_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k FROM events")
add("op_intersect", table(lambda t: t("lineitem").select("l_partkey").intersect(t("part").where("p_size < 10").select("p_partkey"))), "SELECT l_partkey FROM lineitem INTERSECT SELECT p_partkey FROM part WHERE p_size < 10")
add("op_except", table(lambda t: t("part").select("p_partkey").exceptAll(t("lineitem").where("l_quantity >= 45").select("l_partkey").distinct())), "SELECT p_partkey FROM part EXCEPT SELECT l_partkey FROM lineitem WHERE l_quantity >= 45")
add("op_topk", table(lambda t: t("lineitem").groupBy("l_partkey").agg(F.count("*").alias("n")).orderBy(F.desc("n"), "l_partkey").limit(20)), "SELECT l_partkey, COUNT(*) AS n FROM lineitem GROUP BY 1 ORDER BY n DESC, l_partkey LIMIT 20")
add("op_bitmask", table(lambda t: t("lineitem").groupBy("l_orderkey").agg(F.bit_or(F.expr("shiftleft(1L, l_linenumber)")).alias("lines"))), "SELECT l_orderkey, BIT_OR(CAST(1 AS BIGINT) << l_linenumber) AS lines FROM lineitem GROUP BY 1")

add("op_full_outer", table(lambda t: t("customer").groupBy(F.col("c_nationkey").alias("k")).agg(F.count("*").alias("c")).join(t("supplier").groupBy(F.col("s_nationkey").alias("k")).agg(F.count("*").alias("s")), "k", "full").select("k", F.coalesce("c", F.lit(0)).alias("c"), F.coalesce("s", F.lit(0)).alias("s"))), "SELECT k, COALESCE(c, 0) AS c, COALESCE(s, 0) AS s FROM (SELECT c_nationkey AS k, COUNT(*) AS c FROM customer GROUP BY 1) a FULL JOIN (SELECT s_nationkey AS k, COUNT(*) AS s FROM supplier GROUP BY 1) b USING (k)")
add("op_running_sum", table(lambda t: t("events").select("event_id", F.count("*").over(W.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(W.unboundedPreceding, W.currentRow)).alias("so_far"))), "SELECT event_id, COUNT(*) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING) AS so_far FROM events")
add("op_distinct_counts", table(lambda t: t("lineitem").groupBy("l_returnflag").agg(F.countDistinct("l_partkey").alias("parts"), F.countDistinct("l_suppkey").alias("suppliers"))), "SELECT l_returnflag, COUNT(DISTINCT l_partkey) AS parts, COUNT(DISTINCT l_suppkey) AS suppliers FROM lineitem GROUP BY 1")
add("op_session", table(lambda t: t("events").withColumn("at", F.col("ts").cast("timestamp")).groupBy("user_id", F.session_window("at", "30 minutes")).agg(F.count("*").alias("n")).groupBy("user_id").agg(F.count("*").alias("sessions"), F.max("n").alias("longest"))), "WITH g AS (SELECT user_id, CASE WHEN ts - LAG(ts) OVER (PARTITION BY user_id ORDER BY ts) < INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS fresh, ts FROM events), n AS (SELECT user_id, SUM(fresh) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM g), c AS (SELECT user_id, k, COUNT(*) AS n FROM n GROUP BY 1, 2) SELECT user_id, COUNT(*) AS sessions, MAX(n) AS longest FROM c GROUP BY 1")
add("op_map", of_graph(lambda g: g.both_ways.join(g.vertices.select(F.col("id").alias("dst"), "label"), "dst").groupBy("src", "label").agg(F.count("*").alias("n")).groupBy("src").agg(F.map_from_entries(F.collect_list(F.struct("label", "n"))).alias("m")).select("src", F.array_join(F.array_sort(F.map_keys(F.map_filter("m", lambda k, v: v > 2))), ",").alias("often"))), O.graph() + ", c AS (SELECT s.src, v.label, COUNT(*) AS n FROM s JOIN v ON v.id = s.dst GROUP BY 1, 2) SELECT src, COALESCE(string_agg(label, ',' ORDER BY label) FILTER (n > 2), '') AS often FROM c GROUP BY 1")


def nearest_two(spark: SparkSession, sf_dir: str) -> DataFrame:
    g = base(spark, sf_dir)
    w = W.partitionBy("src").orderBy("dst")
    return g.both_ways.withColumn("turn", F.row_number().over(w)).where("turn <= 2").select("src", "dst")


add("op_neighbours_topk", nearest_two, O.graph() + " SELECT src, dst FROM s QUALIFY ROW_NUMBER() OVER (PARTITION BY src ORDER BY dst) <= 2")
add("op_array", of_graph(lambda g: g.both_ways.groupBy("src").agg(F.sort_array(F.collect_set("dst")).alias("near")).select("src", F.size("near").cast("long").alias("n"), F.array_join(F.transform(F.slice("near", 1, 3), lambda x: x.cast("string")), ",").alias("first"))), O.graph() + ", a AS (SELECT src, list_sort(list(dst)) AS near FROM s GROUP BY 1) SELECT src, len(near) AS n, array_to_string(near[1:3], ',') AS first FROM a")


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Tree-guided depth-first search of a square with a chord among parts, up to one absent edge."""
    g = base(spark, sf_dir)
    return answers(E.tree_dfs(g, indexed(g), CHORD, 1))


add("flagship", flagship, O.graph() + O.mappings(CHORD, 1) + " SELECT m0, m1, m2, m3, distance FROM dist")
