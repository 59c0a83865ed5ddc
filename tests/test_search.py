import pytest
from brute import mappings as brute
from graph_support import DATA, SMALL, rows
from pyspark.sql import functions as F

from graphsieve.lineage import cut
from graphsieve.operators import baselines as B
from graphsieve.operators import engine as E
from graphsieve.operators import measures as M
from graphsieve.operators import relax as X
from graphsieve.operators import results as R
from graphsieve.operators.candidates import candidates_of_many, vertex_candidates
from graphsieve.operators.index import NeighbourhoodIndex, build_index, two_hop_labels, two_hop_labels_by_paths
from graphsieve.operators.matching import TreeMatcher, closed_plan, edge_sizes, extend_matches, mapping_columns
from graphsieve.plans.pattern import Pattern
from graphsieve.sources.graphs import LabeledGraph, copart_graph, graph_stats
from graphsieve.workloads import Bed, plant, sample_query

TYPES = ["ECONOMY", "LARGE", "MEDIUM", "PROMO"]
CHORD = Pattern.of(TYPES, [(0, 1), (1, 2), (2, 3), (0, 3), (0, 2)])
TWINS = Pattern.of(["ECONOMY", "ECONOMY", "LARGE"], [(0, 1), (1, 2), (0, 2)])


def graph_of(spark, labels, edges, directed=False):
    v = spark.createDataFrame(list(labels.items()), "id long, label string")
    e = spark.createDataFrame([(a, b, None) for a, b in edges], "src long, dst long, elabel string")
    return LabeledGraph.of(v, e, directed)


def plain(g):
    labels = {r.id: r.label for r in g.vertices.collect()}
    edges = {(r.src, r.dst): r.elabel for r in g.edges.collect()}
    return labels, edges if g.directed else edges | {(b, a): x for (a, b), x in edges.items()}


def answers(r):
    return {tuple(x[:-1]): x[-1] for x in r.mappings.select(*mapping_columns(r.pattern), "distance").collect()}


@pytest.fixture(scope="module")
def small(spark):
    g = copart_graph(spark, SMALL, 38, 200, "type")
    return Bed.of(g)


@pytest.mark.parametrize("p,theta", [(CHORD, 0), (CHORD, 1), (CHORD, 2), (TWINS, 1)])
def test_all_complete_methods_find_what_backtracking_finds(small, p, theta):
    want = brute(p, theta, *plain(small.graph))
    assert want or theta == 0
    for method in ("mask", "tree_dfs", "levelwise", "enumerate_all", "naive"):
        assert answers(small.search(method, p, theta)) == want, method
    some = answers(small.search("heuristic", p, theta))
    assert some.items() <= want.items()


def test_exact_plans_join_the_edges_of_a_hub_with_the_other_way_around_it(spark):
    """A cycle through a hub: reached from both sides, it would lead from each of its 900 vertices to all 300 of the other side."""
    labels = {0: "n"} | {k: "c" for k in range(1, 301)} | {k: "s" for k in range(301, 601)} | {k: "o" for k in range(601, 901)}
    links = [*((k, 0) for k in range(1, 601)), *((k, k - 600) for k in range(601, 901)), *((o, 301 + (o * 7 + j * 31) % 300) for o in range(601, 901) for j in range(3))]
    g = graph_of(spark, labels, links, directed=True)
    p = Pattern.of(["c", "n", "s", "o"], [(0, 1), (2, 1), (3, 0), (3, 2)], directed=True)
    have = E.prepare(g, None, p, 0, cands=cut(B.label_candidates(g, p)))
    sizes = edge_sizes(have.red, p)
    assert [n for n, _, _ in sizes] == [300, 300, 300, 900]
    _, steps = closed_plan(p, sizes)
    bound, most = set(p.edges[closed_plan(p, sizes)[0]][:2]), 0
    for w, edges, together in steps:
        lead = edges[0]
        most = max(most, 0 if together else sizes[lead][0] / sizes[lead][2 if p.edges[lead][0] == w else 1])
        bound.add(w)
    assert bound == {0, 1, 2, 3} and most <= 3.5
    assert answers(E.mask_match(g, None, p, 0, cands=have.cands)) == brute(p, 0, *plain(g))


@pytest.mark.parametrize("edges", [[(0, 1), (1, 2), (2, 3), (0, 3)], [(0, 1), (1, 2), (2, 3), (0, 3), (0, 2)], [(0, 1), (0, 2), (0, 3), (1, 2), (1, 3), (2, 3)], [(0, 1), (1, 2), (1, 3)]])
def test_exact_plans_of_any_order_find_what_backtracking_finds(small, monkeypatch, edges):
    """Whatever sizes are assumed, and so whichever plan is taken, the answers stay."""
    p, seen = Pattern.of(["ECONOMY", "LARGE", "ECONOMY", "PROMO"], edges), set()
    want = brute(p, 0, *plain(small.graph))
    for k, one in enumerate([(10, 5, 5), (1000, 10, 1), (1000, 1, 10), (50, 50, 2)]):
        sizes = [one if e % 2 else (100, 3 + k, 40) for e in range(p.z)]
        monkeypatch.setattr(E, "edge_sizes", lambda *_, sizes=sizes: sizes)
        seen.add(str(closed_plan(p, sizes)))
        assert answers(small.search("mask", p, 0)) == want
    assert len(seen) > 1


def test_answers_of_several_trees_are_not_sorted_out_afterwards(small):
    """Each mapping comes once, from the first of its trees, without a comparison of all answers."""
    found = small.search("mask", CHORD, 2)
    assert len(found.stats["trees"]) > 1
    assert "Aggregate" not in found.found._jdf.queryExecution().optimizedPlan().toString()
    got = rows(found.mappings, *mapping_columns(CHORD))
    assert got and len(got) == len(set(got))


def test_literal_candidates_lose_answers_and_relaxed_ones_do_not(spark):
    """A triangle with one edge absent: its ends have degree 1 in the graph, 2 in the query."""
    g = graph_of(spark, {1: "a", 2: "b", 3: "c"}, [(1, 2), (2, 3)])
    p = Pattern.of(["a", "b", "c"], [(0, 1), (1, 2), (0, 2)])
    ix = build_index(g)
    assert answers(E.mask_match(g, ix, p, 1)) == {(1, 2, 3): 1}
    assert answers(E.mask_match(g, ix, p, 1, mode="literal")) == {}


def test_two_occurrences_at_distances_zero_and_one(spark):
    g = graph_of(spark, {1: "a", 2: "b", 3: "c", 11: "a", 12: "b", 13: "c"}, [(1, 2), (2, 3), (1, 3), (11, 12), (12, 13)])
    p = Pattern.of(["a", "b", "c"], [(0, 1), (1, 2), (0, 2)])
    ix = build_index(g)
    assert rows(E.tree_dfs(g, ix, p, 1).occurrences) == [("1-2,1-3,2-3", 0), ("11-12,12-13", 1)]
    assert rows(E.exact_match(g, ix, p).occurrences) == [("1-2,1-3,2-3", 0)]


def test_prime_images_of_two_trees_intersect(spark):
    """Vertex 3 of the query: one tree fits around 5 and 10, the other around 8 and 10."""
    labels = {5: "3", 8: "3", 10: "3", 51: "1", 52: "2", 81: "1", 82: "2", 101: "1", 102: "2"}
    g = graph_of(spark, labels, [(5, 51), (51, 52), (8, 82), (82, 81), (10, 101), (101, 102), (10, 102)])
    p = Pattern.of(["3", "1", "2"], [(0, 1), (1, 2), (0, 2)])
    have = E.prepare(g, build_index(g, "exact"), p, 1, "label")
    m = TreeMatcher(have.red, have.cands, p, 0, have.rank)
    one, two = m.match(0b011), m.match(0b110)
    assert rows(one) == [(5,), (10,)] and rows(two) == [(8,), (10,)] and rows(one.intersect(two)) == [(10,)]


def test_extension_keeps_matches_with_the_new_edge(small):
    have = E.prepare(small.graph, small.index, CHORD, 2)
    from graphsieve.operators.matching import join_chain

    head = join_chain(have.red, CHORD, 0b00111, have.rank)
    more = extend_matches(head, have.red, CHORD, [4])
    both = join_chain(have.red, CHORD, 0b10111, have.rank)
    assert rows(more) == rows(both.select(*more.columns))


def test_equal_labels_need_two_vertices_and_symmetry_is_one_occurrence(spark):
    p = Pattern.of(["a"] * 3, [(0, 1), (1, 2), (0, 2)])
    lone = graph_of(spark, {1: "a", 2: "b"}, [(1, 2)])
    assert answers(E.mask_match(lone, build_index(lone), p, 0)) == {}
    g = graph_of(spark, {1: "a", 2: "a", 3: "a"}, [(1, 2), (2, 3), (1, 3)])
    r = E.mask_match(g, build_index(g), p, 0)
    assert len(answers(r)) == 6 and r.occurrences.count() == 1


def test_trees_are_the_same_at_any_theta_and_answers_grow(small):
    path = Pattern.of(TYPES, [(0, 1), (1, 2), (2, 3)])
    assert answers(small.search("mask", path, 0)) == answers(small.search("mask", path, 3))
    before = {}
    for theta in range(3):
        now = answers(small.search("mask", CHORD, theta))
        assert before.items() <= now.items() and all(d <= theta for d in now.values())
        before = now


def test_disconnected_matches_extra_edges_and_weights(spark, small):
    p = Pattern.of(TYPES[:3], [(0, 1), (1, 2)])
    g = LabeledGraph(small.graph.vertices.where("id < 40"), small.graph.edges.where("dst < 40 and src < 40"))
    r = X.match_disconnected(g, p, 1)
    assert answers(r) == brute(p, 1, *plain(g), connected=False)
    with pytest.raises(ValueError, match="combinations"):
        X.match_disconnected(g, p, 1, most_rows=1)
    labels, edges = plain(small.graph)
    square = Pattern.of(TYPES, [(0, 1), (1, 2), (2, 3), (0, 3)])
    extra = X.extra_edges(small.graph, small.search("mask", square, 1))
    for x in extra.collect():
        assert x.extra == ((x.m0, x.m2) in edges) + ((x.m1, x.m3) in edges)
    weighted = LabeledGraph(g.vertices, g.edges.withColumn("weight", F.when(F.col("src") % 2 == 0, 1.0).otherwise(5.0)))
    r = E.mask_match(weighted, build_index(weighted), p, 0)
    kept = X.within_weight(weighted, r, {0: 1.0, 1: 1.0}, 0.5)
    assert all(min(x.m0, x.m1) % 2 == 0 and min(x.m1, x.m2) % 2 == 0 for x in kept.collect())


def test_directed_graphs_and_edge_labels(spark):
    v = spark.createDataFrame([(1, "a"), (2, "b"), (3, "a")], "id long, label string")
    e = spark.createDataFrame([(1, 2, "x"), (2, 3, "y"), (3, 2, "x")], "src long, dst long, elabel string")
    g = LabeledGraph.of(v, e, directed=True)
    for p in (Pattern.of(["a", "b"], [(0, 1)], ["x"], directed=True), Pattern.of(["b", "a"], [(0, 1)], ["y"], directed=True)):
        assert answers(E.tree_dfs(g, build_index(g), p, 0)) == brute(p, 0, *plain(g))
    p = Pattern.of(["a", "b"], [(0, 1)], ["x"], directed=True)
    assert answers(E.mask_match(g, build_index(g, edge_labels=True), p, 0, mode="literal")) == brute(p, 0, *plain(g))


def test_index_parts_agree_and_filters_have_no_false_negatives(spark, tmp_path):
    g = copart_graph(spark, DATA, label="brand_size10")
    g = LabeledGraph(cut(g.vertices), cut(g.edges))
    a, b = two_hop_labels(g), two_hop_labels_by_paths(g)
    assert a.exceptAll(b).isEmpty() and b.exceptAll(a).isEmpty()
    rates = {}
    for classes in (False, True):
        ix = build_index(g, classes=classes)
        t = M.bloom_tests(g, NeighbourhoodIndex(cut(ix.rows), ix.layout)).agg(F.sum("false_negatives"), F.sum("false_positives"), F.sum(F.col("tests") - F.col("members"))).first()
        assert t[0] == 0
        rates[classes] = t[1] / t[2]
    assert rates[True] < 0.01 < rates[False] < 0.05  # one length for all vertices misses the 1 % it is meant for
    ix = build_index(g)
    ix.save(f"file://{tmp_path}/ix")
    back = NeighbourhoodIndex.load(spark, f"file://{tmp_path}/ix")
    assert back.layout == ix.layout and back.rows.select(*ix.rows.columns).exceptAll(ix.rows).isEmpty()
    assert M.index_size(spark, f"file://{tmp_path}/ix") > 0 and ix.logical_bits() > 0


def test_candidates_by_every_kind_of_index(small):
    exact = build_index(small.graph, "exact")
    for mode in ("label", "literal", "relaxed"):
        want = set(rows(vertex_candidates(exact, CHORD, 1, mode)))
        assert set(rows(vertex_candidates(build_index(small.graph, "bitmap"), CHORD, 1, mode))) == want
        for ix in (build_index(small.graph), build_index(small.graph, classes=True)):
            assert want <= set(rows(vertex_candidates(ix, CHORD, 1, mode)))
    both = candidates_of_many(exact, {0: CHORD, 7: TWINS}, 1)
    assert set(rows(both.where("qid = 7"), "qv", "id")) == set(rows(vertex_candidates(exact, TWINS, 1)))


def test_search_statistics_and_ablations(small):
    r = small.search("tree_dfs", CHORD, 2)
    s = r.stats
    assert s["evaluated"] == s["from_trees"] + s["from_vertices"] + s["from_prefix"] and s["evaluated"] + s["disconnected"] <= 16
    assert len(s["trees"]) == CHORD.n + 1 and "order" in r.explain()
    base = answers(r)
    for options in ({"use_trees": False}, {"order_by": "input"}, {"order_by": "frequency_desc"}, {"order_by": "candidates"}, {"tree_how": "enumerate"}, {"prime_policy": "rarest"}, {"seed": 5}):
        assert answers(small.search("tree_dfs", CHORD, 2, **options)) == base, options
    assert small.search("tree_dfs", CHORD, 2, exists_only=True).exists() == bool(base)


def test_ways_to_share_and_limits(small):
    base = answers(small.search("mask", CHORD, 2))
    for share in ("roots", "extend"):
        assert answers(small.search("tree_dfs", CHORD, 1, share=share)) == answers(small.search("mask", CHORD, 1)), share
    for method in ("mask", "tree_dfs"):
        some = answers(small.search(method, CHORD, 2, limit=7))
        assert len(some) == min(7, len(base)) and some.items() <= base.items()
        assert answers(small.search(method, CHORD, 2, limit=0)) == {}
    many = E.match_many(small.graph, small.index, {3: CHORD, 5: TWINS}, 1)
    assert {k: answers(r) for k, r in many.items()} == {3: answers(small.search("mask", CHORD, 1)), 5: answers(small.search("mask", TWINS, 1))}
    assert R.mappings_of_many(many).count() == sum(len(answers(r)) for r in many.values())


def test_patterns_of_more_than_63_edges(spark):
    """A clique of twelve vertices, once whole and once without an edge."""
    n, pairs = 12, [(a, b) for a in range(12) for b in range(a + 1, 12)]
    p = Pattern.of([f"l{k}" for k in range(n)], pairs)
    g = graph_of(spark, {k + 100 * c: f"l{k}" for c in (0, 1) for k in range(n)}, [*pairs, *((a + 100, b + 100) for a, b in pairs if (a, b) != (10, 11))])
    ix = build_index(g)
    want = {tuple(range(n)): 0, tuple(range(100, 112)): 1}
    for r in (E.mask_match(g, ix, p, 1), E.tree_dfs(g, ix, p, 1, most_at_once=2)):
        assert p.z == 66 and answers(r) == want
        assert [x.distance for x in r.occurrences.orderBy("distance").collect()] == [0, 1]
        assert [(x.a, x.b, x.src) for x in R.missing_edges(r).collect()] == [(10, 11, 110)]
    assert answers(B.heuristic(g, build_index(g, "none"), p, 1)).items() <= want.items()


def test_parallel_edges_keep_their_labels(spark):
    v = spark.createDataFrame([(1, "a"), (2, "b")], "id long, label string")
    e = spark.createDataFrame([(1, 2, "x"), (2, 1, "y"), (1, 2, "x")], "src long, dst long, elabel string")
    g = LabeledGraph.of(v, e)
    assert rows(g.edges, "src", "dst", "elabel") == [(1, 2, "x"), (1, 2, "y")]
    for x, n in (("x", 1), ("y", 1), ("z", 0)):
        assert len(answers(E.mask_match(g, build_index(g), Pattern.of(["a", "b"], [(0, 1)], [x]), 0))) == n


def test_edge_labels_filter_candidates_at_every_theta(spark):
    v = spark.createDataFrame([(k, "abc"[k % 3]) for k in range(6)], "id long, label string")
    e = spark.createDataFrame([(0, 1, "x"), (1, 2, "x"), (0, 2, "y"), (3, 4, "y"), (4, 5, "x"), (3, 5, "y")], "src long, dst long, elabel string")
    g = LabeledGraph.of(v, e)
    p = Pattern.of(["a", "b", "c"], [(0, 1), (1, 2), (0, 2)], ["x", "x", "y"])
    ix = build_index(g, "exact", edge_labels=True)
    assert answers(E.mask_match(g, ix, p, 1)) == brute(p, 1, *plain(g)) == {(0, 1, 2): 0, (3, 4, 5): 1}
    assert (1, 4) not in rows(vertex_candidates(ix, p, 0)) and (1, 4) in rows(vertex_candidates(ix, p, 1))


def test_loaded_index_reads_only_the_folders_of_its_labels(spark, small, tmp_path):
    small.index.save(f"file://{tmp_path}/ix")
    back = NeighbourhoodIndex.load(spark, f"file://{tmp_path}/ix")
    plan = back.of_labels({"ECONOMY"})._jdf.queryExecution().executedPlan().toString()
    assert "PartitionFilters: [label_bucket" in plan.replace("isnotnull(label_bucket#", "label_bucket#") or "label_bucket" in plan.split("PartitionFilters: [")[1].split("]")[0]
    assert answers(E.mask_match(small.graph, back, CHORD, 1)) == answers(small.search("mask", CHORD, 1))


def test_search_anchored_at_new_edges(small):
    new = small.graph.edges.where("(src * 3 + dst) % 7 = 0")
    fresh = {(r.src, r.dst) for r in new.collect()}
    for p, theta in ((CHORD, 0), (CHORD, 2), (TWINS, 1)):
        _, edges = plain(small.graph)
        uses = lambda m: any((m[a], m[b]) in edges and (min(m[a], m[b]), max(m[a], m[b])) in fresh for a, b, _ in p.edges)  # noqa: E731, B023
        want = {m: d for m, d in answers(small.search("mask", p, theta)).items() if uses(m)}
        assert answers(E.match_new_edges(small.graph, small.index, p, theta, new)) == want and want


def test_planted_queries_are_recovered(spark, small):
    p, where = sample_query(small.graph, 6, None, 1, seed=4)
    assert brute(p, 1, *plain(small.graph))[where] == 1
    found = {m: small.search(m, p, 1) for m in ("mask", "tree_dfs", "levelwise")}
    assert M.recovered(dict(enumerate(found.values())), dict.fromkeys(range(3), where)) == {0: True, 1: True, 2: True}
    q, at = sample_query(small.graph, 5, 2.4, 0, seed=9)
    bed = Bed.of(plant(small.graph, q, at))
    assert M.recovered({0: bed.search("mask", q, 0)}, {0: at}) == {0: True}


def test_around_the_matches(small):
    r = small.search("mask", CHORD, 1)
    want = answers(r)
    assert {x.distance: x.matches for x in R.distance_histogram(r).collect()} == {d: sum(v == d for v in want.values()) for d in set(want.values())}
    assert R.missing_edges(r).count() == sum(want.values())
    assert [x.distance for x in R.top_matches(r, 3).collect()] == sorted(want.values())[:3]
    assert sum(x.matches for x in R.coverage(r).collect()) == 4 * len(want)
    t = M.recall(small.search("heuristic", CHORD, 1), r).first()
    assert t.truth == len(want) and t.hit == t.found
    assert M.completeness(r, small.search("naive", CHORD, 1).found).first().asDict() == {"missing": 0, "surplus": 0}
    stats = graph_stats(small.graph).first()
    assert (stats.vertices, stats.edges, stats.mean_degree_thousandths) == (196, 801, 8173)
    assert set(small.graph.validate().values()) == {0}


def test_empty_graph_and_hopeless_pattern(spark, small):
    empty = graph_of(spark, {1: "a"}, [])
    empty = LabeledGraph(empty.vertices.where("id < 0"), empty.edges)
    none = Pattern.of(["no such label", "ECONOMY"], [(0, 1)])
    for method in ("mask", "tree_dfs", "levelwise", "naive", "enumerate_all"):
        assert answers(small.search(method, none, 1)) == {}
    assert answers(E.mask_match(empty, build_index(empty), CHORD, 1)) == {}


def test_plans_push_filters_and_avoid_nested_loops_and_python(spark, small):
    g = copart_graph(spark, SMALL, 38, 200, "type")
    text = build_index(g).rows._jdf.queryExecution().executedPlan().toString()
    assert "PushedFilters: [IsNotNull(l_quantity)" in text or "GreaterThanOrEqual(l_quantity" in text
    costs = M.plan_costs(small.search("mask", CHORD, 1).found)
    assert costs["CartesianProduct"] == costs["BroadcastNestedLoopJoin"] == costs["BatchEvalPython"] == costs["ArrowEvalPython"] == 0
