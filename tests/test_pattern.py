import math
import random
from collections import Counter

import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from graphsieve.plans import trees as T
from graphsieve.plans.enumeration import DepthFirstEnumerator, breadth_first_order, compare_sequences
from graphsieve.plans.pattern import INFINITE, Pattern, automorphisms, edge_edit_distance, is_approximate_match, is_exact_match, label_mismatch_count, near_graph_bound

ABCD = ["a", "b", "c", "d"]
PATH = Pattern.of(ABCD, [(0, 1), (1, 2), (2, 3)])
MORE = Pattern.of(ABCD, [(0, 1), (1, 2), (2, 3), (0, 2), (0, 3)])
CHORD = Pattern.of(ABCD, [(0, 1), (1, 2), (2, 3), (0, 3), (0, 2)])


def test_edit_distance_counts_added_edges_one_way():
    assert edge_edit_distance(PATH, MORE) == 2
    assert edge_edit_distance(MORE, PATH) == INFINITE
    assert edge_edit_distance(PATH, PATH) == 0
    star = Pattern.of(["a", "b", "c", "e"], [(0, 1), (0, 2), (0, 3)])
    assert edge_edit_distance(star, MORE) == INFINITE
    assert is_approximate_match(PATH, MORE, 2) and not is_approximate_match(PATH, MORE, 1)
    assert is_exact_match(PATH, PATH) and not is_exact_match(PATH, MORE)


def test_edit_distance_sees_permuted_copies_and_directions():
    turned = Pattern.of(["d", "c", "b", "a"], [(0, 1), (1, 2), (2, 3)])
    assert edge_edit_distance(PATH, turned) == 0
    there = Pattern.of(["a", "b"], [(0, 1)], directed=True)
    back = Pattern.of(["a", "b"], [(1, 0)], directed=True)
    assert edge_edit_distance(there, back) == INFINITE


def test_enumeration_order_of_four_edges():
    order = ["".join(str(r + 1) for r in s) for s in DepthFirstEnumerator(4, 2)]
    assert order == ["12", "123", "1234", "124", "13", "134", "14", "23", "234", "24", "34"]


def test_a_failed_sequence_takes_only_its_extensions_along():
    walk = DepthFirstEnumerator(4, 2)
    walk.advance()
    assert walk.current == (0, 1, 2)
    walk.skip()
    assert walk.current == (0, 1, 3)


@given(st.integers(1, 8), st.integers(0, 4), st.randoms(use_true_random=False))
@settings(max_examples=60, deadline=None)
def test_enumeration_visits_each_sequence_once_and_skips_no_survivor(z, theta, rng):
    everything = list(DepthFirstEnumerator(z, theta))
    assert len(everything) == len(set(everything)) == near_graph_bound(z, min(theta, z)) - (1 if theta >= z else 0) + (1 if theta >= z else 0)
    assert everything == sorted(everything)
    dead = [s for s in everything if s and rng.random() < 0.2]
    gone = lambda s: any(set(d) <= set(s) for d in dead)
    walk, seen = DepthFirstEnumerator(z, theta), []
    while walk.current is not None:
        seen.append(walk.current)
        walk.skip() if gone(walk.current) else walk.advance()
    assert {s for s in everything if not gone(s)} <= set(seen)


def test_sequence_comparison_and_breadth_first_order():
    assert compare_sequences((0, 1), (0, 1, 2)) == -1 and compare_sequences((0, 2), (0, 1, 2)) == 1
    assert [len(s) for s in breadth_first_order(4, 2)] == [2] * 6 + [3] * 4 + [4]


def test_near_graphs_stay_connected_and_bridges_stay():
    assert PATH.bridges == PATH.full and list(PATH.near_graphs(3)) == [PATH.full]
    assert CHORD.effective_theta(5) == 2
    assert all(CHORD.is_connected(m) for m in CHORD.near_graphs(2))
    assert len(list(CHORD.near_graphs(2))) == 1 + 5 + 8  # all eight spanning trees
    assert near_graph_bound(20, 2) == 211 and near_graph_bound(40, 2) == 821 and near_graph_bound(40, 3) == 10701


def test_spanning_trees_are_valid_seeded_and_uniform():
    assert T.tree_count(CHORD) == 8
    assert T.spanning_trees(CHORD, seed=3) == T.spanning_trees(CHORD, seed=3)
    assert len(T.spanning_trees(CHORD)) == 5
    rng = random.Random(11)
    seen = Counter(T.random_spanning_tree(CHORD, rng) for _ in range(8000))
    assert len(seen) == 8 and all(t.bit_count() == 3 and CHORD.is_connected(t) for t in seen)
    assert sum((n - 1000) ** 2 / 1000 for n in seen.values()) < 24.3  # chi-square, 7 degrees of freedom, 0.1 %


def test_walk_back_adds_nothing():
    class Walk:
        def __init__(self, *steps):
            self.steps = list(steps)

        def randrange(self, _):
            return 0

        def choice(self, options):
            want = self.steps.pop(0)
            return next(o for o in options if o[1] == want)

    star = Pattern.of(["x", "y", "z"], [(0, 1), (0, 2)])
    assert T.random_spanning_tree(star, Walk(1, 0, 2)) == 0b11


@pytest.mark.parametrize("theta", [0, 1, 2])
def test_covering_trees_reach_every_near_graph(theta):
    clique = Pattern.of(["a"] * 5, [(i, j) for i in range(5) for j in range(i + 1, 5)])
    trees = T.covering_trees(clique, theta, list(range(10)))
    assert all(any(m & t == t for t in trees) for m in clique.near_graphs(theta))


def test_formulas():
    assert T.containment_probability(10, 20, 2) == pytest.approx(0.99544, abs=1e-5)
    for n in (4, 8, 20, 100):
        assert T.edge_coverage(n, n * (n - 1) // 2) > 1 - math.exp(-2)
    assert label_mismatch_count(4, 3) == 48 and label_mismatch_count(4, 3, ordered=False) == 24
    clique = Pattern.of(["a"] * 6, [(i, j) for i in range(6) for j in range(i + 1, 6)])
    shares = [T.measured_coverage(clique, T.spanning_trees(clique, seed=s)) for s in range(200)]
    assert sum(shares) / 200 > 0.84
    found = [T.measured_containment(Pattern.of(["a"] * 6, [(a, b) for a, b, _ in clique.edges]), 2, T.spanning_trees(clique, seed=s)) for s in range(40)]
    assert sum(found) / 40 > 0.8


def test_patterns_read_and_written():
    p = Pattern.from_text("a:X-b:Y-c:Z, c-a")
    assert p.labels == ("X", "Y", "Z") and {(a, b) for a, b, _ in p.edges} == {(0, 1), (1, 2), (0, 2)}
    assert Pattern.from_json(p.to_json()) == p
    for bad in ([(0, 0)], [(0, 1), (1, 0)], [(0, 9)]):
        with pytest.raises(ValueError):
            Pattern.of(ABCD, bad)


def test_own_two_step_path_does_not_count_and_symmetry_is_found():
    pair = Pattern.of(["a", "b"], [(0, 1)])
    assert pair.profile(0, pair.full) == (1, frozenset({"b"}), frozenset())
    triangle = Pattern.of(["a"] * 3, [(0, 1), (1, 2), (0, 2)])
    assert triangle.profile(0, triangle.full)[2] == {"a"} and len(automorphisms(triangle)) == 6
