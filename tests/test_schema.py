import random

import pytest

from digest_engine.constraints import Constraints
from digest_engine.graph import KEYS, JoinEdge, Relation, SchemaGraph, clone_graph, graph_of
from digest_engine.schema.exhaustive import all_seed_trees, closure_by_definition
from digest_engine.schema.expand import grow
from digest_engine.schema.seeds import find_seed_trees, one_node_tree

GRAPH = graph_of({r: k for r, k in KEYS.items()})


def graph(*edges):
    names = sorted({r for a, b, _ in edges for r in (a, b)})
    return SchemaGraph({n: Relation(n, ("k",)) for n in names}, [JoinEdge(a, b, ("k",), ("k",), w) for a, b, w in edges])


def test_four_trees_of_two_terms():
    trees = find_seed_trees(GRAPH, [{"customer", "supplier"}, {"orders", "lineitem", "pages"}])
    assert [(t.root, sorted(t.seeds), round(t.weight, 3)) for t in trees] == [
        ("orders", ["customer", "orders"], 0.9),
        ("lineitem", ["customer", "lineitem"], 0.855),
        ("lineitem", ["lineitem", "supplier"], 0.85),
        ("orders", ["orders", "supplier"], 0.68),
    ]
    assert find_seed_trees(GRAPH, [{"customer", "supplier"}, {"orders", "lineitem"}], Constraints(max_trees=2)) == trees[:2]


def test_a_relation_with_all_terms_is_a_tree_by_itself():
    assert one_node_tree("part") in find_seed_trees(GRAPH, [{"part"}, {"part"}])


def test_seeds_reach_other_seeds():
    # marks are kept per tree; with shared marks no tree could enter another seed relation
    assert len(find_seed_trees(graph(("a", "b", 0.5)), [{"a"}, {"b"}])) == 1


def test_useless_sinks_are_dropped_to_the_end():
    g = graph(("a", "x", 0.9), ("x", "y", 0.9), ("a", "b", 0.5))
    (tree,) = find_seed_trees(g, [{"a"}, {"b"}], priority="tree")
    assert tree.relations == ("a", "b")


def test_unconnected_terms_have_no_tree():
    assert find_seed_trees(GRAPH, [{"region"}, {"documents"}]) == []


@pytest.mark.parametrize("seed", range(12))
def test_against_exhaustive_search(seed):
    rng = random.Random(seed)
    names = "abcdef"[: rng.randint(3, 6)]
    edges = [(x, y, rng.choice([0.3, 0.5, 0.7, 0.9])) for x in names for y in names if x != y and rng.random() < 0.45]
    if not edges:
        return
    g = graph(*edges)
    holders = [set(rng.sample(sorted(g.relations), min(2, len(g)))) for _ in range(2)]
    found = {t.seeds: t for t in find_seed_trees(g, holders)}
    best = all_seed_trees(g, holders)
    assert set(found) == set(best)
    for s in best:
        if len(s) <= 2:
            assert found[s].weight == pytest.approx(best[s].weight)
        else:
            assert found[s].weight <= best[s].weight + 1e-12


@pytest.mark.parametrize("least", [0.0, 0.3, 0.5, 0.7, 0.9])
def test_growth_finds_all_significant_relations(least):
    for seeds in ([{"customer"}, {"lineitem"}], [{"region"}], [{"orders"}, {"part"}]):
        for tree in find_seed_trees(GRAPH, seeds):
            c = Constraints(min_path_weight=least)
            edges = grow(GRAPH, tree, c)
            assert set(tree.relations) | {e.dst for e in edges} == closure_by_definition(GRAPH, tree, c)


def test_growth_stays_acyclic_and_off_the_seed_tree():
    (tree,) = find_seed_trees(GRAPH, [{"orders"}, {"part"}], Constraints(max_trees=1))
    edges = [*tree.edges, *grow(GRAPH, tree, Constraints())]
    assert all(e.dst not in tree.relations for e in edges[len(tree.edges) :])
    order, rest = list(tree.relations[:1]), list(edges)
    while rest:
        ready = [e for e in rest if not any(f.dst == e.src for f in rest)]
        assert ready
        rest = [e for e in rest if e not in ready]
    assert order


def test_constraints_on_paths():
    assert find_seed_trees(GRAPH, [{"orders"}, {"region"}], Constraints(max_path_joins=2)) == []
    assert find_seed_trees(GRAPH, [{"orders"}, {"region"}], Constraints(max_relations=3)) == []


def test_clones():
    for n in (10, 40, 100):
        assert len(clone_graph(GRAPH, n)) == n


def test_weights_are_checked():
    with pytest.raises(ValueError):
        graph(("a", "b", 0.0))
    with pytest.raises(ValueError):
        find_seed_trees(GRAPH, [{"orders"}], compose="mean")
