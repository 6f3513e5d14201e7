"""Exhaustive search for seed trees and growth by definition: test oracles for graphs of a few relations."""

from __future__ import annotations

from digest_engine.constraints import Constraints
from digest_engine.graph import JoinEdge, SchemaGraph, composer
from digest_engine.schema.seeds import SeedTree, covering_sets


def enumerate_trees(graph: SchemaGraph, seeds: frozenset[str], compose: str = "product") -> SeedTree | None:
    """The best tree whose root and sinks are all seeds, over every rooted tree of the graph."""
    combine = composer(compose)
    best: SeedTree | None = None
    seen: set[tuple[str, frozenset[JoinEdge]]] = set()

    def extend(root: str, edges: tuple[JoinEdge, ...], inside: frozenset[str], weight: float) -> None:
        nonlocal best
        if (root, frozenset(edges)) in seen:
            return
        seen.add((root, frozenset(edges)))
        inner = {e.src for e in edges}
        if seeds <= inside and all(r in seeds for r in inside if r not in inner):
            tree = SeedTree(root, seeds, edges, weight)
            if best is None or tree.rank() < best.rank():
                best = tree
        for r in inside:
            for e in graph.out_edges(r):
                if e.dst not in inside:
                    extend(root, (*edges, e), inside | {e.dst}, combine(weight, e.weight))

    for root in seeds:
        extend(root, (), frozenset([root]), 1.0)
    return best


def all_seed_trees(graph: SchemaGraph, holders: list[set[str]], compose: str = "product") -> dict[frozenset[str], SeedTree]:
    out = {}
    for seeds in covering_sets(holders, set(graph.relations), set()):
        tree = enumerate_trees(graph, seeds, compose)
        if tree:
            out[seeds] = tree
    return out


def closure_by_definition(graph: SchemaGraph, tree: SeedTree, constraints: Constraints, compose: str = "product") -> set[str]:
    """All relations that are significant for every seed of a tree, by the best paths alone."""
    paths = {s: graph.best_paths(s, compose) for s in tree.seeds}
    return set(tree.relations) | {r for r in graph.relations if all(r in p and p[r][0] >= constraints.min_path_weight - 1e-12 for p in paths.values())}
