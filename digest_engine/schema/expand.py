"""Growth: from each seed tree, relations around it that are significant for all its seeds."""

from __future__ import annotations

import heapq
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession

from digest_engine.constraints import Constraints
from digest_engine.graph import JoinEdge, SchemaGraph, composer
from digest_engine.query.parser import Term
from digest_engine.schema.project import shown_attributes
from digest_engine.schema.seeds import SeedTree


@dataclass
class GrownGraph:
    """A seed tree with what grew around it. positive, negative: the terms; holders: relations of each term."""

    sid: int
    tree: SeedTree
    grown: list[JoinEdge] = field(default_factory=list)
    positive: tuple[Term, ...] = ()
    negative: tuple[Term, ...] = ()
    holders: dict[Term, frozenset[str]] = field(default_factory=dict)

    @property
    def conjunct(self) -> tuple[tuple[Term, ...], tuple[Term, ...]]:
        return self.positive, self.negative

    @property
    def relations(self) -> list[str]:
        return list(dict.fromkeys((*self.tree.relations, *(e.dst for e in self.grown))))

    @property
    def edges(self) -> list[JoinEdge]:
        return [*self.tree.edges, *self.grown]

    def core(self) -> tuple[str, list[JoinEdge]]:
        """The part of the seed tree that joins the positive seeds: a relation to start from, and its edges.

        NOT relations help to connect the tree, but a row need not join them; where they hang off the core they
        are filled outwards.
        """
        wanted = {r for t in self.positive for r in self.holders[t] & self.tree.seeds}
        edges = list(self.tree.edges)
        while True:
            ends: dict[str, int] = {}
            for e in edges:
                ends[e.src] = ends.get(e.src, 0) + 1
                ends[e.dst] = ends.get(e.dst, 0) + 1
            loose = [e for e in edges if any(ends[r] == 1 and r not in wanted for r in (e.src, e.dst))]
            if not loose:
                break
            edges = [e for e in edges if e not in loose]
        inside = {r for e in edges for r in (e.src, e.dst)} or {min(wanted)}
        return (self.tree.root if self.tree.root in inside else min(inside & wanted)), edges

    def outward(self) -> list[JoinEdge]:
        """Edges that fill relations outside the core, each from a side that is filled before: tree edges that hang
        off the core, turned outwards, then grown edges."""
        start, core = self.core()
        inside = {start, *(r for e in core for r in (e.src, e.dst))}
        out, rest = [], [e for e in self.tree.edges if e not in core]
        while rest:
            e = next(e for e in rest if e.src in inside or e.dst in inside)
            rest.remove(e)
            e = e if e.src in inside else e.reversed()
            inside.add(e.dst)
            out.append(e)
        return out + self.grown


def grow(graph: SchemaGraph, tree: SeedTree, constraints: Constraints, scope: str = "graph", compose: str = "product") -> list[JoinEdge]:
    """The edges that grow from a seed tree, best first; the graph stays acyclic.

    An edge weighs, for the least favoured seed, the best path to its source times its own weight. It adds its target
    if that is still significant for all seeds; between relations already there it is added only if its target lies
    outside the seed tree, so that it cannot bring rows that miss a term.
    """
    if scope not in ("graph", "grown"):
        raise ValueError(f"unknown scope {scope!r}")
    combine = composer(compose)
    reach = {s: graph.best_paths(s, compose) for s in tree.seeds}
    in_tree = set(tree.relations)
    hops = _hops(tree)
    inside, edges = list(tree.relations), list(tree.edges)
    near = _undirected(tree, combine) if scope == "grown" else None

    def weight(e: JoinEdge) -> float:
        if near is not None:
            return min(combine(near[s].get(e.src, 0.0), e.weight) for s in tree.seeds)
        return min(combine(p[e.src][0] if e.src in p else 0.0, e.weight) for p in reach.values())

    heap: list[tuple[float, str, JoinEdge]] = []

    def offer(relation: str) -> None:
        for e in graph.out_edges(relation):
            w = weight(e)
            if w >= constraints.min_path_weight and w > 0:
                heapq.heappush(heap, (-w, e.name, e))

    for r in inside:
        offer(r)
    grown: list[JoinEdge] = []
    while heap:
        _, _, e = heapq.heappop(heap)
        if e in edges or e.dst in in_tree or _reaches(edges, e.dst, e.src):
            continue
        if constraints.max_path_joins is not None and hops[e.src] + 1 > constraints.max_path_joins:
            continue
        if e.dst not in inside:
            if constraints.max_relations is not None and len(inside) >= constraints.max_relations:
                continue
            inside.append(e.dst)
            hops[e.dst] = hops[e.src] + 1
            if near is not None:
                for s in tree.seeds:
                    near[s][e.dst] = combine(near[s].get(e.src, 0.0), e.weight)
            offer(e.dst)
        edges.append(e)
        grown.append(e)
    return grown


def _hops(tree: SeedTree) -> dict[str, int]:
    out = {tree.root: 0}
    for e in tree.edges:
        out[e.dst] = out[e.src] + 1
    return out


def _undirected(tree: SeedTree, combine) -> dict[str, dict[str, float]]:
    """For each seed the weight of its path to every relation of the tree, edges taken either way."""
    out = {}
    for s in tree.seeds:
        got = {s: 1.0}
        for _ in tree.edges:
            for e in tree.edges:
                for a, b in ((e.src, e.dst), (e.dst, e.src)):
                    if a in got and b not in got:
                        got[b] = combine(got[a], e.weight)
        out[s] = got
    return out


def _reaches(edges: list[JoinEdge], start: str, goal: str) -> bool:
    seen, todo = {start}, [start]
    while todo:
        r = todo.pop()
        if r == goal:
            return True
        for e in edges:
            if e.src == r and e.dst not in seen:
                seen.add(e.dst)
                todo.append(e.dst)
    return False


@dataclass
class DigestSchema:
    """The schema of an answer: grown graphs by sid, and the attributes shown of each relation."""

    graph: SchemaGraph
    graphs: list[GrownGraph]
    attributes: dict[str, list[str]]
    warnings: list[str] = field(default_factory=list)

    @property
    def relations(self) -> list[str]:
        return list(dict.fromkeys(r for g in self.graphs for r in g.relations))

    def sids_of(self, e: JoinEdge) -> set[int]:
        return {g.sid for g in self.graphs if e in g.edges}

    def edges_df(self, spark: SparkSession) -> DataFrame:
        edges = sorted({e for g in self.graphs for e in g.edges})
        return spark.createDataFrame([(e.src, e.dst, e.weight, sorted(self.sids_of(e))) for e in edges], "src string, dst string, weight double, sids array<int>")

    def attrs_df(self, spark: SparkSession) -> DataFrame:
        weight = {(p.relation, p.attribute): p.weight for p in self.graph.projections}
        return spark.createDataFrame([(r, a, weight[r, a]) for r in self.relations for a in self.attributes[r]], "rel string, attr string, weight double")

    def trees_df(self, spark: SparkSession) -> DataFrame:
        rows = [(g.sid, g.tree.root, "+".join(sorted(g.tree.seeds)), g.tree.weight, len(g.tree.relations), len(g.relations), len(g.tree.seeds)) for g in self.graphs]
        return spark.createDataFrame(rows, "sid int, root string, seeds string, weight double, tree_relations int, relations int, seed_relations int")


def digest_schema(graph: SchemaGraph, graphs: list[GrownGraph], constraints: Constraints, warnings: list[str]) -> DigestSchema:
    relations = list(dict.fromkeys(r for g in graphs for r in g.relations))
    return DigestSchema(graph, graphs, {r: shown_attributes(graph, r, constraints) for r in relations}, warnings)
