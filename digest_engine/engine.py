"""Queries to digests: choose the schema from the index and the graph, then fill it by one of the methods."""

from __future__ import annotations

import time

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from digest_engine.catalog import TABLES, Catalog
from digest_engine.constraints import Constraints
from digest_engine.index import Index, TermHit
from digest_engine.populate.common import Context, Digest
from digest_engine.populate.per_tree import populate_per_tree
from digest_engine.populate.progressive import populate_progressive
from digest_engine.populate.reduction import populate_by_reduction
from digest_engine.populate.single_term import populate_single_term
from digest_engine.query.normal_form import Conjunct, conjuncts
from digest_engine.query.parser import Term
from digest_engine.report import Report
from digest_engine.schema.expand import DigestSchema, GrownGraph, digest_schema, grow
from digest_engine.schema.seeds import find_seed_trees

METHODS = {"per_tree": populate_per_tree, "progressive": populate_progressive, "reduction": populate_by_reduction, "single_term": populate_single_term}


class Engine:
    def __init__(self, catalog: Catalog, index: Index):
        self.catalog, self.index = catalog, index

    @classmethod
    def on(cls, catalog: Catalog, **how) -> Engine:
        return cls(catalog, Index.build(catalog, **how))

    def under(self, profile) -> Engine:
        """The same tables and index under another weight profile (a name or a graph)."""
        catalog = self.catalog.under(profile)
        return Engine(catalog, Index(catalog, self.index.postings, self.index.stats, self.index.sizes, self.index.buckets, self.index.how))

    def locate(self, terms: list[Term]) -> dict[tuple[Term, str], TermHit]:
        return {(h.term, h.relation): h for h in self.index.locate(terms)}

    def trees_of(self, c: Conjunct, hits, constraints: Constraints, priority: str = "path", compose: str = "product", strict_not: bool = False):
        """Seed trees of one conjunct, the terms' holders, and warnings."""
        holders = {t: frozenset(r for (term, r) in hits if term == t) for t in (*c.positive, *c.negative)}
        missing = [t for t in c.positive if not holders[t]]
        if missing:
            return [], holders, [f"term_not_found: {t}" for t in missing]
        find = lambda terms: find_seed_trees(self.catalog.graph, [set(holders[t]) for t in terms], constraints, priority, compose)
        present = [t for t in c.negative if holders[t]]
        trees = find([*c.positive, *present])
        warnings = []
        if not trees and present:
            warnings = [f"not_term_unreachable: {t}" for t in present]
            trees = [] if strict_not else find(list(c.positive))
        return trees, holders, warnings

    def select_schema(self, query: str, constraints: Constraints = Constraints(), scope: str = "graph", **how) -> tuple[DigestSchema, dict]:
        """The digest schema of a query and where its terms are. One Spark job, on the index; the rest is the driver's."""
        cs = conjuncts(query)
        hits = self.locate(sorted({t for c in cs for t in (*c.positive, *c.negative)})) if cs else {}
        graphs, warnings = [], []
        for c in cs:
            trees, holders, said = self.trees_of(c, hits, constraints, **how)
            warnings += said
            for tree in trees:
                graphs.append(GrownGraph(len(graphs), tree, grow(self.catalog.graph, tree, constraints, scope, how.get("compose", "product")), c.positive, c.negative, holders))
        return digest_schema(self.catalog.graph, graphs, constraints, warnings), hits

    def digest(self, query: str, constraints: Constraints = Constraints(), method: str = "reduction", and_mode: str = "joint", negation: str = "closure", scope: str = "graph", schema_options: dict | None = None, store: bool = False, **options) -> Digest:
        """The answer as lazily planned tables; options go to the method."""
        if and_mode not in ("joint", "reach") or negation not in ("closure", "seed"):
            raise ValueError("and_mode is 'joint' or 'reach', negation 'closure' or 'seed'")
        began = time.perf_counter()
        schema, hits = self.select_schema(query, constraints, scope, **(schema_options or {}))
        report = Report(query, method, time.perf_counter() - began, trees=len(schema.graphs), relations_per_tree=[len(g.relations) for g in schema.graphs], seeds_per_tree=[len(g.tree.seeds) for g in schema.graphs], database_relations=len(self.catalog.graph), warnings=list(schema.warnings))
        ctx = Context(self.catalog, self.index, schema, hits, constraints, report, and_mode, negation, store)
        return METHODS[method](ctx, **options)

    def timed(self, query: str, constraints: Constraints = Constraints(), method: str = "reduction", **how) -> Digest:
        """The digest, filled into a sink that drops the rows, with times and sizes in its report."""
        began = time.perf_counter()
        d = self.digest(query, constraints, method, store=True, **how)
        for df in d.tables.values():
            df.write.format("noop").mode("overwrite").save()
        d.report.population_s = time.perf_counter() - began - d.report.schema_s
        d.count()
        return d

    def flat(self, query: str) -> DataFrame:
        """Plain keyword search: rel, rid of single rows that satisfy a conjunct by themselves; no joins, no growth."""
        out = None
        for c in conjuncts(query):
            hits = self.locate([*c.positive, *c.negative])
            for r in sorted(self.catalog.tables):
                if all((t, r) in hits for t in c.positive):
                    rows = self.index.seed_rows(r, list(c.positive), hits).select("rid")
                    for t in c.negative:
                        if (t, r) in hits:
                            rows = rows.join(self.index.seed_rows(r, [t], hits).select("rid"), "rid", "left_anti")
                    rows = rows.select(F.lit(r).alias("rel"), "rid")
                    out = rows if out is None else out.unionByName(rows)
        return out.distinct() if out is not None else self.catalog.spark.createDataFrame([], "rel string, rid string")


_BUILT: dict[tuple[str, str, tuple], Engine] = {}


def engine_for(spark: SparkSession, sf_dir: str, profile: str = "default", names: tuple[str, ...] = TABLES) -> Engine:
    """An engine over the tables of a folder; its index is built once for a Spark application."""
    key = (spark.sparkContext.applicationId, sf_dir, names)
    if key not in _BUILT:
        _BUILT[key] = Engine.on(Catalog.from_dir(spark, sf_dir, names))
    engine = _BUILT[key]
    return engine if profile == "default" else engine.under(profile)
