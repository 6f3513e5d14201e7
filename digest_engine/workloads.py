"""The experiment workloads on the given tables. Each runner returns a tidy table, a row for each point and method."""

from __future__ import annotations

import time
from statistics import median

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from digest_engine.constraints import Constraints
from digest_engine.engine import Engine
from digest_engine.graph import clone_graph
from digest_engine.schema.expand import grow
from digest_engine.schema.seeds import find_seed_trees

METHODS = ("per_tree", "progressive", "reduction")
BY_SEEDS = {1: "asia", 2: "asia AND urgent", 3: "asia AND building AND urgent", 4: 'asia AND "nation 7" AND building AND urgent'}
BY_TREES = {1: "building AND urgent", 2: "building AND f", 3: "building AND 17", 4: "000000007 AND f"}
FOUR = Constraints(max_relations=4)
#: Which relations hold the terms of the schema workloads, in order.
SEED_RELATIONS = ("orders", "part", "region", "customer", "supplier", "nation", "lineitem", "events", "region_1", "nation_1")


def _table(engine: Engine, rows: list[tuple], schema: str) -> DataFrame:
    return engine.catalog.spark.createDataFrame(rows, schema)


def _schema_time(graph, seeds: list[str], constraints: Constraints, repeats: int = 3) -> tuple[float, int]:
    times, n = [], 0
    for _ in range(repeats):
        began = time.perf_counter()
        trees = find_seed_trees(graph, [{s} for s in seeds], constraints)
        for t in trees:
            grow(graph, t, constraints)
        times.append(time.perf_counter() - began)
        n = len(trees)
    return median(times), n


def w1_schema_vs_size(engine: Engine, sizes=range(10, 101, 10), n_seeds: int = 4) -> DataFrame:
    """Schema selection while the database grows, with the same seeds."""
    rows = []
    for n in sizes:
        s, trees = _schema_time(clone_graph(engine.catalog.graph, n), list(SEED_RELATIONS[:n_seeds]), Constraints(max_relations=max(6, n_seeds + 2)))
        rows.append((n, n_seeds, s, trees))
    return _table(engine, rows, "n_relations int, n_seeds int, seconds double, trees int")


def w2_schema_vs_seeds(engine: Engine, sizes=(20, 30), seeds=range(1, 11)) -> DataFrame:
    """Schema selection while the seed relations grow, on the graph weighted by how many rows its edges take along."""
    rows, measured = [], engine.catalog.measured()
    for n in sizes:
        graph = clone_graph(measured, n)
        for m in seeds:
            s, trees = _schema_time(graph, [r for r in SEED_RELATIONS if r in graph.relations][:m], Constraints(max_relations=m + 4))
            rows.append((n, m, s, trees))
    return _table(engine, rows, "n_relations int, n_seeds int, seconds double, trees int")


MEASURES = "query string, s int, irs int, rs int, method string, schema_s double, population_s double, total_s double, tls long, joins int"


def _measured(engine: Engine, queries, methods, constraints: Constraints, repeats: int = 1, **how) -> list[tuple]:
    rows = []
    for q in queries:
        for m in methods:
            runs = [engine.timed(q, constraints, m, **how).report for _ in range(repeats)]
            r = sorted(runs, key=lambda r: r.total_s)[len(runs) // 2]
            rows.append((q, r.trees, max(r.seeds_per_tree, default=0), max(r.relations_per_tree, default=0), m, r.schema_s, r.population_s, r.total_s, r.rows, r.joins))
    return rows


def w3_population(engine: Engine, queries=tuple(BY_SEEDS.values()), methods=METHODS, repeats: int = 1) -> DataFrame:
    """The three methods while the seed relations of one tree grow; one seed is an OR query."""
    return _table(engine, _measured(engine.under("sales"), queries, methods, FOUR, repeats), MEASURES)


def w4_answer_size(engine: Engine, queries=tuple(BY_SEEDS.values()), profiles=("sales", "tester", "browser")) -> DataFrame:
    """Rows of the answer by query and by constraint profile."""
    rows = []
    for p in profiles:
        e, c = (engine.under("sales"), FOUR) if p == "sales" else (engine, Constraints.profile(p))
        for q in queries:
            d = e.digest(q, c)
            n = d.count()
            rows.append((q, p, max(d.report.seeds_per_tree, default=0), n))
    return _table(engine, rows, "query string, profile string, irs int, tls long")


def w5_negation(engine: Engine, queries=("urgent NOT promo",), methods=METHODS, negation: str = "closure") -> DataFrame:
    """The three methods on queries with NOT, and the share of seed rows that the NOT term takes out."""
    rows = []
    for q in queries:
        plain = engine.digest(q.split(" NOT ")[0], Constraints(max_relations=1))
        seeds = plain.count()
        for m in methods:
            d = engine.timed(q, Constraints(max_relations=3), m, negation=negation)
            left = d.rids[d.schema.graphs[0].core()[0]].count() if d.schema.graphs else 0
            rows.append((q, m, d.report.population_s, d.report.rows, 1 - left / max(1, seeds)))
    return _table(engine, rows, "query string, method string, seconds double, tls long, tainted_fraction double")


def w6_total_vs_irs(engine: Engine, methods=METHODS) -> DataFrame:
    return w3_population(engine, methods=methods)


def w7_total_vs_trees(engine: Engine, queries=tuple(BY_TREES.values()), methods=METHODS, repeats: int = 1) -> DataFrame:
    """Both phases while the number of trees grows, two seed relations each."""
    return _table(engine, _measured(engine, queries, methods, FOUR, repeats), MEASURES)


def w8_phase_split(measured: DataFrame) -> DataFrame:
    """The share of population in the total time."""
    return measured.select("query", "method", (F.col("population_s") / F.col("total_s")).alias("population_share"))


def w9_disjoint(engine: Engine, pair=("urgent AND promo", "urgent NOT promo"), constraints: Constraints = Constraints(max_relations=3)) -> DataFrame:
    """Rows that a AND b has in common with a NOT b, by relation: none."""
    a, b = (engine.digest(q, constraints) for q in pair)
    out = None
    for r in sorted(set(a.rids) & set(b.rids)):
        part = a.rids[r].select("rid").intersect(b.rids[r].select("rid")).agg(F.count("*").alias("common_rows")).select(F.lit(r).alias("rel"), "common_rows")
        out = part if out is None else out.unionByName(part)
    return out


def _sizes(engine: Engine, query: str, methods, constraints: Constraints, label: str = "", **how) -> list[tuple]:
    return [(label or query, m, r.rel, r.n) for m in methods for r in engine.digest(query, constraints, m, **how).sizes().collect()]


ROWS = "query string, method string, rel string, n long"


def w10_cover(engine: Engine) -> DataFrame:
    """Terms in several attributes of a relation, and several terms in one relation."""
    one = Constraints(max_relations=1)
    return _table(engine, _sizes(engine, "small", METHODS, one) + _sizes(engine, "small AND plate", METHODS, one), ROWS)


def w11_single_term(engine: Engine, queries=("europe", '"red plate"', "000000007"), constraints: Constraints = Constraints(max_relations=3)) -> DataFrame:
    """The predecessor against the other methods on one-term queries."""
    return _table(engine, [x for q in queries for x in _sizes(engine, q, (*METHODS, "single_term"), constraints)], ROWS)


def w12_components(engine: Engine) -> DataFrame:
    """OR over parts of the database that no join connects."""
    return _table(engine, _sizes(engine, "asia OR src3", METHODS, Constraints(max_relations=2)), ROWS)


def w13_profiles(engine: Engine) -> DataFrame:
    """One query under different weights and constraints."""
    rows = _sizes(engine, "asia", ("reduction",), FOUR, "default") + _sizes(engine.under("sales"), "asia", ("reduction",), FOUR, "sales")
    for p in ("tester", "browser"):
        rows += _sizes(engine, "asia", ("reduction",), Constraints.profile(p), p)
    return _table(engine, rows, ROWS)


TRACE = "method string, edge string, sids array<int>, forced boolean"


def w14_shared_joins(engine: Engine, query: str = "building AND f") -> DataFrame:
    """The joins of growth, with sharing and without."""
    rows = []
    for share in (True, False):
        d = engine.digest(query, FOUR, "progressive", share_joins=share)
        rows += [("shared" if share else "unshared", *t) for t in d.report.trace]
    return _table(engine, rows, TRACE)


RING = Constraints(max_relations=5, min_path_weight=0.5)


def w15_forced(engine: Engine) -> DataFrame:
    """A schema whose shared joins wait for each other in a ring."""
    d = engine.under("ring").digest("000000007", RING, "progressive")
    return _table(engine, [("progressive", *t) for t in d.report.trace], TRACE)
