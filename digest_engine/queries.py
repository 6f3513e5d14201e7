"""Named queries over the given tables: the methods, their variants, baselines, measures and workloads."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from digest_engine import index as index_module
from digest_engine import workloads
from digest_engine.catalog import TABLES, Catalog
from digest_engine.constraints import Constraints
from digest_engine.engine import engine_for
from digest_engine.estimate import seed_size
from digest_engine.functions import udtf
from digest_engine.functions.text import tokens
from digest_engine.graph import LINKS
from digest_engine.operators.relational import asof_join, range_join, salted_join, top_per_group
from digest_engine.query.parser import Term
from digest_engine.schema.paths import best_paths

Query = Callable[[SparkSession, str], DataFrame]
STAR = ("region", "nation", "customer", "supplier", "part", "orders")
METHODS = ("per_tree", "progressive", "reduction")
TEXT = {
    "region": ("r_name",), "nation": ("n_name",), "customer": ("c_name", "c_mktsegment"), "supplier": ("s_name",), "part": ("p_name", "p_brand", "p_type"),
    "orders": ("o_orderstatus", "o_orderpriority"), "lineitem": ("l_returnflag", "l_linestatus"), "events": ("event_type", "props"), "documents": ("text", "lang", "source"),
    "pages": ("url", "html"), "benchmark": ("text",), "conversations": ("role", "text"),
}
KEY = {"region": "r_regionkey", "nation": "n_nationkey", "customer": "c_custkey", "supplier": "s_suppkey", "part": "p_partkey", "orders": "o_orderkey", "lineitem": "l_orderkey", "events": "event_id", "documents": "doc_id", "labels": "doc_id", "pages": "page_id", "benchmark": "item_id"}
TOKENS = r"string_split_regex(lower({}), '[^\p{{L}}\p{{N}}]+')"


# ---- oracle SQL, written from the expected trees ----


def has(relation: str, term: str) -> str:
    """A DuckDB predicate: a row of the relation, under its own name, holds a term (several words: a phrase)."""
    tests = []
    for a in TEXT[relation]:
        toks = TOKENS.format(f"{relation}.{a}")
        tests.append(f"list_contains({toks}, '{term}')" if " " not in term else f"(' ' || array_to_string({toks}, ' ') || ' ') LIKE '% {term} %'")
    return "coalesce(" + " OR ".join(tests) + ", false)"


ON = {frozenset((c, p)): f"{c}.{cc} = {p}.{pc}" for c, cc, p, pc, _, _ in LINKS}


class Tree:
    """An expected tree: core relations in join order, the terms of its seeds, the edges that fill further relations,
    and for NOT a condition by relation."""

    def __init__(self, core: list[str], terms: dict[str, list[str]], out: list[tuple[str, str]] = (), clean: dict[str, str] | None = None):
        self.core, self.terms, self.out, self.clean = core, terms, list(out), clean or {}

    def sets(self, name: str) -> tuple[list[str], dict[str, str]]:
        """CTEs, and the CTE that holds each relation's rows."""
        joins = [self.core[0]]
        for k, r in enumerate(self.core[1:], 1):
            other = next(x for x in self.core[:k] if frozenset((x, r)) in ON)
            joins.append(f"JOIN {r} ON {ON[frozenset((other, r))]}")
        where = [has(r, t) for r, ts in self.terms.items() for t in ts] + [f"({self.clean[r]})" for r in self.core if r in self.clean]
        ctes, at = [], {}
        for r in self.core:
            at[r] = f"{name}_{r}"
            ctes.append(f"{at[r]} AS (SELECT DISTINCT {r}.* FROM {' '.join(joins)} WHERE {' AND '.join(where)})")
        for src, dst in self.out:
            on = ON[frozenset((src, dst))].replace(f"{src}.", "s.")
            at[dst] = f"{name}_{dst}"
            ctes.append(f"{at[dst]} AS (SELECT DISTINCT {dst}.* FROM {dst} JOIN {at[src]} s ON {on}" + (f" WHERE {self.clean[dst]}" if dst in self.clean else "") + ")")
        return ctes, at


def answer_ctes(trees: list[Tree]) -> tuple[list[str], dict[str, str]]:
    ctes, by = [], {}
    for i, t in enumerate(trees):
        more, at = t.sets(f"t{i}")
        ctes += more
        for r, name in at.items():
            by.setdefault(r, []).append(name)
    out = {}
    for r, names in by.items():
        ctes.append(f"all_{r} AS ({' UNION '.join(f'SELECT * FROM {n}' for n in names)})")
        out[r] = f"all_{r}"
    return ctes, out


def keys_of(r: str, source: str) -> str:
    key2 = "CAST(l_linenumber AS BIGINT)" if r == "lineitem" else "CAST(NULL AS BIGINT)"
    return f"SELECT '{r}' AS rel, CAST({KEY[r]} AS BIGINT) AS key1, {key2} AS key2, count(*) AS n FROM {source} GROUP BY 1, 2, 3"


def digest_sql(*trees: Tree) -> str:
    ctes, by = answer_ctes(list(trees))
    return "WITH " + ",\n".join(ctes) + "\n" + "\nUNION ALL\n".join(keys_of(r, s) for r, s in sorted(by.items()))


def values(columns: str, rows: list[tuple]) -> str:
    text = lambda v: "NULL" if v is None else f"'{v}'" if isinstance(v, str) else f"CAST({v!r} AS DOUBLE)" if isinstance(v, float) else str(v)
    return f"SELECT * FROM (VALUES {', '.join('(' + ', '.join(map(text, r)) + ')' for r in rows)}) AS v({columns})"


# ---- digests: query, profile, constraints, options, expected trees ----

PROMO_LINE = "EXISTS (SELECT 1 FROM lineitem l2 JOIN part ON part.p_partkey = l2.l_partkey WHERE l2.l_orderkey = orders.o_orderkey AND " + has("part", "promo") + ")"
LINE_PROMO = "EXISTS (SELECT 1 FROM part WHERE part.p_partkey = lineitem.l_partkey AND " + has("part", "promo") + ")"
NO_PROMO = {"orders": f"NOT {PROMO_LINE}", "lineitem": f"NOT {LINE_PROMO}", "part": f"NOT {has('part', 'promo')}"}
CHAIN = ["orders", "customer", "nation", "region"]
FOUR, THREE, TWO, ONE = (Constraints(max_relations=n) for n in (4, 3, 2, 1))

DIGESTS: dict[str, tuple] = {
    "or_asia": ("asia", "sales", FOUR, {}, [Tree(["region"], {"region": ["asia"]}, [("region", "nation"), ("nation", "customer"), ("customer", "orders")])]),
    "or_components": ("asia OR src3", "default", TWO, {}, [Tree(["region"], {"region": ["asia"]}, [("region", "nation")]), Tree(["documents"], {"documents": ["src3"]}, [("documents", "labels")])]),
    "single_term_europe": ("europe", "default", THREE, {}, [Tree(["region"], {"region": ["europe"]}, [("region", "nation"), ("nation", "customer")])]),
    "and_irs2": ("asia AND urgent", "default", FOUR, {}, [Tree(CHAIN, {"orders": ["urgent"], "region": ["asia"]})]),
    "and_irs3": ("asia AND building AND urgent", "default", FOUR, {}, [Tree(CHAIN, {"orders": ["urgent"], "region": ["asia"], "customer": ["building"]})]),
    "and_irs4": ('asia AND "nation 7" AND building AND urgent', "default", FOUR, {}, [Tree(CHAIN, {"orders": ["urgent"], "region": ["asia"], "customer": ["building"], "nation": ["nation 7"]})]),
    "and_two_trees": ("building AND f", "default", FOUR, {}, [Tree(["orders", "customer"], {"orders": ["f"], "customer": ["building"]}, [("customer", "nation"), ("nation", "region")]), Tree(["lineitem", "orders", "customer"], {"lineitem": ["f"], "customer": ["building"]}, [("customer", "nation")])]),
    "and_four_trees": ("000000007 AND f", "default", THREE, {}, [Tree(["orders", "customer"], {"orders": ["f"], "customer": ["000000007"]}, [("customer", "nation")]), Tree(["lineitem", "orders", "customer"], {"lineitem": ["f"], "customer": ["000000007"]}), Tree(["lineitem", "supplier"], {"lineitem": ["f"], "supplier": ["000000007"]}, [("supplier", "nation")]), Tree(["orders", "lineitem", "supplier"], {"orders": ["f"], "supplier": ["000000007"]})]),
    "not_promo": ("urgent NOT promo", "default", THREE, {}, [Tree(["orders"], {"orders": ["urgent"]}, [("orders", "lineitem"), ("lineitem", "part")], NO_PROMO)]),
    "ring_forced": ("000000007", "ring", workloads.RING, {}, [Tree(["customer"], {"customer": ["000000007"]}, [("customer", "nation"), ("nation", "supplier"), ("supplier", "lineitem"), ("lineitem", "orders")]), Tree(["supplier"], {"supplier": ["000000007"]}, [("supplier", "lineitem"), ("lineitem", "orders"), ("orders", "customer"), ("customer", "nation")])]),
    "dnf_mixed": ("(urgent OR low) NOT promo", "default", THREE, {}, [Tree(["orders"], {"orders": [w]}, [("orders", "lineitem"), ("lineitem", "part")], NO_PROMO) for w in ("urgent", "low")]),
}
#: Digests with one method only.
SINGLE: dict[str, tuple] = {
    "and_same_relation": ("small AND plate", "default", ONE, {}, [Tree(["part"], {"part": ["small", "plate"]})]),
    "phrase_and": ('"red plate" AND building', "default", FOUR, {}, [Tree(["customer", "orders", "lineitem", "part"], {"part": ["red plate"], "customer": ["building"]})]),
    "not_seed_mode": ("urgent NOT promo", "default", FOUR, {"negation": "seed"}, [Tree(["orders"], {"orders": ["urgent"]}, [("orders", "lineitem"), ("lineitem", "part"), ("orders", "customer")], NO_PROMO)]),
    "single_term_lists": ("europe", "default", THREE, {"method": "single_term", "lists": "collect"}, DIGESTS["single_term_europe"][4]),
    "single_term_semi": ("europe", "default", THREE, {"method": "single_term", "lists": "semi"}, DIGESTS["single_term_europe"][4]),
    "progressive_unshared": ("building AND f", "default", FOUR, {"method": "progressive", "share_joins": False}, DIGESTS["and_two_trees"][4]),
    "reduction_largest_first": ("asia AND urgent", "default", FOUR, {"order": "largest"}, DIGESTS["and_irs2"][4]),
}


def run_digest(spark: SparkSession, sf_dir: str, query: str, profile: str, constraints: Constraints, method: str = "reduction", **options):
    return engine_for(spark, sf_dir, profile).digest(query, constraints, method, **options)


def _digest_query(spec: tuple, method: str | None = None) -> Query:
    query, profile, constraints, options, _ = spec
    return lambda spark, sf_dir: run_digest(spark, sf_dir, query, profile, constraints, **({"method": method} if method else {}) | options).keys()


# ---- index ----


def index_postings_star(spark: SparkSession, sf_dir: str) -> DataFrame:
    catalog = Catalog.from_dir(spark, sf_dir, STAR)
    return index_module.all_postings(catalog).select("rel", "attr", "rid", "tok", F.size("positions").cast("long").alias("times"), F.array_min("positions").cast("long").alias("first_pos"))


def index_term_stats(spark: SparkSession, sf_dir: str) -> DataFrame:
    return engine_for(spark, sf_dir).index.stats.where(F.col("rel").isin(*STAR, "documents")).select("tok", "rel", "attr", "occurrences", "df")


def index_stats_rollup(spark: SparkSession, sf_dir: str) -> DataFrame:
    s = engine_for(spark, sf_dir).index.stats.where(F.col("rel").isin(*STAR))
    return s.rollup("rel", "attr").agg(F.count("*").alias("toks"), F.sum("occurrences").alias("occurrences"))


LOCATED = ("asia", "small", "f", "17", "src3")
PHRASES = ("red plate", "nation 7", "not specified", "middle east")


def _hits(spark, sf_dir, terms) -> DataFrame:
    rows = [(str(h.term), h.relation, a, o, n) for h in engine_for(spark, sf_dir).index.locate([Term(tuple(t.split())) for t in terms]) for a, o, n in h.attributes if h.relation in STAR]
    return spark.createDataFrame(rows, "term string, rel string, attr string, occurrences long, df long")


def seed_rows_small(spark: SparkSession, sf_dir: str) -> DataFrame:
    return engine_for(spark, sf_dir).index.seed_ids("part", [Term(("small",)), Term(("plate",))]).select("rid", "term_bits")


# ---- graph and schema ----


def graph_edges(spark: SparkSession, sf_dir: str) -> DataFrame:
    return Catalog.from_dir(spark, sf_dir).measured().edges_df(spark).withColumn("weight", F.round("weight", 9))


def best_join_paths(spark: SparkSession, sf_dir: str) -> DataFrame:
    return best_paths(spark, Catalog.from_dir(spark, sf_dir).measured()).select("src", "dst", F.round("weight", 9).alias("weight"))


def _trees(query: str, profile: str, constraints: Constraints) -> Query:
    return lambda spark, sf_dir: engine_for(spark, sf_dir, profile).select_schema(query, constraints)[0].trees_df(spark).withColumn("weight", F.round("weight", 9))


def digest_edges_w3(spark: SparkSession, sf_dir: str) -> DataFrame:
    schema, _ = engine_for(spark, sf_dir).select_schema("building AND f", FOUR)
    return schema.edges_df(spark).select("src", "dst", "weight", F.array_join("sids", ",").alias("sids"))


def digest_attrs_tester(spark: SparkSession, sf_dir: str) -> DataFrame:
    schema, _ = engine_for(spark, sf_dir).select_schema("asia AND urgent", Constraints.profile("tester"))
    return schema.attrs_df(spark)


# ---- measures ----


def tls_by_irs(spark: SparkSession, sf_dir: str) -> DataFrame:
    return workloads.w4_answer_size(engine_for(spark, sf_dir), profiles=("sales",)).select("irs", "tls")


def size_estimates(spark: SparkSession, sf_dir: str) -> DataFrame:
    hits = engine_for(spark, sf_dir).locate([Term(("small",))])
    return spark.createDataFrame([("part", round(seed_size([hits[Term(("small",)), "part"]]), 6))], "rel string, estimate double")


def joins_executed(spark: SparkSession, sf_dir: str) -> DataFrame:
    e, rows = engine_for(spark, sf_dir), []
    for m in METHODS:
        r = e.digest("building AND f", FOUR, m).report
        rows.append((m, r.joins, r.selections))
    return spark.createDataFrame(rows, "method string, joins int, selections int")


def not_pair_disjoint(spark: SparkSession, sf_dir: str) -> DataFrame:
    return workloads.w9_disjoint(engine_for(spark, sf_dir))


def capped_orders(spark: SparkSession, sf_dir: str) -> DataFrame:
    return run_digest(spark, sf_dir, "asia", "sales", FOUR.override(max_rows_per_relation=50)).keys()


def and_reach_mode(spark: SparkSession, sf_dir: str) -> DataFrame:
    return run_digest(spark, sf_dir, "urgent AND promo", "default", FOUR, and_mode="reach").keys()


def flat_asia(spark: SparkSession, sf_dir: str) -> DataFrame:
    return engine_for(spark, sf_dir).flat("asia OR small").select("rel", "rid")


def link_profile(spark: SparkSession, sf_dir: str) -> DataFrame:
    return Catalog.from_dir(spark, sf_dir).profile_links().where("link <> 'labels->documents'")


# ---- operators around ----


def _t(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def semi_join(spark, sf_dir):
    return _t(spark, sf_dir, "customer").join(_t(spark, sf_dir, "orders").where("o_orderpriority = '1-URGENT'"), F.col("c_custkey") == F.col("o_custkey"), "left_semi").select("c_custkey")


def anti_join(spark, sf_dir):
    return _t(spark, sf_dir, "orders").join(_t(spark, sf_dir, "lineitem"), F.col("o_orderkey") == F.col("l_orderkey"), "left_anti").select("o_orderkey")


def range_join_orders(spark, sf_dir):
    o, li = _t(spark, sf_dir, "orders").select("o_orderkey", "o_orderdate"), _t(spark, sf_dir, "lineitem").select("l_orderkey", "l_shipdate")
    return range_join(o, li, "o_orderdate", "l_shipdate", 30, [("o_orderkey", "l_orderkey")]).groupBy("o_orderkey").agg(F.count("*").alias("n"))


def asof_events(spark, sf_dir):
    e = _t(spark, sf_dir, "events").select("event_id", "user_id", "ts", "event_type", "value")
    left = e.where("event_type = 'purchase'").select("event_id", "user_id", "ts")
    right = e.where("event_type = 'click'").select("user_id", "ts", "value")
    return asof_join(left, right, "user_id", "ts", "value", "event_id", "last_click").select("event_id", F.round("last_click", 6).alias("last_click"))


def cube_terms(spark, sf_dir):
    return _t(spark, sf_dir, "part").cube("p_brand", "p_type").agg(F.count("*").alias("n"), F.grouping_id().cast("long").alias("level"))


def rollup_terms(spark, sf_dir):
    return _t(spark, sf_dir, "customer").rollup("c_mktsegment", "c_nationkey").agg(F.count("*").alias("n"))


def window_rank(spark, sf_dir):
    w = Window.partitionBy("c_nationkey").orderBy(F.desc("c_acctbal"), "c_custkey")
    return _t(spark, sf_dir, "customer").select("c_custkey", F.rank().over(w).cast("long").alias("r"), F.ntile(4).over(w).cast("long").alias("quarter"), F.lag("c_custkey").over(w).alias("before"))


def window_running(spark, sf_dir):
    w = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey").rowsBetween(Window.unboundedPreceding, 0)
    return _t(spark, sf_dir, "orders").select("o_orderkey", F.count("*").over(w).alias("nth"), F.round(F.sum("o_totalprice").over(w), 2).alias("running"))


def set_intersect(spark, sf_dir):
    return _t(spark, sf_dir, "customer").select(F.col("c_nationkey").alias("k")).intersect(_t(spark, sf_dir, "supplier").select(F.col("s_nationkey").alias("k")))


def set_except(spark, sf_dir):
    return _t(spark, sf_dir, "customer").select(F.col("c_custkey").alias("k")).exceptAll(_t(spark, sf_dir, "orders").select(F.col("o_custkey").alias("k")).distinct())


def json_props(spark, sf_dir):
    return _t(spark, sf_dir, "events").select("event_id", F.get_json_object("props", "$.k").cast("long").alias("k"))


def array_ops(spark, sf_dir):
    toks = tokens(F.col("p_name"))
    return _t(spark, sf_dir, "part").select("p_partkey", F.size(toks).cast("long").alias("n"), F.array_join(F.array_sort(toks), " ").alias("sorted"))


def map_overlay(spark, sf_dir):
    over = F.create_map(F.lit("nation->supplier"), F.lit(0.2))
    return graph_edges(spark, sf_dir).select("src", "dst", F.coalesce(F.try_element_at(over, F.concat("src", F.lit("->"), "dst")), "weight").alias("weight"))


def event_tumbling(spark, sf_dir):
    w = F.window(F.col("ts").cast("timestamp"), "1 hour")
    return _t(spark, sf_dir, "events").groupBy(w, "event_type").agg(F.count("*").alias("n")).select(F.unix_seconds("window.start").alias("start_s"), "event_type", "n")


def event_sliding(spark, sf_dir):
    w = F.window(F.col("ts").cast("timestamp"), "2 hours", "1 hour")
    return _t(spark, sf_dir, "events").groupBy(w).agg(F.count("*").alias("n")).select(F.unix_seconds("window.start").alias("start_s"), "n")


def event_sessions(spark, sf_dir):
    w = F.session_window(F.col("ts").cast("timestamp"), "30 minutes")
    return _t(spark, sf_dir, "events").groupBy(w, "user_id").agg(F.count("*").alias("n")).select("user_id", F.unix_micros("session_window.start").alias("start_us"), "n")


def topk_orders(spark, sf_dir):
    return top_per_group(_t(spark, sf_dir, "orders"), ["o_custkey"], [F.desc("o_totalprice"), F.col("o_orderkey")], 3).select("o_custkey", "o_orderkey")


def salted_counts(spark, sf_dir):
    return salted_join(_t(spark, sf_dir, "lineitem").select(F.col("l_suppkey").alias("k"), "l_orderkey"), _t(spark, sf_dir, "supplier").select(F.col("s_suppkey").alias("k")), "k", 8).groupBy("k").agg(F.count("*").alias("n"))


def udtf_tokens(spark, sf_dir):
    udtf.register(spark)
    _t(spark, sf_dir, "part").select("p_partkey", "p_name").createOrReplaceTempView("digest_udtf_part")
    return spark.sql("SELECT p_partkey, pos, tok FROM digest_udtf_part, LATERAL digest_tokens(p_name)")


AROUND = (semi_join, anti_join, range_join_orders, asof_events, cube_terms, rollup_terms, window_rank, window_running, set_intersect, set_except, json_props, array_ops, map_overlay, event_tumbling, event_sliding, event_sessions, topk_orders, salted_counts, udtf_tokens)
PLAIN = (index_postings_star, index_term_stats, index_stats_rollup, seed_rows_small, graph_edges, best_join_paths, digest_edges_w3, digest_attrs_tester, tls_by_irs, size_estimates, joins_executed, not_pair_disjoint, capped_orders, and_reach_mode, flat_asia, link_profile)
TREES = {"seed_trees_w3": ("asia AND urgent", "sales", FOUR), "seed_trees_w7_2": ("building AND f", "default", FOUR), "seed_trees_w7_3": ("building AND 17", "default", FOUR), "seed_trees_w7_4": ("000000007 AND f", "default", FOUR)}


def _workload(f, *args, **kw) -> Query:
    return lambda spark, sf_dir: f(engine_for(spark, sf_dir), *args, **kw)


#: Workloads with times in their rows.
TIMED = {
    "workload_schema_vs_size": _workload(workloads.w1_schema_vs_size),
    "workload_schema_vs_seeds": _workload(workloads.w2_schema_vs_seeds),
    "workload_population": _workload(workloads.w3_population),
    "workload_negation": _workload(workloads.w5_negation),
    "workload_total_vs_trees": _workload(workloads.w7_total_vs_trees),
    "workload_phase_split": lambda spark, sf_dir: workloads.w8_phase_split(workloads.w3_population(engine_for(spark, sf_dir), queries=(workloads.BY_SEEDS[2],))),
    "workload_answer_size": _workload(workloads.w4_answer_size),
    "workload_cover": _workload(workloads.w10_cover),
    "workload_single_term": _workload(workloads.w11_single_term),
    "workload_components": _workload(workloads.w12_components),
    "workload_profiles": _workload(workloads.w13_profiles),
    "workload_shared_joins": _workload(workloads.w14_shared_joins),
    "workload_forced": _workload(workloads.w15_forced),
}


def queries() -> dict[str, Query]:
    out: dict[str, Query] = {f"{name}_{m}": _digest_query(spec, m) for name, spec in DIGESTS.items() for m in METHODS}
    out |= {name: _digest_query(spec) for name, spec in SINGLE.items()}
    out |= {f.__name__: f for f in (*PLAIN, *AROUND)}
    out |= {name: _trees(*spec) for name, spec in TREES.items()}
    out |= {"term_locate": lambda s, d: _hits(s, d, LOCATED), "phrase_locate": lambda s, d: _hits(s, d, PHRASES)}
    return out | TIMED


# ---- oracles of the other queries ----


def _postings_sql(relations) -> str:
    parts = [f"SELECT '{r}' AS rel, '{a}' AS attr, CAST({KEY[r]} AS VARCHAR) AS rid, list_filter({TOKENS.format(a)}, lambda x: x <> '') AS toks FROM {r} WHERE {a} IS NOT NULL" for r in relations for a in TEXT[r]]
    return "toks AS (" + " UNION ALL ".join(parts) + "), each AS (SELECT rel, attr, rid, unnest(toks) AS tok, generate_subscripts(toks, 1) - 1 AS pos FROM toks), post AS (SELECT rel, attr, rid, tok, count(*) AS times, min(pos) AS first_pos FROM each GROUP BY ALL), stats AS (SELECT tok, rel, attr, CAST(sum(times) AS BIGINT) AS occurrences, count(*) AS df FROM post GROUP BY ALL)"


def _set_counts(names: list[tuple[int, Tree]]) -> str:
    ctes, parts = [], []
    for i, t in names:
        more, at = t.sets(f"q{i}")
        ctes += more
        parts.append(f"SELECT {i} AS irs, {' + '.join(f'(SELECT count(*) FROM {n})' for n in at.values())} AS tls")
    return "WITH " + ", ".join(ctes) + " " + " UNION ALL ".join(parts)


def _edges() -> list[tuple]:
    return [e for c, cc, p, pc, up, down in LINKS for e in ((c, p, cc, pc, up), (p, c, pc, cc, down))]


def _measured_edges() -> str:
    """The edges with each weight times the share of rows that join."""
    share = lambda s, sc, d, dc: f"(SELECT count(*) FILTER (WHERE {sc} IN (SELECT {dc} FROM {d})) / nullif(count(*), 0) FROM {s})"
    rows = " UNION ALL ".join(f"SELECT '{s}' AS src, '{d}' AS dst, '{sc}' AS src_cols, '{dc}' AS dst_cols, CAST({w!r} AS DOUBLE) * {share(s, sc, d, dc)} AS weight" for s, d, sc, dc, w in _edges())
    return f"SELECT * FROM ({rows}) WHERE weight > 0"


def oracle_sql() -> dict[str, str]:
    out = {f"{name}_{m}": digest_sql(*spec[4]) for name, spec in DIGESTS.items() for m in METHODS}
    out |= {name: digest_sql(*spec[4]) for name, spec in SINGLE.items()}
    star, edges = _postings_sql(STAR), _measured_edges()
    phrase = " UNION ALL ".join(f"SELECT '{p}' AS term, '{r}' AS rel, '{a}' AS attr, CAST(sum(len(regexp_extract_all(x, '(^| ){p}( |$)'))) AS BIGINT) AS occurrences, count(*) AS df FROM (SELECT array_to_string(list_filter({TOKENS.format(a)}, lambda y: y <> ''), ' ') AS x FROM {r}) WHERE regexp_matches(x, '(^| ){p}( |$)') HAVING count(*) > 0" for p in PHRASES for r in STAR for a in TEXT[r])
    cap = answer_ctes(DIGESTS["or_asia"][4])
    both = answer_ctes([Tree(["orders", "lineitem", "part"], {"orders": ["urgent"], "part": ["promo"]})])
    neither = [x.replace("t0_", "n0_").replace("all_", "nall_") for x in answer_ctes(DIGESTS["not_promo"][4])[0]]
    urgent, promo = has("orders", "urgent"), has("part", "promo")
    reach = f"""WITH u AS (SELECT * FROM orders WHERE {urgent}), p AS (SELECT * FROM part WHERE {promo}),
pl AS (SELECT * FROM lineitem WHERE l_partkey IN (SELECT p_partkey FROM p)),
po AS (SELECT * FROM orders WHERE o_orderkey IN (SELECT l_orderkey FROM pl)),
ro AS (SELECT * FROM u WHERE o_orderkey IN (SELECT o_orderkey FROM po)),
rl AS (SELECT * FROM pl WHERE l_orderkey IN (SELECT o_orderkey FROM u)),
rp AS (SELECT * FROM p WHERE p_partkey IN (SELECT l_partkey FROM lineitem WHERE l_orderkey IN (SELECT o_orderkey FROM u))),
rc AS (SELECT * FROM customer WHERE c_custkey IN (SELECT o_custkey FROM u) AND c_custkey IN (SELECT o_custkey FROM po))
{' UNION ALL '.join(keys_of(r, s) for r, s in (('orders', 'ro'), ('lineitem', 'rl'), ('part', 'rp'), ('customer', 'rc')))}"""
    children = [(c, cc, p, pc) for c, cc, p, pc, _, _ in LINKS if c != "labels"]
    out |= {
        "index_postings_star": f"WITH {star} SELECT * FROM post",
        "index_term_stats": f"WITH {_postings_sql((*STAR, 'documents'))} SELECT * FROM stats",
        "index_stats_rollup": f"WITH {star} SELECT rel, attr, count(*) AS toks, CAST(sum(occurrences) AS BIGINT) AS occurrences FROM stats GROUP BY ROLLUP (rel, attr)",
        "term_locate": f"WITH {star} SELECT tok AS term, rel, attr, occurrences, df FROM stats WHERE tok IN ({', '.join(repr(t) for t in LOCATED)})",
        "phrase_locate": phrase,
        "seed_rows_small": f"SELECT CAST(p_partkey AS VARCHAR) AS rid, CAST(CASE WHEN {has('part', 'small')} THEN 1 ELSE 0 END + CASE WHEN {has('part', 'plate')} THEN 2 ELSE 0 END AS BIGINT) AS term_bits FROM part WHERE {has('part', 'small')} OR {has('part', 'plate')}",
        "graph_edges": f"SELECT src, dst, src_cols, dst_cols, round(weight, 9) AS weight FROM ({edges})",
        "best_join_paths": f"""WITH RECURSIVE e AS ({edges}), p(src, dst, weight, seen) AS (
SELECT src, dst, weight, [src, dst] FROM e UNION ALL SELECT p.src, e.dst, p.weight * e.weight, list_append(p.seen, e.dst) FROM p JOIN e ON p.dst = e.src WHERE NOT list_contains(p.seen, e.dst))
SELECT src, dst, round(max(weight), 9) AS weight FROM p GROUP BY src, dst""",
        "seed_trees_w3": values("sid, root, seeds, weight, tree_relations, relations, seed_relations", [(0, "orders", "orders+region", 0.612, 4, 4, 2)]),
        "seed_trees_w7_2": values("sid, root, seeds, weight, tree_relations, relations, seed_relations", [(0, "orders", "customer+orders", 0.9, 2, 4, 2), (1, "lineitem", "customer+lineitem", 0.855, 3, 4, 2)]),
        "seed_trees_w7_3": values("sid, root, seeds, weight, tree_relations, relations, seed_relations", [(0, "events", "customer+events", 0.85, 2, 4, 2), (1, "customer", "customer+nation", 0.8, 2, 4, 2), (2, "part", "customer+part", 0.5985, 4, 4, 2)]),
        "seed_trees_w7_4": values("sid, root, seeds, weight, tree_relations, relations, seed_relations", [(0, "orders", "customer+orders", 0.9, 2, 4, 2), (1, "lineitem", "customer+lineitem", 0.855, 3, 4, 2), (2, "lineitem", "lineitem+supplier", 0.85, 2, 4, 2), (3, "orders", "orders+supplier", 0.68, 3, 4, 2)]),
        "digest_edges_w3": values("src, dst, weight, sids", [("orders", "customer", 0.9, "0,1"), ("customer", "nation", 0.8, "0,1"), ("nation", "region", 0.85, "0"), ("lineitem", "orders", 0.95, "1")]),
        "digest_attrs_tester": values("rel, attr, weight", [("orders", "o_orderpriority", 0.9), ("orders", "o_orderstatus", 0.9), ("orders", "o_totalprice", 0.6), ("customer", "c_mktsegment", 0.9), ("customer", "c_name", 0.9), ("customer", "c_acctbal", 0.6), ("nation", "n_name", 0.9), ("region", "r_name", 0.9)]),
        "tls_by_irs": _set_counts([(1, DIGESTS["or_asia"][4][0]), *((i, DIGESTS[f"and_irs{i}"][4][0]) for i in (2, 3, 4))]),
        "size_estimates": f"SELECT 'part' AS rel, round(count(*) * (1 - (1 - count(*) FILTER (WHERE list_contains({TOKENS.format('p_name')}, 'small')) / count(*)) * (1 - count(*) FILTER (WHERE list_contains({TOKENS.format('p_brand')}, 'small')) / count(*)) * (1 - count(*) FILTER (WHERE list_contains({TOKENS.format('p_type')}, 'small')) / count(*))), 6) AS estimate FROM part",
        "not_pair_disjoint": "WITH " + ", ".join([*both[0], *neither]) + " " + " UNION ALL ".join(f"SELECT '{r}' AS rel, (SELECT count(*) FROM (SELECT * FROM all_{r} INTERSECT SELECT * FROM nall_{r})) AS common_rows" for r in ("lineitem", "orders", "part")),
        "capped_orders": "WITH " + ", ".join(cap[0]) + " " + " UNION ALL ".join(keys_of(r, f"(SELECT * FROM {s} ORDER BY CAST({KEY[r]} AS VARCHAR) LIMIT 50)") for r, s in sorted(cap[1].items())),
        "and_reach_mode": reach,
        "flat_asia": " UNION ALL ".join(f"SELECT '{r}' AS rel, CAST({KEY[r]} AS VARCHAR) AS rid FROM {r} WHERE {has(r, 'asia')} OR {has(r, 'small')}" for r in TEXT if r not in ("lineitem", "conversations")),
        "link_profile": " UNION ALL ".join(f"SELECT '{c}->{p}' AS link, CAST(sum(n) AS BIGINT) AS rows, CAST(coalesce(sum(n) FILTER (WHERE k IS NULL), 0) AS BIGINT) AS nulls, CAST(coalesce(sum(n) FILTER (WHERE k IS NOT NULL AND NOT EXISTS (SELECT 1 FROM {p} WHERE {pc} = k)), 0) AS BIGINT) AS orphans, max(n) AS most FROM (SELECT {cc} AS k, count(*) AS n FROM {c} GROUP BY 1)" for c, cc, p, pc in children),
        "semi_join": "SELECT c_custkey FROM customer WHERE EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_orderpriority = '1-URGENT')",
        "anti_join": "SELECT o_orderkey FROM orders WHERE NOT EXISTS (SELECT 1 FROM lineitem WHERE l_orderkey = o_orderkey)",
        "range_join_orders": "SELECT o_orderkey, count(*) AS n FROM orders JOIN lineitem ON l_orderkey = o_orderkey AND o_orderdate <= l_shipdate AND l_shipdate < o_orderdate + INTERVAL 30 DAY GROUP BY 1",
        "asof_events": "WITH c AS (SELECT user_id, ts, max(value) AS value FROM events WHERE event_type = 'click' GROUP BY ALL) SELECT e.event_id, round(c.value, 6) AS last_click FROM events e ASOF LEFT JOIN c ON e.user_id = c.user_id AND e.ts >= c.ts WHERE e.event_type = 'purchase'",
        "cube_terms": "SELECT p_brand, p_type, count(*) AS n, CAST(grouping_id(p_brand, p_type) AS BIGINT) AS level FROM part GROUP BY CUBE (p_brand, p_type)",
        "rollup_terms": "SELECT c_mktsegment, c_nationkey, count(*) AS n FROM customer GROUP BY ROLLUP (c_mktsegment, c_nationkey)",
        "window_rank": "SELECT c_custkey, rank() OVER w AS r, ntile(4) OVER w AS quarter, lag(c_custkey) OVER w AS before FROM customer WINDOW w AS (PARTITION BY c_nationkey ORDER BY c_acctbal DESC, c_custkey)",
        "window_running": "SELECT o_orderkey, count(*) OVER w AS nth, round(sum(o_totalprice) OVER w, 2) AS running FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey ROWS UNBOUNDED PRECEDING)",
        "set_intersect": "SELECT c_nationkey AS k FROM customer INTERSECT SELECT s_nationkey FROM supplier",
        "set_except": "SELECT c_custkey AS k FROM customer WHERE c_custkey NOT IN (SELECT o_custkey FROM orders)",
        "json_props": "SELECT event_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k FROM events",
        "array_ops": f"SELECT p_partkey, len(list_filter({TOKENS.format('p_name')}, lambda x: x <> '')) AS n, array_to_string(list_sort(list_filter({TOKENS.format('p_name')}, lambda x: x <> '')), ' ') AS sorted FROM part",
        "map_overlay": f"WITH e AS ({edges}) SELECT src, dst, CASE WHEN src = 'nation' AND dst = 'supplier' THEN 0.2::DOUBLE ELSE round(weight, 9) END AS weight FROM e",
        "event_tumbling": "SELECT CAST(epoch(date_trunc('hour', ts)) AS BIGINT) AS start_s, event_type, count(*) AS n FROM events GROUP BY 1, 2",
        "event_sliding": "SELECT CAST(epoch(date_trunc('hour', ts)) AS BIGINT) - 3600 * back AS start_s, count(*) AS n FROM events, (VALUES (0), (1)) AS b(back) GROUP BY 1",
        "event_sessions": "WITH g AS (SELECT *, CASE WHEN ts < lag(ts) OVER w + INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS fresh FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)), s AS (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts) AS k FROM g) SELECT user_id, epoch_us(min(ts)) AS start_us, count(*) AS n FROM s GROUP BY user_id, k",
        "topk_orders": "SELECT o_custkey, o_orderkey FROM (SELECT *, row_number() OVER (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey) AS k FROM orders) WHERE k <= 3",
        "salted_counts": "SELECT l_suppkey AS k, count(*) AS n FROM lineitem JOIN supplier ON s_suppkey = l_suppkey GROUP BY 1",
        "udtf_tokens": f"WITH t AS (SELECT p_partkey, list_filter({TOKENS.format('p_name')}, lambda x: x <> '') AS toks FROM part) SELECT p_partkey, CAST(generate_subscripts(toks, 1) - 1 AS INTEGER) AS pos, unnest(toks) AS tok FROM t",
    }
    return out


def entry(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The flagship: an AND query over a four-relation tree, filled by semi-join reduction."""
    engine = engine_for(spark, sf_dir, names=tuple(t for t in TABLES if t in STAR))
    return engine.digest("asia AND urgent", FOUR, "reduction").keys()
