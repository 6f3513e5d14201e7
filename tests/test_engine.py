import duckdb
import pytest
from pyspark.sql import functions as F

from digest_engine.catalog import TABLES, Catalog
from digest_engine.constraints import Constraints
from digest_engine.engine import Engine, engine_for
from digest_engine.estimate import q_error
from digest_engine.graph import JoinEdge, Relation, SchemaGraph
from digest_engine.plans.inspect import check_row_path, plan_text
from digest_engine.populate.by_definition import Definition
from digest_engine.query.parser import Term
from digest_engine.sql_surface import sql

METHODS = ("per_tree", "progressive", "reduction")
FOUR, THREE = Constraints(max_relations=4), Constraints(max_relations=3)
#: query, profile, constraints, rows by relation at sf0.001
EXPECTED = [
    ("asia AND urgent", "default", FOUR, {"region": 1, "nation": 5, "customer": 23, "orders": 52}),
    ("asia AND building AND urgent", "default", FOUR, {"region": 1, "nation": 4, "customer": 8, "orders": 19}),
    ('asia AND "nation 7" AND building AND urgent', "default", FOUR, {"region": 1, "nation": 1, "customer": 2, "orders": 3}),
    ("urgent NOT promo", "default", THREE, {"orders": 111, "lineitem": 378, "part": 146}),
]


def sizes(d):
    return {r.rel: r.n for r in d.sizes().collect()}


def keys(d):
    return sorted((r.rel, r.key1, r.key2 if r.key2 is not None else -1, r.n) for r in d.keys().collect())


@pytest.fixture(scope="module")
def duck(tiny):
    c = duckdb.connect()
    for t in TABLES:
        c.sql(f"CREATE VIEW {t} AS SELECT * FROM '{tiny}/{t}.parquet'")
    return c


@pytest.mark.parametrize("method", METHODS)
@pytest.mark.parametrize(("query", "profile", "constraints", "rows"), EXPECTED)
def test_published_counts(spark, tiny, method, query, profile, constraints, rows):
    assert sizes(engine_for(spark, tiny, profile).digest(query, constraints, method)) == rows


DEFINED = [
    ("asia AND urgent", "default", FOUR),
    ("building AND f", "default", FOUR),
    ("asia", "sales", FOUR),
    ("urgent NOT promo", "default", THREE),
    ("asia OR src3", "default", Constraints(max_relations=2)),
    ("000000007", "ring", Constraints(max_relations=5, min_path_weight=0.5)),
    ("(urgent OR low) NOT promo", "default", THREE),
]


@pytest.mark.parametrize(("query", "profile", "constraints"), DEFINED)
def test_methods_meet_the_definition(spark, tiny, duck, query, profile, constraints):
    e = engine_for(spark, tiny, profile)
    schema, _ = e.select_schema(query, constraints)
    want = sorted((r, a, -1 if b is None else b, n) for r, a, b, n in duck.sql(Definition(e.catalog, schema).keys_sql()).fetchall())
    for m in METHODS:
        assert keys(e.digest(query, constraints, m)) == want, m


def test_single_term_predecessor(spark, tiny):
    e = engine_for(spark, tiny)
    for q in ("europe", '"red plate"', "000000007"):
        want = keys(e.digest(q, THREE))
        for lists in ("collect", "semi"):
            assert keys(e.digest(q, THREE, "single_term", lists=lists)) == want
    with pytest.raises(ValueError):
        e.digest("asia AND urgent", FOUR, "single_term")


def test_joint_and_reach_differ(spark, small):
    e = engine_for(spark, small)
    assert sizes(e.digest("urgent AND promo", FOUR))["customer"] == 917
    assert sizes(e.digest("urgent AND promo", FOUR, and_mode="reach"))["customer"] == 1291


def test_shared_joins_run_once_and_the_ring_is_forced(spark, tiny):
    e = engine_for(spark, tiny)
    shared = e.digest("building AND f", FOUR, "progressive").report.trace
    apart = e.digest("building AND f", FOUR, "progressive", share_joins=False).report.trace
    assert len({t[0] for t in shared}) == len(shared) < len(apart)
    ring = e.under("ring").digest("000000007", Constraints(max_relations=5, min_path_weight=0.5), "progressive").report
    assert ring.forced and any(f for *_, f in ring.trace)


def test_and_excludes_not(spark, tiny):
    e = engine_for(spark, tiny)
    a, b = (e.digest(q, THREE) for q in ("urgent AND promo", "urgent NOT promo"))
    for r in set(a.rids) & set(b.rids):
        assert a.rids[r].select("rid").intersect(b.rids[r].select("rid")).isEmpty()


def test_caps_do_not_depend_on_partitions(spark, tiny):
    e = engine_for(spark, tiny, "sales")
    capped = FOUR.override(max_rows_per_relation=7)
    first = keys(e.digest("asia", capped))
    spark.conf.set("spark.sql.shuffle.partitions", "3")
    assert keys(e.digest("asia", capped, "progressive")) == first
    spark.conf.set("spark.sql.shuffle.partitions", "4")
    assert e.digest("asia", FOUR.override(max_rows_total=20)).count() == 20


def test_digest_is_a_part_of_the_database(spark, tiny):
    e = engine_for(spark, tiny)
    d = e.digest("asia AND urgent", FOUR.override(max_attributes=1))
    for r, df in d.tables.items():
        cols = [c for c in df.columns if c != "sids"]
        assert set(cols) <= set(e.catalog.base(r).columns)
        assert df.select(cols).exceptAll(e.catalog.base(r).select(cols)).isEmpty()


def test_lookups_and_plans(spark, tiny):
    e = engine_for(spark, tiny)
    d = e.digest("asia AND urgent", FOUR)
    for df in d.tables.values():
        assert check_row_path(df) == []
    text = plan_text(e.index.of_tokens(e.index.postings, {"asia"}))
    assert "PartitionFilters: [" in text and "PushedFilters: [" in text
    assert e.select_schema("zzzz AND asia")[0].warnings == ["term_not_found: zzzz"]
    assert e.select_schema("asia AND src3")[0].graphs == []


def test_index_and_scan_agree(spark, tiny):
    e = engine_for(spark, tiny)
    for rel, term in (("part", Term(("small",))), ("part", Term(("red", "plate"))), ("documents", Term(("the",))), ("events", Term(("5",)))):
        want = sorted(r.rid for r in e.catalog.base(rel).where(e.index.scan(rel, term)).select(e.catalog.rid(rel).alias("rid")).collect())
        assert sorted(r.rid for r in e.index.ids(rel, term).collect()) == want


def test_size_estimate(spark, small):
    e = engine_for(spark, small)
    hits = e.locate([Term(("small",))])
    from digest_engine.estimate import seed_size

    assert q_error(seed_size([hits[Term(("small",)), "part"]]), 541) < 1.02


def test_sql_surface(spark, tiny):
    d, names = sql(engine_for(spark, tiny), "DIGEST 'asia AND urgent' USING PROFILE tester BY progressive LIMIT 5", "v_")
    assert "v_orders" in names and spark.table("v_orders").count() == 5
    with pytest.raises(ValueError):
        sql(engine_for(spark, tiny), "SELECT 1")


def test_small_cases_by_hand(spark):
    """A null key joins nothing, equal rows share an id, a row tainted over one of two paths goes."""
    tables = {
        "a": spark.createDataFrame([(1, "red", 1), (2, "red", None), (3, "blue", 2)], "a_id int, a_text string, b_id int"),
        "b": spark.createDataFrame([(1, "green", 9), (2, "green bad", 9), (2, "green bad", 9)], "b_key int, b_text string, c_id int"),
        "c": spark.createDataFrame([(9, "x"), (8, None)], "c_key int, c_text string"),
    }
    rel = {"a": Relation("a", ("a_id",), ("a_id", "a_text", "b_id"), "a"), "b": Relation("b", ("b_key",), ("b_key", "b_text", "c_id"), "b"), "c": Relation("c", ("c_key",), ("c_key", "c_text"), "c")}
    joins = []
    for e in (JoinEdge("a", "b", ("b_id",), ("b_key",), 0.9), JoinEdge("b", "c", ("c_id",), ("c_key",), 0.8)):
        joins += [e, e.reversed()]
    engine = Engine.on(Catalog(spark, tables, SchemaGraph(rel, joins)))
    for m in METHODS:
        assert sizes(engine.digest("red AND green", method=m)) == {"a": 1, "b": 1, "c": 1}
        assert sizes(engine.digest("red", method=m)) == {"a": 2, "b": 1, "c": 1}
        # c is reached from the bad row, so it is out, as is what only it would bring
        assert sizes(engine.digest("green NOT bad", method=m)).get("c", 0) == 0
    assert engine.digest("green NOT nowhere").count() == engine.digest("green").count()


def test_flat_search_returns_single_rows(spark, tiny):
    rows = {(r.rel, r.rid) for r in engine_for(spark, tiny).flat("asia").collect()}
    assert ("region", "2") in rows and len({rel for rel, _ in rows}) == 1


def test_frequent_tokens_are_counted_not_posted(spark, tiny):
    """They took most of the index (2.4 GB of postings on 0.6 GB of tables); every lookup finds their rows all the same."""
    e = engine_for(spark, tiny)
    often = e.index.stats.groupBy("rel", "tok").agg(F.sum("df").alias("df")).collect()
    often = {(r.rel, r.tok) for r in often if r.df > 0.1 * e.index.sizes[r.rel]}
    assert ("lineitem", "f") in often and ("orders", "urgent") in often
    assert not often & {(r.rel, r.tok) for r in e.index.postings.select("rel", "tok").distinct().collect()}
    for rel, term in (("lineitem", Term(("f",))), ("nation", Term(("nation", "7"))), ("orders", Term(("not", "specified")))):
        want = sorted(r.rid for r in e.catalog.base(rel).where(e.index.scan(rel, term)).select(e.catalog.rid(rel).alias("rid")).collect())
        assert want and sorted(r.rid for r in e.index.ids(rel, term).collect()) == want


def test_statistics_count_a_repeated_row_id_once(spark):
    rows = [(1, "red red", "a"), (1, "red", "b"), (2, "red", "c"), (None, "red", "d"), (None, "blue", "e")]
    e = Engine.on(Catalog(spark, {"documents": spark.createDataFrame(rows, "doc_id long, text string, lang string")}))
    got = {(r.attr, r.tok): (r.occurrences, r.df) for r in e.index.stats.collect()}
    assert got["text", "red"] == (5, 3) and got["text", "blue"] == (1, 1)


def test_not_and_reach_keep_values_instead_of_row_ids(spark, tiny):
    from digest_engine.populate.common import Context
    from digest_engine.report import Report

    e = engine_for(spark, tiny)
    schema, hits = e.select_schema("urgent NOT promo", Constraints(max_relations=3))
    taint = Context(e.catalog, e.index, schema, hits, Constraints(max_relations=3), Report()).taint(schema.graphs[0])
    assert [x.cols for x in taint["lineitem"]] == [("l_partkey",)] and [x.cols for x in taint["orders"]] == [("o_orderkey",)]
    n = taint["lineitem"][0].keys
    assert n.count() == n.distinct().count() < e.catalog.tables["part"].count()
