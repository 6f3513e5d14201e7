import duckdb
import pytest

from digest_engine import queries, workloads
from digest_engine.catalog import Catalog


@pytest.mark.parametrize("name", ["graph_edges", "best_join_paths", "map_overlay"])
def test_graph_queries_equal_their_sql(spark, small, name):
    con = duckdb.connect()
    for t in ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "labels"):
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{small}/{t}.parquet'")
    got = sorted(map(tuple, queries.queries()[name](spark, small).collect()))
    want = sorted(con.execute(queries.oracle_sql()[name]).fetchall())
    assert [r[:-1] for r in got] == [r[:-1] for r in want]
    assert all(a[-1] == pytest.approx(b[-1], abs=2e-9) for a, b in zip(got, want, strict=True))


def test_weights_come_from_the_rows(spark):
    """Null and unmatched values join nothing; a link without a joining row is no edge."""
    tables = {
        "customer": spark.createDataFrame([(1, 7), (2, None), (3, 9), (4, 7)], "c_custkey long, c_nationkey long"),
        "nation": spark.createDataFrame([(7, 1), (8, 1), (None, 1)], "n_nationkey long, n_regionkey long"),
        "region": spark.createDataFrame([(2,)], "r_regionkey long"),
    }
    g = Catalog(spark, tables).measured()
    assert {(e.src, e.dst): round(e.weight, 9) for e in g.joins} == {("customer", "nation"): 0.4, ("nation", "customer"): round(0.55 / 3, 9)}


def test_schema_workload_reads_the_links(spark, tiny, monkeypatch):
    from digest_engine.engine import engine_for

    asked, measured = [], Catalog.measured
    monkeypatch.setattr(Catalog, "measured", lambda self: asked.append(1) or measured(self))
    rows = workloads.w2_schema_vs_seeds(engine_for(spark, tiny), (20,), (1, 5)).collect()
    assert asked and all(r.trees for r in rows)
