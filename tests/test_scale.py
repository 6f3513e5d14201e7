import pytest
from pyspark.sql import functions as F

from digest_engine import index as ix
from digest_engine.catalog import Catalog
from digest_engine.constraints import Constraints
from digest_engine.engine import Engine, engine_for
from digest_engine.functions.text import holds, tokens
from digest_engine.plans.inspect import plan_text
from digest_engine.populate import sift


@pytest.fixture(scope="module")
def few(spark):
    """A relation with an attribute of few values (a token twice in one, nulls) and one of many."""
    values = ("Red plate, red", "blue", None, "", "green-PLATE")
    rows = [(i, values[i % 5] if i < 100 else "rare bird", f"name {i}", "en") for i in range(101)]
    return Catalog(spark, {"documents": spark.createDataFrame(rows, "doc_id long, text string, source string, lang string")})


def test_few_values_are_taken_apart_once_each(few):
    """Every row was split before: 570 task seconds for 36 million rows with five values."""
    rows, attrs = ix.measured_tables(few)
    assert rows == {"documents": 101} and attrs == {"documents": {"text", "lang"}}
    e = Engine.on(few)
    columns = ["tok", "rel", "attr", "occurrences", "df"]
    want = ix.term_stats(ix.all_postings(few))
    assert sorted(e.index.stats.select(columns).collect()) == sorted(want.select(columns).collect())
    columns = ["tok", "rel", "attr", "rid", "positions"]
    often = {r.tok for r in want.groupBy("tok").agg(F.sum("df").alias("df")).where("df > 10.1").collect()}
    want = ix.all_postings(few).where(~F.col("tok").isin(*often)).select(columns)
    assert sorted(e.index.postings.select(columns).collect()) == sorted(want.collect())
    assert "rare" not in often and e.index.postings.where("tok = 'rare'").count() == 1


def test_a_repeated_row_id_keeps_the_exact_counts(spark):
    c = Catalog(spark, {"documents": spark.createDataFrame([(i // 2, "red", "x") for i in range(40)], "doc_id long, text string, lang string")})
    assert ix.measured_tables(c)[1]["documents"] == {"text", "lang"}
    assert [(r.occurrences, r.df) for r in Engine.on(c).index.stats.where("tok = 'red'").collect()] == [(40, 20)]


def test_row_ids_of_many_columns(spark, tiny):
    """They are made from the values, without texts of numbers and times; nulls in different places differ."""
    e = engine_for(spark, tiny)
    made = plan_text(e.catalog.base("lineitem").select(e.catalog.rid("lineitem")))
    assert "md5" not in made and "as string" not in made
    n, distinct = e.catalog.row_id_report("lineitem")
    assert n == distinct
    cols = "l_orderkey long, l_linenumber int, l_partkey long, l_suppkey long, l_extendedprice double, l_shipdate timestamp_ntz"
    rows = [(None, 1, 5, 5, 1.0, None), (5, 1, None, 5, 1.0, None), (5, 1, 5, None, 1.0, None), (5, 1, 5, 5, None, None), (None, 1, 5, 5, 1.0, None)]
    assert Catalog(spark, {"lineitem": spark.createDataFrame(rows, cols)}).row_id_report("lineitem") == (5, 4)


def test_scans_take_apart_only_values_with_the_letters(spark):
    df = spark.createDataFrame([("F",), ("of f-g",), ("off",), (None,), ("",), ("f g",), ("g f",)], "a string")
    for toks in (("f",), ("f", "g"), ("off",)):
        spaced = F.concat(F.lit(" "), F.array_join(tokens(F.col("a")), " "), F.lit(" "))
        want = df.select(F.contains(spaced, F.lit(" " + " ".join(toks) + " "))).collect()
        assert df.select(holds([F.col("a")], toks)).collect() == want
    assert "lambda" not in plan_text(df.where(holds([F.col("a")], ("f",))))

def test_sifted_tables_give_the_same_rows(spark, tiny, monkeypatch):
    """Large tables were sent whole to every join: 3 GB for the columns shown of 36 million rows, a tenth of them wanted."""
    e = engine_for(spark, tiny)
    keys = lambda **how: sorted(map(tuple, e.digest("building AND f", Constraints(max_relations=4), **how).keys().select("rel", "key1", F.coalesce("key2", F.lit(-1)), "n").collect()))
    want = keys()
    monkeypatch.setattr(sift, "SIFT_FROM", 1)
    for method in ("per_tree", "progressive", "reduction"):
        assert keys(method=method, store=True) == want, method


def test_sifting_keeps_what_a_join_finds(spark):
    rows = spark.range(200_000).select(F.col("id").alias("a"), F.when(F.col("id") % 3 > 0, F.col("id")).alias("b"))
    keys = spark.range(0, 400_000, 100).select(F.col("id").alias("k"))
    for col in ("a", "b"):
        left = sift.sifted(rows, col, keys, "k")
        found = rows.join(keys, F.col(col) == F.col("k"), "left_semi")
        assert left.columns == rows.columns and found.exceptAll(left).isEmpty()
        assert found.count() <= left.count() < found.count() + 100
    assert sift.sifted(rows, "a", keys.select(F.col("k").cast("int")), "k").count() == 200_000
