from pyspark.sql import functions as F

from digest_engine.sources.tables import events_stream, read_table
from digest_engine.streaming import events as se


def folder(spark, tiny, tmp_path):
    df = spark.read.parquet(f"{tiny}/events.parquet")
    path = str(tmp_path / "events")
    df.orderBy("ts").coalesce(1).write.parquet(path)
    return df, path


def test_windows_match_the_batch(spark, tiny, tmp_path):
    df, path = folder(spark, tiny, tmp_path)
    got = se.run_all(se.window_hits(events_stream(spark, path), "1 hour", late="3650 days"), spark, "w1", "complete")
    want = df.groupBy(F.window(F.col("ts").cast("timestamp"), "1 hour"), "event_type").agg(F.count("*").alias("n"))
    assert got.select("window.start", "event_type", "n").exceptAll(want.select("window.start", "event_type", "n")).isEmpty()
    assert got.count() == want.count()


def test_index_upkeep_matches_the_batch(spark, tiny, tmp_path):
    df, path = folder(spark, tiny, tmp_path)
    q = se.keep_index(events_stream(spark, path), str(tmp_path / "ix"), str(tmp_path / "cp"))
    q.awaitTermination()
    got = spark.read.parquet(str(tmp_path / "ix")).select("attr", "rid", "tok")
    want = se.posting_rows(df).select("attr", "rid", "tok")
    assert got.exceptAll(want).isEmpty() and want.exceptAll(got).isEmpty()


def test_standing_query_and_state(spark, tiny, tmp_path):
    df, path = folder(spark, tiny, tmp_path)
    customers = spark.read.parquet(f"{tiny}/customer.parquet").where("c_mktsegment = 'BUILDING'").select("c_custkey")
    kinds = sorted(r[0] for r in df.select("event_type").distinct().collect())
    got = se.run_all(se.standing_query(events_stream(spark, path), [kinds[0]], customers), spark, "s1")
    assert got.count() == df.where(F.col("event_type") == kinds[0]).join(customers, F.col("user_id") == F.col("c_custkey"), "left_semi").count()
    both = se.run_all(se.users_with_all(events_stream(spark, path), kinds[:2]), spark, "s2")
    want = df.where(F.col("event_type").isin(kinds[:2])).groupBy("user_id").agg(F.count_distinct("event_type").alias("n")).where("n = 2")
    assert both.count() == want.count()
    assert se.run_all(se.without_repeats(events_stream(spark, path)), spark, "s3").count() == df.count()


def test_readers(spark, tiny, tmp_path):
    df = spark.read.parquet(f"{tiny}/nation.parquet")
    for kind in ("csv", "json", "orc"):
        path = str(tmp_path / kind)
        df.write.format(kind).save(path)
        assert read_table(spark, path, kind, df.schema).exceptAll(df).isEmpty()


def test_stream_stream_join(spark, tiny, tmp_path):
    df, path = folder(spark, tiny, tmp_path)
    kinds = sorted(r[0] for r in df.select("event_type").distinct().collect())
    one, two = (events_stream(spark, path).where(F.col("event_type") == k) for k in kinds[:2])
    got = se.run_all(se.pairs_within(one, two, 3600, "3650 days"), spark, "s4")
    a, b = (df.where(F.col("event_type") == k).withColumn("ts", F.col("ts").cast("timestamp")) for k in kinds[:2])
    want = a.alias("a").join(b.alias("b"), F.expr("a.user_id = b.user_id AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 3600 SECONDS"))
    assert got.count() == want.count()


def test_functions(spark, tiny):
    from digest_engine.functions.json_leaves import leaf, leaves
    from digest_engine.functions.text import tokens
    from digest_engine.functions.udf import tokens_udf

    row = spark.createDataFrame([('{"k": 69, "z": "Ab c"}',), ("{bad",), (None,)], "j string").select(leaf("j", "$.k", "int").alias("k"), leaves("j").alias("v")).collect()
    assert [(r.k, r.v) for r in row] == [(69, "69 Ab c"), (None, row[1].v), (None, None)]
    df = spark.read.parquet(f"{tiny}/part.parquet")
    assert df.where(tokens(F.col("p_name")) != tokens_udf("p_name")).isEmpty()
