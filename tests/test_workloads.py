from digest_engine import workloads as w
from digest_engine.engine import engine_for


def test_schema_selection_is_fast_and_complete(spark, tiny):
    e = engine_for(spark, tiny)
    assert all(r.seconds < 0.7 and r.trees for r in w.w1_schema_vs_size(e, (10, 50, 100)).collect())
    assert all(r.seconds < 0.7 for r in w.w2_schema_vs_seeds(e, (20,), (1, 5, 8)).collect())


def test_answers_shrink_with_seeds(spark, tiny):
    n = [r.tls for r in sorted(w.w4_answer_size(engine_for(spark, tiny), profiles=("sales",)).collect(), key=lambda r: r.irs)]
    assert n == sorted(n, reverse=True)


def test_disjoint_pair(spark, tiny):
    assert all(r.common_rows == 0 for r in w.w9_disjoint(engine_for(spark, tiny)).collect())


def test_named_queries_have_oracles():
    from digest_engine import queries as q

    assert set(q.oracle_sql()) <= set(q.queries())
    assert set(q.queries()) - set(q.oracle_sql()) == {"joins_executed", *q.TIMED}
