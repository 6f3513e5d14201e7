"""Python workers serve all stages of the pipeline, so what each takes at its peak and keeps counts."""

import random
import tracemalloc

import numpy as np
import pyarrow as pa
import pyspark

from digest_engine.llm import decontaminate, mixing, quality_lm, token_ids
from digest_engine.llm.queries import tokenizer_path


def words(rng, n, vocabulary):
    return " ".join(f"w{rng.randrange(vocabulary)}" for _ in range(n))


def peak_mb(run):
    run()  # imports and caches
    tracemalloc.start()
    run()
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    return peak / 1e6


class Task:
    get = classmethod(lambda cls: cls)
    partitionId = staticmethod(lambda: 1)


def test_dealing_a_slice_takes_little(monkeypatch):
    monkeypatch.setattr(pyspark, "TaskContext", Task)
    rng = random.Random(1)
    texts = [words(rng, 2000, 20_000) for _ in range(200)]
    batch = pa.table({"row": pa.array(range(200), pa.int64()), "text": pa.array(texts)}).to_batches()[0]
    none = np.zeros(0, np.uint64)
    tokens = sum(len(t.split()) + 1 for t in texts)
    score = lambda turn: peak_mb(lambda: list(quality_lm._score_slices(16, 40, none, np.zeros(0), turn, 2)(iter([batch]))))
    assert max(score(0), score(1)) * 1e6 < 75 * tokens
    assert peak_mb(lambda: list(quality_lm._train_slices(16, 40, none)(iter([batch])))) * 1e6 < 75 * tokens


def test_windows_are_scored_within_a_bound_of_postings(monkeypatch):
    """The same windows whatever the bound, and no more work arrays than it allows."""
    rng = random.Random(2)
    index = decontaminate.Index([(i, words(rng, 40, 60)) for i in range(200)])
    texts = [words(rng, 1500, 60) for _ in range(40)]
    lengths = np.array([len(decontaminate.terms_of(t)) for t in texts])
    counts = np.where(lengths > 0, np.maximum(1, -(-(lengths - 32) // 32)), 0)
    ids = np.array([index.term.get(x, -1) for t in texts for x in decontaminate.terms_of(t)])
    doc, at = np.repeat(np.arange(len(texts)), lengths), np.concatenate([np.arange(n) for n in lengths])
    find = lambda: decontaminate.promising(index, ids, doc, at, counts, 64, 0.6, np.zeros(len(index.term), bool)).tolist()
    whole = find()
    monkeypatch.setattr(decontaminate, "CELLS", 1 << 16)
    assert find() == whole
    assert peak_mb(find) < 12


def test_tokens_leave_no_words_behind(spark, tmp_path):
    docs = spark.createDataFrame([(k, f"alpha beta gamma{k}") for k in range(20)], "doc_id long, text string").coalesce(1)
    path = str(tmp_path / "files")
    token_ids.write_token_files(token_ids.in_id_order(docs), path, tokenizer_path())
    segments = token_ids.read_token_files(spark, path)
    kept = token_ids.document_digests(segments).orderBy("doc_id").collect()
    token_ids._ENCODERS["x"] = None
    row = segments.select("doc_ids", "doc_lens", "n_ids", "offsets", "words", "start").toArrow().to_batches()
    got = [r for b in token_ids._digest_and_forget(iter(row)) for r in b.to_pylist()]
    assert not token_ids._ENCODERS
    assert sorted(tuple(r.values()) for r in got) == [tuple(r) for r in kept]
    assert token_ids.document_digests(segments, keep=False).orderBy("doc_id").collect() == kept


def test_the_plan_of_a_mix_starts_no_python(spark):
    """Rows sent as a list pass through Python workers of their own."""
    plan = mixing.stored_plan(spark, ["a", None], [5, 3], [1.0, 2.0], 2)
    rows = {(r.p_name, r.piece): r.slots for r in plan.collect()}
    assert sorted(x for s in rows.values() for x in s) == list(range(8))
    assert {k[0] for k in rows} == {"a", None}
    assert mixing.stored_plan(spark, [], [], [], 2).count() == 0
    made = []
    real = type(spark.sparkContext).parallelize
    try:
        type(spark.sparkContext).parallelize = lambda self, *a, **b: made.append(a) or real(self, *a, **b)
        mixing.stored_plan(spark, ["a"], [5], [1.0], 2)
        mixing.mixed(spark.createDataFrame(pa.table({"doc_id": [1, 2], "text": ["a", "b"], "source": ["s", None]})))
    finally:
        type(spark.sparkContext).parallelize = real
    assert not made
