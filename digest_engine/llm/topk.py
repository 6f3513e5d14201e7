"""Operator 10: exact top-k inner products by branch and bound over a vertical layout.

Vectors are cut into blocks of rows and stored dimension by dimension (a column-major matrix a block). A task takes a
block of queries and a block of candidates, adds the score up a few dimensions at a time, and after each step drops
the candidates whose score so far plus the most that the remaining dimensions can add (the product of both remaining
norms) stays below the k-th best lower bound; survivors are compacted when they are few. Scores are integers, so the
result is exact and ties go to the smaller id.

Queries and candidates meet as (query block, candidate block) work items, never as pairs of rows; each item returns at
most k rows a query, and a second round keeps the k best of all items.

Defined cases: vectors that are null or hold null or non-finite components take no part; shorter vectors count as
filled with zeros; repeated ids are separate candidates, and a query's own id is never its candidate; repeated query
ids are answered once (the smallest vector); an empty table gives no rows; other columns are ignored.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

BLOCK_SCHEMA = "salt int, ids binary, dims int, data binary"
HITS = "query_id long, vec_id long, score long"
#: Copies of each query block; they spread the work on one query block over as many keys.
SALTS = 32


def quantised(vectors: DataFrame, id_col: str = "vec_id", vec_col: str = "embedding", scale: int = 1024) -> DataFrame:
    """vec_id and q, each component x as floor(scale * x); unusable vectors are left out."""
    x = F.transform(F.col(vec_col), lambda v: v.cast("double"))
    usable = F.col(vec_col).isNotNull() & ~F.exists(x, lambda v: F.coalesce(F.isnan(v) | v.isNull() | (F.abs(v) == float("inf")), F.lit(True)))
    return vectors.where(usable & F.col(id_col).isNotNull()).select(F.col(id_col).cast("long").alias("vec_id"), F.transform(x, lambda v: F.floor(v * F.lit(scale)).cast("long")).alias("q"))


def _matrix(vectors: list) -> tuple[int, bytes]:
    """A dimension-major matrix of int64."""
    dims = max(map(len, vectors), default=0)
    m = np.zeros((dims, len(vectors)), dtype=np.int64)
    for k, v in enumerate(vectors):
        m[: len(v), k] = v
    return dims, m.tobytes()


def _blocks(rows: int):
    """Rows (vec_id, q) as dimension-major blocks, each with a salt."""

    def run(batches):
        for batch in batches:
            for a in range(0, batch.num_rows, rows):
                part = batch.slice(a, rows)
                ids = np.array(part.column(0).to_pylist(), dtype=np.int64)
                dims, data = _matrix(part.column(1).to_pylist())
                yield pa.RecordBatch.from_arrays([pa.array([int(ids[0]) * 2654435761 % 2**32 % SALTS], pa.int32()), pa.array([ids.tobytes()], pa.binary()), pa.array([dims], pa.int32()), pa.array([data], pa.binary())], names=["salt", "ids", "dims", "data"])

    return run


def _as_matrix(data: bytes, dims: int, rows: int) -> np.ndarray:
    return np.frombuffer(data, np.int64).reshape(dims, rows)


def search_block(query_ids: np.ndarray, q: np.ndarray, ids: np.ndarray, c: np.ndarray, k: int, step: int = 8) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """The k best of one block for each query: query ids, candidate ids, scores. q and c are dimensions x rows."""
    dims = max(len(q), len(c))
    q = np.vstack([q, np.zeros((dims - len(q), q.shape[1]), np.int64)])
    c = np.vstack([c, np.zeros((dims - len(c), c.shape[1]), np.int64)])
    # float64 products are exact below 2^53; wider values take the integer path
    top = float(np.abs(q).max(initial=0)) * float(np.abs(c).max(initial=0)) * max(dims, 1)
    kind = np.float64 if top < 2**53 else np.int64
    q, c = q.astype(kind), c.astype(kind)
    # the dimensions with most mass first, so that little is left to bound
    order = np.argsort(-(np.square(q.astype(float)).sum(1) * np.square(c.astype(float)).sum(1)), kind="stable")
    q, c = q[order], c[order]
    left_q = np.sqrt(np.cumsum(np.square(q[::-1].astype(float)), axis=0))[::-1]
    left_c = np.sqrt(np.cumsum(np.square(c[::-1].astype(float)), axis=0))[::-1]
    out: list[tuple[np.ndarray, np.ndarray, np.ndarray]] = []
    first = min(step * 2, dims)
    begun = q[:first].T @ c[:first]
    for i, own in enumerate(query_ids):
        keep = np.flatnonzero(ids != own)
        score, d = begun[i, keep], first
        while d < dims and len(keep) > k:
            room = left_q[d, i] * left_c[d, keep] * (1 + 1e-9) + 1
            floor = np.partition(score - room, len(keep) - k)[len(keep) - k]
            alive = score + room >= floor
            if alive.sum() * 4 < len(keep) * 3:
                keep, score = keep[alive], score[alive]
            e = min(d + step, dims)
            score = score + q[d:e, i] @ c[d:e, keep]
            d = e
        if d < dims:
            score = score + q[d:, i] @ c[d:, keep]
        best = np.lexsort((ids[keep], -score))[:k]
        out.append((np.full(len(best), own), ids[keep[best]], score[best].astype(np.int64)))
    return tuple(np.concatenate(x) for x in zip(*out, strict=True)) if out else (np.zeros(0, np.int64),) * 3


def top_k(candidates: DataFrame, queries: DataFrame, k: int = 10, query_rows: int = 256, candidate_rows: int = 4096) -> DataFrame:
    """query_id, rank, vec_id, score: each query's k best candidates other than itself. Both are (vec_id, q)."""
    spark = candidates.sparkSession
    tasks = int(spark.conf.get("spark.sql.shuffle.partitions"))
    queries = queries.groupBy("vec_id").agg(F.min("q").alias("q"))
    groups = max(1, -(-queries.count() // query_rows))
    qb = queries.groupBy(F.pmod(F.xxhash64("vec_id"), F.lit(groups)).cast("int").alias("qb")).agg(F.collect_list("vec_id").alias("q_ids"), F.collect_list("q").alias("qs"))
    qb = qb.withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))))
    cb = candidates.repartition(tasks, "vec_id").mapInArrow(_blocks(candidate_rows), BLOCK_SCHEMA)
    # a work item is a block of the stated query set and a block of rows
    items = cb.withColumn("qb", F.explode(F.sequence(F.lit(0), F.lit(groups - 1)))).join(qb, ["qb", "salt"])

    def work(batches):
        for batch in batches:
            for r in batch.to_pylist():
                q_ids, ids = np.array(r["q_ids"], dtype=np.int64), np.frombuffer(r["ids"], np.int64)
                q_dims, q_data = _matrix(r["qs"])
                found = search_block(q_ids, _as_matrix(q_data, q_dims, len(q_ids)), ids, _as_matrix(r["data"], r["dims"], len(ids)), k)
                yield pa.RecordBatch.from_arrays([pa.array(x) for x in found], names=["query_id", "vec_id", "score"])

    hits = items.select("q_ids", "qs", "ids", "dims", "data").mapInArrow(work, HITS)
    best = hits.groupBy("query_id").agg(F.slice(F.sort_array(F.collect_list(F.struct((-F.col("score")).alias("s"), F.col("vec_id")))), 1, k).alias("b"))
    return best.select("query_id", F.posexplode("b").alias("p", "h")).select("query_id", (F.col("p") + 1).cast("int").alias("rank"), F.col("h.vec_id").alias("vec_id"), (-F.col("h.s")).alias("score"))
