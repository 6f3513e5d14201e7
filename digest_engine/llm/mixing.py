"""Operator 8: mix sources to target weights by Pfair scheduling.

Each source's documents, in a fixed pseudo-random order, form blocks. With weight w the k-th block of a source is
released at floor(k / w) and due at ceil((k + 1) / w); each slot goes to the released block with the earliest deadline.
As the weights add up to one, every source is within less than one block of its share at any time. Weights are taken as
exact fractions, without rounding, so this holds however many blocks there are. The driver plans slot by slot from the
sources' counts alone; the plan is a number a block (BLOCK_ROWS rows), in rows of a period's blocks, broadcast to the
blocks. When a source runs out, the others go on with their weights scaled up (a new phase). No document is dropped or
repeated.

Rows are numbered within (source, bucket), buckets of about BUCKET_ROWS rows, plus a prefix sum over bucket counts, so
a source with a third of all rows is spread over many tasks. There are at most MAX_SOURCES sources; the plan goes
through the shared folder as Parquet, written PLAN_BLOCKS blocks at a time. Only SQL functions touch rows.

Defined cases: a null source is a source of its own; sources without a weight share what the others leave, or the mean
weight; rows with equal doc_id are ordered by text; repeated rows stay; an empty table gives no rows; other columns
are passed through.
"""

from __future__ import annotations

import heapq
import math
from collections.abc import Iterator
from fractions import Fraction

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from digest_engine.llm.common import shared_path

RESOLUTION = 1024
MAX_SOURCES = 256
BUCKET_ROWS = 1024
BLOCK_ROWS = 16
PLAN_BLOCKS = 1 << 20


def whole_shares(weights: list[float], period: int) -> list[int]:
    """Weights as whole slots of a period, at least one each: largest remainders first."""
    if len(weights) > period:
        raise ValueError("more sources than slots in a period")
    total = sum(weights)
    spare = period - len(weights)
    exact = [w / total * period for w in weights]
    out = [max(1, int(x)) for x in exact]
    order = sorted(range(len(out)), key=lambda i: (out[i] - exact[i], i))
    i = 0
    while sum(out) < period:
        out[order[i % len(order)]] += 1
        i += 1
    while sum(out) > period:
        k = max(range(len(out)), key=lambda i: (out[i] - exact[i] if out[i] > 1 else -spare - 2.0, out[i]))
        out[k] -= 1
    return out


def period_slots(shares: list[int]) -> list[list[int]]:
    """The slots of each source in one period: earliest deadline first among released blocks."""
    period = sum(shares)
    slots: list[list[int]] = [[] for _ in shares]
    waiting = [(0, s) for s in range(len(shares))]
    heapq.heapify(waiting)
    ready: list[tuple[int, int, int]] = []
    for t in range(period):
        while waiting and waiting[0][0] <= t:
            _, s = heapq.heappop(waiting)
            heapq.heappush(ready, (-(-(len(slots[s]) + 1) * period // shares[s]), -shares[s], s))
        _, _, s = heapq.heappop(ready)
        slots[s].append(t)
        if len(slots[s]) < shares[s]:
            heapq.heappush(waiting, (len(slots[s]) * period // shares[s], s))
    return slots


def exact_slots(blocks: list[int], weights: list[float]) -> Iterator[int]:
    """The source of each slot: earliest deadline first among released blocks, by exact weights."""
    whole = [Fraction(w) for w in weights]
    scale = math.lcm(*(w.denominator for w in whole)) if whole else 1
    part = [int(w * scale) for w in whole]
    left = list(blocks)
    live = [s for s, n in enumerate(left) if n]
    while live:
        total = sum(part[s] for s in live)
        waiting = [(0, s) for s in live]
        ready: list[tuple[int, int, int]] = []
        done = dict.fromkeys(live, 0)
        t = 0
        while True:
            while waiting and waiting[0][0] <= t:
                _, s = heapq.heappop(waiting)
                heapq.heappush(ready, (-(-(done[s] + 1) * total // part[s]), -part[s], s))
            s = heapq.heappop(ready)[2]
            yield s
            t += 1
            done[s] += 1
            left[s] -= 1
            if not left[s]:
                break
            heapq.heappush(waiting, (done[s] * total // part[s], s))
        live = [s for s in live if left[s]]


def stored_plan(spark: SparkSession, names: list, blocks: list[int], weights: list[float], period: int) -> DataFrame:
    """p_name, piece, slots: the slots of the blocks piece * period and on of each source."""
    schema = "p_name string, piece long, slots array<long>"
    path = shared_path(spark, "mixing_plan")

    def write(rows: list[tuple], mode: str = "append") -> None:
        # as an Arrow table: a list of rows goes through Python workers of its own, which stay in the executors
        columns = list(zip(*rows, strict=True)) or [(), (), ()]
        kinds = (pa.string(), pa.int64(), pa.list_(pa.int64()))
        arrow = pa.table([pa.array(c, k) for c, k in zip(columns, kinds, strict=True)], names=["p_name", "piece", "slots"])
        spark.createDataFrame(arrow, schema).write.mode(mode).parquet(path)

    write([], "errorifexists")
    held: list[list[int]] = [[] for _ in blocks]
    piece, rows, n = [0] * len(blocks), [], 0

    def put(s: int) -> None:
        rows.append((names[s], piece[s], held[s]))
        held[s] = []
        piece[s] += 1

    for t, s in enumerate(exact_slots(blocks, weights)):
        held[s].append(t)
        if len(held[s]) == period:
            put(s)
            n += period
            if n >= PLAN_BLOCKS:
                write(rows)
                rows, n = [], 0
    for s, x in enumerate(held):
        if x:
            put(s)
    if rows:
        write(rows)
    return spark.read.schema(schema).parquet(path)


def target_weights(counts: dict, given: dict | None, power: float) -> dict:
    """Weights by source: the given ones, else the size to a power; sources left out share the rest, or the mean."""
    if not given:
        return {s: float(n) ** power for s, n in counts.items()}
    named = {s: float(w) for s, w in given.items() if s in counts}
    others = [s for s in counts if s not in named]
    rest = 1.0 - sum(named.values())
    each = rest / len(others) if others and rest > 0 else sum(named.values()) / max(1, len(named)) or 1.0
    return named | dict.fromkeys(others, each)


def schedule(docs: DataFrame, weights: dict | None = None, power: float = 0.5, block_rows: int = BLOCK_ROWS, period: int = RESOLUTION) -> DataFrame:
    """docs with mix_block (number within the source), mix_slot (when the block runs) and mix_row (place in the block)."""
    counts = {r["source"]: r["n"] for r in docs.groupBy("source").agg(F.count("*").alias("n")).limit(MAX_SOURCES + 1).collect()}
    if len(counts) > MAX_SOURCES:
        raise ValueError(f"more than {MAX_SOURCES} sources")
    names = sorted(counts, key=lambda s: (s is None, s or ""))
    w = target_weights(counts, weights, power)
    spark = docs.sparkSession
    plan = stored_plan(spark, names, [-(-counts[s] // block_rows) for s in names], [w[s] for s in names], period)
    buckets = pa.table({"p_name": pa.array(names, pa.string()), "buckets": pa.array([-(-counts[s] // BUCKET_ROWS) for s in names], pa.int64())})
    small = spark.createDataFrame(buckets, "p_name string, buckets long")
    h = F.xxhash64("doc_id", "text")
    keyed = docs.join(F.broadcast(small), docs["source"].eqNullSafe(F.col("p_name"))).drop("p_name").withColumn("mix_h", h).withColumn("mix_bucket", F.pmod("mix_h", "buckets")).drop("buckets")
    sizes = keyed.groupBy("source", "mix_bucket").agg(F.count("*").alias("n"))
    before = sizes.select(F.col("source").alias("b_source"), F.col("mix_bucket").alias("b_bucket"), (F.sum("n").over(Window.partitionBy("source").orderBy("mix_bucket")) - F.col("n")).alias("before"))
    order = Window.partitionBy("source", "mix_bucket").orderBy("mix_h", "doc_id", "text")
    numbered = keyed.withColumn("mix_n", F.row_number().over(order))
    numbered = numbered.join(before, numbered["source"].eqNullSafe(F.col("b_source")) & (F.col("mix_bucket") == F.col("b_bucket"))).withColumn("mix_n", F.col("before") + F.col("mix_n") - 1).drop("before", "b_source", "b_bucket", "mix_h", "mix_bucket")
    placed = numbered.withColumn("mix_block", F.floor(F.col("mix_n") / block_rows).cast("long")).withColumn("mix_row", F.pmod("mix_n", F.lit(block_rows)).cast("int")).drop("mix_n")
    # a number a block: small beside the texts, so the plan goes to the rows
    placed = placed.join(F.broadcast(plan), placed["source"].eqNullSafe(F.col("p_name")) & (F.floor(F.col("mix_block") / period) == F.col("piece")))
    return placed.withColumn("mix_slot", F.element_at("slots", (F.col("mix_block") % period).cast("int") + 1)).drop("p_name", "piece", "slots")


def mixed(docs: DataFrame, **how) -> DataFrame:
    """The columns of docs, partitions and rows in the order of the schedule."""
    names = docs.columns
    return schedule(docs, **how).repartitionByRange("mix_slot", "mix_row").sortWithinPartitions("mix_slot", "mix_row").select(*names)
