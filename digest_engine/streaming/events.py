"""Streams around digests: index upkeep, standing queries, windowed hits, and a stateful AND over a user's events."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from digest_engine.functions.text import tokens
from digest_engine.index import BUCKETS, bucket_of


def posting_rows(events: DataFrame, relation: str = "events", key: str = "event_id", attributes: tuple[str, ...] = ("event_type", "props"), buckets: int = BUCKETS) -> DataFrame:
    """Postings of new rows; a row is whole within a micro-batch, so no state is needed."""
    fields = F.array(*[F.struct(F.lit(a).alias("attr"), tokens(F.col(a)).alias("toks")) for a in attributes])
    each = events.select(F.col(key).cast("string").alias("rid"), F.explode(fields).alias("f")).select("rid", "f.attr", F.posexplode("f.toks").alias("pos", "tok"))
    return each.groupBy("attr", "rid", "tok").agg(F.sort_array(F.collect_list("pos")).alias("positions")).select(bucket_of(F.col("tok"), buckets).alias("bucket"), "tok", F.lit(relation).alias("rel"), "attr", "rid", "positions")


def keep_index(events: DataFrame, path: str, checkpoint: str) -> StreamingQuery:
    """Append the postings of arriving rows. Each batch writes a folder of its own name, so a retried batch replaces itself."""

    def append(batch: DataFrame, number: int) -> None:
        posting_rows(batch).repartition("bucket").sortWithinPartitions("tok").write.mode("overwrite").parquet(f"{path}/batch={number}")

    return events.writeStream.foreachBatch(append).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def standing_query(events: DataFrame, words: list[str], customers: DataFrame) -> DataFrame:
    """New events that hold any of the words and belong to some customers: a stream-static semi-join."""
    toks = F.concat(tokens(F.col("event_type")), tokens(F.col("props")))
    return events.where(F.arrays_overlap(toks, F.array(*[F.lit(w) for w in words]))).join(customers, events["user_id"] == customers["c_custkey"], "left_semi")


def window_hits(events: DataFrame, size: str, slide: str | None = None, late: str = "1 hour") -> DataFrame:
    """Events by type in tumbling or sliding windows; rows later than the watermark are dropped."""
    return events.withWatermark("ts", late).groupBy(F.window("ts", size, slide), "event_type").agg(F.count("*").alias("n"))


def session_hits(events: DataFrame, gap: str, late: str = "1 hour") -> DataFrame:
    return events.withWatermark("ts", late).groupBy(F.session_window("ts", gap), "user_id").agg(F.count("*").alias("n"))


def without_repeats(events: DataFrame, late: str = "1 hour") -> DataFrame:
    return events.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"])


def users_with_all(events: DataFrame, types: list[str]) -> DataFrame:
    """user_id, event_id of the event at which a user has had every one of some event types: state is a bitmap a user."""
    bit = {t: 1 << i for i, t in enumerate(sorted(types))}
    full = (1 << len(bit)) - 1

    def step(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        (seen,) = state.get if state.exists else (0,)
        hit = None
        for pdf in batches:
            for r in pdf.sort_values(["ts", "event_id"]).itertuples():
                if seen != full:
                    seen |= bit.get(r.event_type, 0)
                    if seen == full:
                        hit = int(r.event_id)
        state.update((seen,))
        if hit is not None:
            yield pd.DataFrame({"user_id": [key[0]], "event_id": [hit]})

    return events.where(F.col("event_type").isin(*types)).groupBy("user_id").applyInPandasWithState(step, "user_id long, event_id long", "seen long", "append", GroupStateTimeout.NoTimeout)


def run_all(df: DataFrame, spark: SparkSession, name: str, mode: str = "append") -> DataFrame:
    """Run a stream over what is there into a memory table and return it: for tests and small looks."""
    q = df.writeStream.format("memory").queryName(name).outputMode(mode).trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.table(name)


def pairs_within(left: DataFrame, right: DataFrame, seconds: int, late: str = "1 hour") -> DataFrame:
    """A stream-stream join: events of two streams of one user, the right one at most some seconds after the left.
    Both watermarks and the interval bound the state."""
    a = left.withWatermark("ts", late).select(F.col("user_id").alias("l_user"), F.col("ts").alias("l_ts"), F.col("event_id").alias("l_event"))
    b = right.withWatermark("ts", late).select(F.col("user_id").alias("r_user"), F.col("ts").alias("r_ts"), F.col("event_id").alias("r_event"))
    near = F.expr(f"l_user = r_user AND r_ts >= l_ts AND r_ts <= l_ts + INTERVAL {int(seconds)} SECONDS")
    return a.join(b, near)
