"""Where digests and indexes go."""

from __future__ import annotations

from pyspark.sql import DataFrame

from digest_engine.populate.common import Digest


def write_digest(digest: Digest, path: str) -> None:
    """A folder of Parquet, one table a relation."""
    digest.write(path)


def drop_rows(df: DataFrame) -> None:
    """Run a plan fully and keep nothing: for timing."""
    df.write.format("noop").mode("overwrite").save()


def write_bucketed(df: DataFrame, table: str, buckets: int, *columns: str) -> None:
    """A table bucketed and sorted by join columns, so that joins on them need no shuffle."""
    df.write.bucketBy(buckets, *columns).sortBy(*columns).mode("overwrite").saveAsTable(table)
