"""The conventional answer for comparison: single rows that hold the terms, without joins or growth."""

from __future__ import annotations

from pyspark.sql import DataFrame

from digest_engine.engine import Engine


def flat_keyword_search(engine: Engine, query: str) -> DataFrame:
    """rel, rid of the rows that satisfy the query by themselves."""
    return engine.flat(query)
