"""Tokens as a table function for SQL."""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql.functions import udtf

from digest_engine.query.parser import tokens_of


@udtf(returnType="pos int, tok string")
class Tokens:
    def eval(self, text: str):
        for i, t in enumerate(tokens_of(text or "")):
            yield i, t


def register(spark: SparkSession) -> None:
    spark.udtf.register("digest_tokens", Tokens)
