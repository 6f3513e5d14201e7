"""The best path between all pairs of relations, as a table."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from digest_engine.graph import SchemaGraph


def best_paths(spark: SparkSession, graph: SchemaGraph, compose: str = "product") -> DataFrame:
    rows = [(a, b, w, h) for a in sorted(graph.relations) for b, (w, h) in sorted(graph.best_paths(a, compose).items()) if a != b]
    return spark.createDataFrame(rows, "src string, dst string, weight double, hops int")
