"""Constraints on a digest: structural, by relevance, and on rows; stored as profiles and changed for a query."""

from __future__ import annotations

from dataclasses import dataclass, field, fields, replace

from pyspark.sql import DataFrame, SparkSession


@dataclass(frozen=True)
class Constraints:
    max_relations: int | None = None
    max_attributes: int | None = None
    max_path_joins: int | None = None
    min_path_weight: float = 0.0
    min_attr_weight: float = 0.0
    max_trees: int | None = None
    max_rows_per_relation: int | None = None
    max_rows_total: int | None = None
    #: extra filters by relation, as SQL
    row_filters: dict[str, str] = field(default_factory=dict)

    def override(self, **changes) -> Constraints:
        return replace(self, **changes)

    @staticmethod
    def profile(name: str) -> Constraints:
        return STORED[name]

    def as_df(self, spark: SparkSession) -> DataFrame:
        return spark.createDataFrame([(f.name, str(getattr(self, f.name))) for f in fields(self)], "field string, value string")


#: A tester wants a small database of the original shape; a browser wants what is relevant.
STORED = {
    "none": Constraints(),
    "tester": Constraints(max_relations=4, max_attributes=3, max_path_joins=3),
    "browser": Constraints(min_path_weight=0.3, min_attr_weight=0.5),
}
