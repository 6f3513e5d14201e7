"""What a digest cost: times, counts of trees, relations, rows, joins and duplicates."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession


@dataclass
class Report:
    query: str = ""
    method: str = ""
    schema_s: float = 0.0
    population_s: float = 0.0
    trees: int = 0
    relations_per_tree: list[int] = field(default_factory=list)
    seeds_per_tree: list[int] = field(default_factory=list)
    database_relations: int = 0
    joins: int = 0
    selections: int = 0
    forced: int = 0
    deltas: int = 0
    #: (edge, sids, forced) of each join of the progressive method
    trace: list[tuple[str, list[int], bool]] = field(default_factory=list)
    estimates: dict[str, float] = field(default_factory=dict)
    rows: int | None = None
    duplicates: int | None = None
    warnings: list[str] = field(default_factory=list)

    @property
    def total_s(self) -> float:
        return self.schema_s + self.population_s

    @property
    def population_share(self) -> float:
        return self.population_s / self.total_s if self.total_s else 0.0

    def as_df(self, spark: SparkSession) -> DataFrame:
        row = (self.query, self.method, self.schema_s, self.population_s, self.total_s, self.population_share, self.trees, max(self.relations_per_tree, default=0), max(self.seeds_per_tree, default=0), self.database_relations, self.joins, self.selections, self.forced, self.deltas, self.rows, self.duplicates)
        return spark.createDataFrame([row], "query string, method string, schema_s double, population_s double, total_s double, population_share double, s int, rs int, irs int, db int, joins int, selections int, forced int, deltas int, tls long, duplicates long")
