"""The database: tables by relation, row ids, links between tables and their profile."""

from __future__ import annotations

from collections.abc import Iterable
from dataclasses import replace

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from digest_engine.graph import PROFILES, SchemaGraph, graph_of

TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations")


class Catalog:
    def __init__(self, spark: SparkSession, tables: dict[str, DataFrame], graph: SchemaGraph | None = None, soft_links: bool = False):
        self.spark, self.tables = spark, tables
        self.graph = graph or graph_of({r: df.columns for r, df in tables.items()}, soft_links)

    @classmethod
    def from_dir(cls, spark: SparkSession, path: str, names: Iterable[str] = TABLES, **how) -> Catalog:
        """Parquet tables path/NAME.parquet; schemas come from the file footers."""
        return cls(spark, {n: spark.read.parquet(f"{path}/{n}.parquet") for n in names}, **how)

    @classmethod
    def from_views(cls, spark: SparkSession, names: Iterable[str], **how) -> Catalog:
        return cls(spark, {n: spark.table(n) for n in names}, **how)

    def under(self, profile: str | SchemaGraph) -> Catalog:
        """The same tables under another weight profile or graph."""
        graph = profile if isinstance(profile, SchemaGraph) else self.graph.with_weights(*PROFILES[profile])
        return Catalog(self.spark, self.tables, graph)

    def base(self, relation: str) -> DataFrame:
        return self.tables[self.graph.relations[relation].table or relation]

    def rid(self, relation: str) -> Column:
        """A row's id: its key, or for keys of many columns a 128-bit hash, as 64 bits collide at 10^12 rows. The hash is
        of the values as they are (texts of numbers and times cost more than the joins), with a bit for each null."""
        key = self.graph.relations[relation].key
        if len(key) == 1:
            return F.col(key[0]).cast("string")
        if len(key) == 2:
            return F.concat_ws("|", *[F.coalesce(F.col(c).cast("string"), F.lit("\x00")) for c in key])
        nulls = sum((F.col(c).isNull().cast("long") * (1 << i) for i, c in enumerate(key)), F.lit(0).cast("long"))
        there, back = ([F.col(c) for c in cols] for cols in (key, key[::-1]))
        return F.concat(F.hex(F.xxhash64(nulls, *there)), F.lit("-"), F.hex(F.xxhash64(*back, nulls)))

    def slim(self, relation: str, where: str | None = None) -> DataFrame:
        """rid and the join columns of a relation: what population moves; wide columns are attached last."""
        df = self.base(relation)
        if where:
            df = df.where(where)
        return df.select(self.rid(relation).alias("rid"), *self.graph.link_columns(relation))

    def text_attributes(self, relation: str, types: tuple[str, ...] = ("string",)) -> list[str]:
        return [c for c, t in self.base(relation).dtypes if t in types and c not in self.graph.relations[relation].key]

    def profile_links(self) -> DataFrame:
        """For each child-to-parent link: child rows, null keys, orphans and the largest number of children."""
        out = None
        for e in self.graph.joins:
            if e.dst_cols != self.graph.relations[e.dst].key or e.src_cols == self.graph.relations[e.src].key and e.src != "labels":
                continue
            child = self.base(e.src).select(F.col(e.src_cols[0]).alias("k"))
            parent = self.base(e.dst).select(F.col(e.dst_cols[0]).alias("p"), F.lit(1).alias("hit"))
            sizes = child.groupBy("k").agg(F.count("*").alias("n")).join(parent, F.col("k") == F.col("p"), "left")
            row = sizes.agg(F.sum("n").alias("rows"), F.coalesce(F.sum(F.when(F.col("k").isNull(), F.col("n"))), F.lit(0)).alias("nulls"), F.coalesce(F.sum(F.when(F.col("k").isNotNull() & F.col("hit").isNull(), F.col("n"))), F.lit(0)).alias("orphans"), F.max("n").alias("most")).select(F.lit(e.name).alias("link"), "*")
            out = row if out is None else out.unionByName(row)
        return out

    def linked_shares(self) -> dict[tuple[str, str], float]:
        """For each join edge between the tables the share of its source's rows that join some row of its target."""
        out = None
        for e in self.graph.joins:
            if (e.dst, e.src) > (e.src, e.dst):
                continue  # the reversed edge is counted with it
            sides = []
            for r, cols, n in ((e.src, e.src_cols, "n"), (e.dst, e.dst_cols, "m")):
                named = [F.col(c).alias(f"{n}__{i}") for i, c in enumerate(cols)]
                sides.append(self.base(r).select(*named).groupBy(*[f"{n}__{i}" for i in range(len(cols))]).agg(F.count("*").alias(n)))
            both = sides[0].join(sides[1], [F.col(f"n__{i}") == F.col(f"m__{i}") for i in range(len(e.src_cols))], "full_outer")
            hit = lambda n: F.coalesce(F.sum(F.when(F.col("n").isNotNull() & F.col("m").isNotNull(), F.col(n))) / F.sum(n), F.lit(0.0))
            row = both.agg(hit("n").alias("forth"), hit("m").alias("back")).select(F.lit(e.src).alias("src"), F.lit(e.dst).alias("dst"), "forth", "back")
            out = row if out is None else out.unionByName(row)
        found = out.collect() if out is not None else []  # a row a link
        return {(r.src, r.dst): r.forth for r in found} | {(r.dst, r.src): r.back for r in found}

    def measured(self) -> SchemaGraph:
        """The graph with each weight times the share of rows that the edge takes along; edges that take none are left out."""
        share, g = self.linked_shares(), self.graph
        joins = [replace(e, weight=e.weight * share[e.src, e.dst]) for e in g.joins if share[e.src, e.dst] > 0]
        return SchemaGraph(g.relations, joins, g.projections)

    def row_id_report(self, relation: str) -> tuple[int, int]:
        """Rows and distinct row ids of a relation."""
        r = self.base(relation).select(self.rid(relation).alias("rid")).agg(F.count("*"), F.count_distinct("rid")).first()
        return r[0], r[1]
