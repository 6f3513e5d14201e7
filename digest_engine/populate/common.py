"""What the population methods share: rows of relations, seeds, semi-joins, sid marks and the finished digest."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field
from itertools import product

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from digest_engine.catalog import Catalog
from digest_engine.constraints import Constraints
from digest_engine.estimate import seed_size
from digest_engine.graph import JoinEdge
from digest_engine.index import Index, TermHit
from digest_engine.populate import sift
from digest_engine.query.parser import Term
from digest_engine.report import Report
from digest_engine.schema.expand import DigestSchema, GrownGraph
from digest_engine.storage import cut, stored

MOST_BITS = 63
#: Joins after which the lineage of a state is cut.
CUT_EVERY = 6


class Marks:
    """Sets of sids on rows: a bitmap while they fit 63 bits, else an array."""

    def __init__(self, sids: int):
        self.bits = sids <= MOST_BITS

    def of(self, sids: set[int]) -> Column:
        if self.bits:
            return F.lit(sum(1 << s for s in sids)).cast("long")
        return F.array(*[F.lit(s) for s in sorted(sids)]).cast("array<int>")

    def merged(self, column: str = "sids") -> Column:
        if self.bits:
            return F.bit_or(column).alias(column)
        return F.array_sort(F.array_distinct(F.flatten(F.collect_set(column)))).alias(column)

    def within(self, sids: set[int], column: str = "sids") -> Column:
        """The part of a mark that lies in sids."""
        if self.bits:
            return F.col(column).bitwiseAND(self.of(sids))
        return F.array_intersect(F.col(column), self.of(sids))

    def any(self, column: str = "sids") -> Column:
        return F.col(column) != 0 if self.bits else F.size(column) > 0

    def has(self, sid: int, column: str = "sids") -> Column:
        return F.col(column).bitwiseAND(F.lit(1 << sid).cast("long")) != 0 if self.bits else F.array_contains(column, sid)


@dataclass(frozen=True)
class Reached:
    """Rows by what they match: those whose columns hold one of the stored values."""

    cols: tuple[str, ...]
    keys: DataFrame

    @staticmethod
    def values(rows: DataFrame, cols: tuple[str, ...]) -> DataFrame:
        """The distinct values of some columns, stored."""
        names = [f"v__{i}" for i in range(len(cols))]
        return stored(rows.select(*[F.col(c).alias(n) for c, n in zip(cols, names, strict=True)]).dropna().distinct(), "values")

    def among(self, rows: DataFrame, how: str = "left_semi") -> DataFrame:
        k = self.keys.select(*[F.col(c).alias(f"k__{i}") for i, c in enumerate(self.keys.columns)])
        on = [rows[c] == k[f"k__{i}"] for i, c in enumerate(self.cols)]
        return rows.join(k, on, how)


@dataclass
class Context:
    catalog: Catalog
    index: Index
    schema: DigestSchema
    hits: dict[tuple[Term, str], TermHit]
    constraints: Constraints
    report: Report
    and_mode: str = "joint"
    negation: str = "closure"
    #: whether the row ids of the answer are stored before tables are made from them and counted
    store: bool = False
    marks: Marks = field(init=False)
    _taint: dict[tuple, dict[str, list[Reached]]] = field(default_factory=dict)

    def __post_init__(self) -> None:
        self.marks = Marks(1 + max((g.sid for g in self.schema.graphs), default=0))

    def large(self, relation: str) -> bool:
        return self.index.sizes[self.catalog.graph.relations[relation].table or relation] >= sift.SIFT_FROM

    def sifted(self, relation: str, rows: DataFrame, cols: tuple[str, ...], keys: DataFrame, key_cols: tuple[str, ...]) -> DataFrame:
        """The rows of a large relation that may match some key, for a join that asks for the matching ones."""
        return sift.sifted(rows, cols[0], keys, key_cols[0]) if self.large(relation) else rows

    def slim(self, relation: str) -> DataFrame:
        return self.catalog.slim(relation, self.constraints.row_filters.get(relation))

    def taint_key(self, g: GrownGraph) -> tuple:
        """Graphs with one key lose the same rows: their NOT terms act along the same edges."""
        from digest_engine.populate.taint import scope_of

        if not g.negative:
            return ()
        edges, relations = scope_of(self, g)
        return tuple(sorted(edges)), tuple(sorted(relations)), tuple(g.negative)

    def taint(self, g: GrownGraph) -> dict[str, list[Reached]]:
        key = self.taint_key(g)
        if key not in self._taint:
            from digest_engine.populate.taint import tainted

            self._taint[key] = tainted(self, g)
        return self._taint[key]

    def rows(self, g: GrownGraph, relation: str) -> DataFrame:
        """rid and join columns of the rows a graph may use: all but the tainted."""
        return self._clean(g, relation, self.slim(relation))

    def seeds(self, g: GrownGraph, relation: str, terms: list[Term]) -> DataFrame:
        self.report.selections += 1
        return self._clean(g, relation, self.index.seed_rows(relation, terms, self.hits, self.constraints.row_filters.get(relation)))

    def _clean(self, g: GrownGraph, relation: str, df: DataFrame) -> DataFrame:
        for bad in self.taint(g).get(relation, ()):
            df = bad.among(df, "left_anti")
        return df


def assignments(g: GrownGraph) -> list[dict[str, list[Term]]]:
    """The ways to give each positive term one of the tree's seeds, such that every seed is needed by some term."""
    out = []
    spare = {r for t in g.negative for r in g.holders.get(t, ())}
    for choice in product(*[sorted(g.holders[t] & g.tree.seeds) for t in g.positive]):
        if g.tree.seeds - set(choice) <= spare:
            given: dict[str, list[Term]] = {}
            for t, r in zip(g.positive, choice, strict=True):
                given.setdefault(r, []).append(t)
            if given not in out:
                out.append(given)
    return out


def semi(rows: DataFrame, cols: tuple[str, ...], keys: DataFrame, key_cols: tuple[str, ...], how: str = "left_semi") -> DataFrame:
    """The rows whose columns match some key. The keys are made distinct first, so a hot key is one row."""
    k = keys.select(*[F.col(c).alias(f"k__{i}") for i, c in enumerate(key_cols)]).distinct()
    on = [rows[c] == k[f"k__{i}"] for i, c in enumerate(cols)]
    condition = on[0]
    for x in on[1:]:
        condition = condition & x
    return rows.join(k, condition, how)


def across(ctx: Context, rows: DataFrame, e: JoinEdge, source: DataFrame) -> DataFrame:
    """The rows of an edge's target that join the source."""
    ctx.report.joins += 1
    return semi(ctx.sifted(e.dst, rows, e.dst_cols, source, e.src_cols), e.dst_cols, source, e.src_cols)


def prefixed(df: DataFrame, name: str) -> DataFrame:
    return df.select(*[F.col(c).alias(f"{name}__{c}") for c in df.columns])


def joined(ctx: Context, left: DataFrame, left_name: str, left_cols: tuple[str, ...], right: DataFrame, name: str, cols: tuple[str, ...], how: str = "inner") -> DataFrame:
    ctx.report.joins += 1
    right = prefixed(right, name)
    condition = F.lit(True)
    for a, b in zip(left_cols, cols, strict=True):
        condition = condition & (F.col(f"{left_name}__{a}") == F.col(f"{name}__{b}"))
    return left.join(right, condition, how)


def core_join(ctx: Context, g: GrownGraph, given: dict[str, list[Term]]) -> tuple[DataFrame, list[str]]:
    """The joint rows of a seed tree's core, for one assignment of terms; its relations. It starts from the smallest
    seed, so what the joins on the way send is bound by it."""
    start, edges = g.core()
    start = min(given, key=lambda r: (seed_size([ctx.hits[t, r] for t in given[r]]), r), default=start)
    source = lambda r: ctx.seeds(g, r, given[r]) if r in given else ctx.rows(g, r)
    wide, inside, rest = prefixed(source(start), start), [start], list(edges)
    while rest:
        e = next(e for e in rest if e.src in inside or e.dst in inside)
        rest.remove(e)
        e = e if e.src in inside else e.reversed()
        right = source(e.dst)
        if ctx.large(e.dst):
            # what the join asks for is read twice
            wide = stored(wide, "joint") if len(inside) > 1 else wide
            right = ctx.sifted(e.dst, right, e.dst_cols, wide, tuple(f"{e.src}__{c}" for c in e.src_cols))
        wide = joined(ctx, wide, e.src, e.src_cols, right, e.dst, e.dst_cols)
        inside.append(e.dst)
    return wide, inside


def unprefixed(wide: DataFrame, name: str) -> DataFrame:
    cols = [c for c in wide.columns if c.startswith(f"{name}__")]
    return wide.select(*[F.col(c).alias(c.removeprefix(f"{name}__")) for c in cols])


class States:
    """For each relation the rows found so far (rid, join columns, sids); a row found again only gets more sids."""

    def __init__(self, ctx: Context):
        self.ctx, self.of, self.depth = ctx, {}, {}

    def add(self, relation: str, rows: DataFrame) -> None:
        """rows: rid, join columns, sids."""
        old = self.of.get(relation)
        both = rows if old is None else old.unionByName(rows)
        keys = [c for c in both.columns if c != "sids"]
        merged = both.groupBy(*keys).agg(self.ctx.marks.merged())
        self.depth[relation] = self.depth.get(relation, 0) + 1
        if self.depth[relation] % CUT_EVERY == 0:
            merged = cut(merged)
        self.of[relation] = merged

    def mark(self, relation: str, rows: DataFrame, sid: int) -> None:
        self.add(relation, rows.withColumn("sids", self.ctx.marks.of({sid})))


def reached_by_each_term(ctx: Context, g: GrownGraph) -> dict[str, DataFrame]:
    """Rows that every positive term reaches on its own, along paths of the grown graph."""
    from digest_engine.populate.taint import spread

    found: dict[str, list[list[Reached]]] = {}
    for t in g.positive:
        starts = {r: ctx.seeds(g, r, [t]) for r in g.relations if (t, r) in ctx.hits}
        for r, reached in spread(ctx, g.edges, starts, lambda r: ctx.rows(g, r)).items():
            found.setdefault(r, []).append(reached)
    out = {}
    for r, terms in found.items():
        if len(terms) < len(g.positive):
            out[r] = ctx.slim(r).where(F.lit(False))
            continue
        rows = ctx.rows(g, r)
        # few values first: what they leave is sent to the others
        for reached in sorted(terms, key=lambda reached: sum(x.keys.count() for x in reached)):
            rows = reached[0].among(rows) if len(reached) == 1 else any_of(rows, reached)
        out[r] = rows
    return out


def any_of(rows: DataFrame, reached: list[Reached]) -> DataFrame:
    """The rows that match one of several conditions; values are distinct, so no row is doubled."""
    columns, hit = rows.columns, F.lit(False)
    for i, x in enumerate(reached):
        k = x.keys.select(*[F.col(c).alias(f"k{i}__{j}") for j, c in enumerate(x.keys.columns)], F.lit(True).alias(f"hit__{i}"))
        rows = rows.join(k, [F.col(c) == F.col(f"k{i}__{j}") for j, c in enumerate(x.cols)], "left")
        hit = hit | F.coalesce(F.col(f"hit__{i}"), F.lit(False))
    return rows.where(hit).select(*columns)


@dataclass
class Digest:
    """The answer: rows by relation (rid, sids), and tables with the shown columns, all planned lazily."""

    schema: DigestSchema
    rids: dict[str, DataFrame]
    tables: dict[str, DataFrame]
    report: Report
    catalog: Catalog

    def keys(self) -> DataFrame:
        """rel, key1, key2, n of all rows: business keys and how many rows have them."""
        out = None
        for r in sorted(self.tables):
            key = self.catalog.graph.relations[r].key
            cols = [F.col(key[0]).cast("long").alias("key1"), (F.col(key[1]).cast("long") if len(key) > 1 else F.lit(None).cast("long")).alias("key2")]
            part = self.tables[r].groupBy(*cols).agg(F.count("*").alias("n")).select(F.lit(r).alias("rel"), "key1", "key2", "n")
            out = part if out is None else out.unionByName(part)
        return out if out is not None else self.catalog.spark.createDataFrame([], "rel string, key1 long, key2 long, n long")

    def sizes(self) -> DataFrame:
        out = None
        for r in sorted(self.rids):
            part = self.rids[r].agg(F.count("*").alias("n")).select(F.lit(r).alias("rel"), "n")
            out = part if out is None else out.unionByName(part)
        return out if out is not None else self.catalog.spark.createDataFrame([], "rel string, n long")

    def count(self) -> int:
        """Rows of the digest; kept in the report."""
        self.report.rows = sum(r.n for r in self.sizes().collect())  # a row a relation
        return self.report.rows

    def write(self, path: str) -> None:
        for r, df in self.tables.items():
            df.write.parquet(f"{path}/{r}")

    def register(self, prefix: str = "digest_") -> list[str]:
        for r, df in self.tables.items():
            df.createOrReplaceTempView(f"{prefix}{r}")
        return [f"{prefix}{r}" for r in self.tables]


def finish(ctx: Context, found: dict[str, DataFrame]) -> Digest:
    """Apply row caps and attach the shown columns; base tables are read here, for surviving rows only."""
    from digest_engine.populate.caps import capped

    rids = capped(ctx, {r: df.select("rid", "sids") for r, df in found.items()})
    if ctx.store:
        rids = {r: stored(df, "answer") for r, df in rids.items()}
    tables = {}
    for r, df in rids.items():
        node = ctx.catalog.graph.relations[r]
        shown = dict.fromkeys((*node.key, *ctx.catalog.graph.link_columns(r), *ctx.schema.attributes[r]))
        base = ctx.catalog.base(r)
        if r in ctx.constraints.row_filters:
            base = base.where(ctx.constraints.row_filters[r])
        with_rid = base.select(ctx.catalog.rid(r).alias("rid__"), *shown)
        if ctx.store:
            with_rid = ctx.sifted(r, with_rid, ("rid__",), df, ("rid",))
        tables[r] = with_rid.join(df, with_rid["rid__"] == df["rid"]).drop("rid__", "rid")
    return Digest(ctx.schema, rids, tables, ctx.report, ctx.catalog)


Method = Callable[[Context], Digest]
