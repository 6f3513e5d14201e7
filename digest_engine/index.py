"""The inverted index: which rows hold a token, with positions, and how often each attribute holds it.

postings(bucket, tok, rel, attr, rid, positions) are written by bucket of the token's hash and sorted by token, so a
lookup reads a few files of one partition. stats(bucket, tok, rel, attr, occurrences, df) answers where terms are
without touching rows; relation sizes are kept beside it.

Tokens in over SCAN_SHARE of a relation's rows are counted but not posted: seeds find their rows by a scan anyway, and
the other lookups (row ids, phrases) make their postings from the table when they are asked for.

Attributes of few distinct values, as a first pass over the tables counts them, are taken apart value by value instead of
row by row.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from digest_engine.catalog import Catalog
from digest_engine.functions.text import holds, tokens, without_tags
from digest_engine.populate import sift
from digest_engine.query.parser import Term
from digest_engine.storage import shared_path, stored

BUCKETS = 64
POSTINGS = "tok string, rel string, attr string, rid string, positions array<int>, bucket int"
STATS = "tok string, rel string, attr string, occurrences long, df long, bucket int"
#: Above this share of a relation's rows, a scan with a predicate replaces the lookup of row ids.
SCAN_SHARE = 0.1
#: An attribute has few values up to this number and share of its relation's rows, none of them longer.
FEW_VALUES, FEW_SHARE, FEW_LENGTH = 20_000, 0.1, 1_000


@dataclass(frozen=True)
class TermHit:
    """A relation that holds a term: (attribute, occurrences, rows) of each attribute; the relation's rows."""

    term: Term
    relation: str
    attributes: tuple[tuple[str, int, int], ...]
    rows: int

    @property
    def df(self) -> int:
        return sum(n for _, _, n in self.attributes)


def bucket_of(token: Column, buckets: int) -> Column:
    return F.pmod(F.xxhash64(token), F.lit(buckets)).cast("int")


def _toks(attr: str, value: Column, strip_html: bool) -> Column:
    return tokens(without_tags(value) if strip_html and attr == "html" else value)


def _fields(catalog: Catalog, relation: str, types: tuple[str, ...], strip_html: bool, few: frozenset[str] = frozenset()) -> Column | None:
    """The text attributes of a row, but for those of few values: an array of (attr, toks)."""
    attrs = [a for a in catalog.text_attributes(relation, types) if a not in few]
    return F.array(*[F.struct(F.lit(a).alias("attr"), _toks(a, F.col(a), strip_html).alias("toks")) for a in attrs]) if attrs else None


def postings(catalog: Catalog, relation: str, types: tuple[str, ...] = ("string",), strip_html: bool = False, buckets: int = BUCKETS, skip: DataFrame | None = None, only: set[str] | None = None, few: frozenset[str] = frozenset()) -> DataFrame | None:
    """The postings of a relation; without the tokens of skip (tok), or of some tokens only; without the attributes in few."""
    fields = _fields(catalog, relation, types, strip_html, few)
    if fields is None:
        return None
    key = catalog.graph.relations[relation].key
    each = catalog.base(relation).select(*key, F.explode(fields).alias("f")).select(*key, "f.attr", F.posexplode("f.toks").alias("pos", "tok"))
    if skip is not None:
        each = each.join(F.broadcast(skip), "tok", "left_anti")
    if only is not None:
        each = each.where(F.col("tok").isin(*sorted(only)))
    each = each.select(catalog.rid(relation).alias("rid"), "attr", "pos", "tok")
    grouped = each.groupBy("attr", "rid", "tok").agg(F.sort_array(F.collect_list("pos")).alias("positions"))
    return grouped.select(bucket_of(F.col("tok"), buckets).alias("bucket"), "tok", F.lit(relation).alias("rel"), "attr", "rid", "positions")


def all_postings(catalog: Catalog, relations: list[str] | None = None, **how) -> DataFrame:
    out = None
    for r in relations or sorted(catalog.tables):
        p = postings(catalog, r, **how)
        if p is not None:
            out = p if out is None else out.unionByName(p)
    return out


def term_stats(posted: DataFrame) -> DataFrame:
    return posted.groupBy("bucket", "tok", "rel", "attr").agg(F.sum(F.size("positions")).cast("long").alias("occurrences"), F.count("*").alias("df"))


def values_of(catalog: Catalog, relation: str, attr: str) -> DataFrame:
    """rel, attr, value, n: how many rows have each value of an attribute."""
    return catalog.base(relation).where(F.col(attr).isNotNull()).groupBy(F.col(attr).alias("value")).agg(F.count("*").alias("n")).select(F.lit(relation).alias("rel"), F.lit(attr).alias("attr"), "value", "n")


def value_stats(values: DataFrame, relation: str, attr: str, strip_html: bool = False, buckets: int = BUCKETS, **_) -> DataFrame:
    """term_stats of an attribute of a relation in which no row id repeats, from its values."""
    each = values.where((F.col("rel") == relation) & (F.col("attr") == attr)).select("value", "n", F.explode(_toks(attr, F.col("value"), strip_html)).alias("tok"))
    held = each.groupBy("value", "n", "tok").agg(F.count("*").alias("times")).groupBy("tok").agg(F.sum(F.col("times") * F.col("n")).alias("occurrences"), F.sum("n").alias("df"))
    return held.select(bucket_of(F.col("tok"), buckets).alias("bucket"), "tok", F.lit(relation).alias("rel"), F.lit(attr).alias("attr"), "occurrences", "df")


def value_postings(catalog: Catalog, values: DataFrame, relation: str, attr: str, skip: DataFrame, strip_html: bool = False, buckets: int = BUCKETS, **_) -> DataFrame:
    """The postings of an attribute of a relation in which no row id repeats: those of its values, sent to the rows."""
    each = values.where((F.col("rel") == relation) & (F.col("attr") == attr)).select("value", F.posexplode(_toks(attr, F.col("value"), strip_html)).alias("pos", "tok")).join(F.broadcast(skip), "tok", "left_anti")
    held = each.groupBy("value", "tok").agg(F.sort_array(F.collect_list("pos")).alias("positions"))
    base = catalog.base(relation).select(*catalog.graph.relations[relation].key, F.col(attr).alias("value__"))
    rows = base.join(F.broadcast(held), F.col("value__") == F.col("value"))
    return rows.select(bucket_of(F.col("tok"), buckets).alias("bucket"), "tok", F.lit(relation).alias("rel"), F.lit(attr).alias("attr"), catalog.rid(relation).alias("rid"), "positions")


def row_stats(catalog: Catalog, relation: str, types: tuple[str, ...] = ("string",), strip_html: bool = False, buckets: int = BUCKETS, few: frozenset[str] = frozenset()) -> DataFrame | None:
    """term_stats of a relation in which no row id repeats: counted row by row, so no row is sent; without the attributes in few."""
    fields = _fields(catalog, relation, types, strip_html, few)
    if fields is None:
        return None
    count = lambda toks, times, rows: F.transform(toks, lambda t: F.struct(t.alias("tok"), F.lit(times).cast("long").alias("times"), F.lit(rows).cast("long").alias("rows")))
    each = catalog.base(relation).select(F.explode(fields).alias("f")).select("f.attr", F.explode(F.concat(count(F.col("f.toks"), 1, 0), count(F.array_distinct("f.toks"), 0, 1))).alias("t"))
    grouped = each.groupBy("attr", "t.tok").agg(F.sum("t.times").alias("occurrences"), F.sum("t.rows").alias("df"))
    return grouped.select(bucket_of(F.col("tok"), buckets).alias("bucket"), "tok", F.lit(relation).alias("rel"), "attr", "occurrences", "df")


def with_repeated_ids(catalog: Catalog, relations: list[str]) -> set[str]:
    """The relations in which a row id may repeat: a 64-bit hash of the key does."""
    keys = None
    for r in relations:
        k = catalog.base(r).select(F.lit(r).alias("rel"), F.xxhash64(*catalog.graph.relations[r].key).alias("h"))
        keys = k if keys is None else keys.unionByName(k)
    return set() if keys is None else {r[0] for r in keys.groupBy("rel", "h").agg(F.count("*").alias("n")).where("n > 1").select("rel").distinct().collect()}


def measured_tables(catalog: Catalog, types: tuple[str, ...] = ("string",)) -> tuple[dict[str, int], dict[str, frozenset[str]]]:
    """The rows of each relation, and its attributes of few values."""
    parts = []
    for r in sorted(catalog.tables):
        each = [F.struct(F.lit(a).alias("attr"), F.approx_count_distinct(a).alias("values"), F.max(F.length(a)).alias("longest")) for a in catalog.text_attributes(r, types)]
        parts.append(catalog.base(r).agg(F.count("*").alias("n"), (F.array(*each) if each else F.lit(None).cast("array<struct<attr:string,values:bigint,longest:int>>")).alias("attrs")).select(F.lit(r).alias("rel"), "n", "attrs"))
    rows = united(parts).collect()  # a row a relation
    few = lambda n, x: x.longest is not None and x.longest <= FEW_LENGTH and x.values <= min(FEW_VALUES, FEW_SHARE * n)
    return {r.rel: r.n for r in rows}, {r.rel: frozenset(x.attr for x in r.attrs or () if few(r.n, x)) for r in rows}


def united(parts: list[DataFrame | None]) -> DataFrame | None:
    out = None
    for p in parts:
        if p is not None:
            out = p if out is None else out.unionByName(p)
    return out


class Index:
    """A built index; lookups go to the files, and for frequent tokens to the tables."""

    def __init__(self, catalog: Catalog, posted: DataFrame, stats: DataFrame, sizes: dict[str, int], buckets: int = BUCKETS, how: dict | None = None):
        self.catalog, self.postings, self.stats, self.sizes, self.buckets, self.how = catalog, posted, stats, sizes, buckets, how or {}

    @classmethod
    def build(cls, catalog: Catalog, path: str | None = None, buckets: int = BUCKETS, **how) -> Index:
        spark = catalog.spark
        path = path or shared_path(spark, "index")
        types = how.get("types", ("string",))
        texts = [r for r in sorted(catalog.tables) if catalog.text_attributes(r, types)]
        rows, few = measured_tables(catalog, types)
        spark.createDataFrame(sorted(rows.items()), "rel string, n long").coalesce(1).write.parquet(f"{path}/sizes")
        repeated = with_repeated_ids(catalog, texts)
        few = {r: few[r] if r not in repeated else frozenset() for r in texts}
        by_value = [(r, a) for r in texts for a in sorted(few[r])]
        values = stored(united([values_of(catalog, r, a) for r, a in by_value]), "values") if by_value else None
        counted = [term_stats(postings(catalog, r, buckets=buckets, **how)) if r in repeated else row_stats(catalog, r, buckets=buckets, few=few[r], **how) for r in texts]
        counted += [value_stats(values, r, a, buckets=buckets, **how) for r, a in by_value]
        united(counted).repartition("bucket").sortWithinPartitions("bucket", "tok").write.partitionBy("bucket").parquet(f"{path}/stats")
        stats = spark.read.schema(STATS).parquet(f"{path}/stats")
        often = stats.groupBy("rel", "tok").agg(F.sum("df").alias("df"))
        skip = {r: often.where((F.col("rel") == r) & (F.col("df") > SCAN_SHARE * rows[r])).select("tok") for r in texts}
        posted = [postings(catalog, r, buckets=buckets, skip=skip[r], few=few[r], **how) for r in texts]
        posted += [value_postings(catalog, values, r, a, skip[r], buckets=buckets, **how) for r, a in by_value]
        united(posted).repartition("bucket").sortWithinPartitions("bucket", "tok", "rel").write.partitionBy("bucket").parquet(f"{path}/postings")
        return cls.load(catalog, path, buckets, **how)

    @classmethod
    def load(cls, catalog: Catalog, path: str, buckets: int = BUCKETS, **how) -> Index:
        return cls(catalog, catalog.spark.read.schema(POSTINGS).parquet(f"{path}/postings"), catalog.spark.read.schema(STATS).parquet(f"{path}/stats"), {r.rel: r.n for r in catalog.spark.read.parquet(f"{path}/sizes").collect()}, buckets, how)

    def of_tokens(self, df: DataFrame, toks: set[str]) -> DataFrame:
        """The rows of some tokens; the buckets are folded to constants, so other partitions are not read."""
        return df.where(F.col("bucket").isin(*self._buckets(toks)) & F.col("tok").isin(*sorted(toks)))

    def _buckets(self, toks: set[str]) -> list[int]:
        ordered = sorted(toks)
        row = self.catalog.spark.range(1).select(*[bucket_of(F.lit(t), self.buckets).alias(f"b{i}") for i, t in enumerate(ordered)]).first()
        return sorted(set(row))

    def posted(self, toks: set[str], tables: set[str]) -> DataFrame:
        """The postings of some tokens in some tables; those of frequent tokens are made from the table."""
        rows = self.of_tokens(self.postings, toks).where(F.col("rel").isin(*sorted(tables)))
        often: dict[str, set[str]] = {}
        for r in self.of_tokens(self.stats, toks).where(F.col("rel").isin(*sorted(tables))).groupBy("rel", "tok").agg(F.sum("df").alias("df")).collect():  # tables times tokens
            if r.df > SCAN_SHARE * self.sizes[r.rel]:
                often.setdefault(r.rel, set()).add(r.tok)
        for rel, some in sorted(often.items()):
            made = postings(self.catalog, rel, buckets=self.buckets, only=some, **self.how).select(*rows.columns)
            rows = rows.where((F.col("rel") != rel) | ~F.col("tok").isin(*sorted(some))).unionByName(made)
        return rows

    def locate(self, terms: list[Term]) -> list[TermHit]:
        """Where each term is; one pruned read of the statistics for words, and of postings for phrases."""
        toks = {t for term in terms for t in term.tokens}
        found: dict[tuple[str, str, str], tuple[int, int]] = {}
        for r in self.of_tokens(self.stats, toks).collect():  # terms times attributes
            found[r.tok, r.rel, r.attr] = (r.occurrences, r.df)
        out = []
        for term in terms:
            if len(term.tokens) == 1:
                places = [(rel, attr, *n) for (tok, rel, attr), n in found.items() if tok == term.tokens[0]]
            else:
                common = set.intersection(*[{(rel, attr) for tok, rel, attr in found if tok == t} for t in term.tokens])
                places = []
                if common:
                    rows = self.phrase_rows(term, {rel for rel, _ in common}).where(F.concat_ws("\t", "rel", "attr").isin(*["\t".join(c) for c in common])).groupBy("rel", "attr").agg(F.sum("times").alias("o"), F.count("*").alias("n"))
                    places = [(r.rel, r.attr, r.o, r.n) for r in rows.collect()]
            for rel in sorted({p[0] for p in places} & set(self.catalog.graph.relations)):
                out.append(TermHit(term, rel, tuple(sorted((a, o, n) for r, a, o, n in places if r == rel)), self.sizes[rel]))
        return out

    def phrase_rows(self, term: Term, tables: set[str]) -> DataFrame:
        """rel, attr, rid, times: values that hold the tokens one after the other."""
        posted = self.posted(set(term.tokens), tables)
        held = posted.groupBy("rel", "attr", "rid").agg(F.map_from_entries(F.collect_list(F.struct("tok", "positions"))).alias("at")).where(F.size("at") == len(set(term.tokens)))
        starts = F.filter(F.element_at("at", term.tokens[0]), lambda p: self._follows(p, term))
        return held.select("rel", "attr", "rid", F.size(starts).alias("times")).where("times > 0")

    @staticmethod
    def _follows(p: Column, term: Term) -> Column:
        ok = F.lit(True)
        for i, t in enumerate(term.tokens[1:], 1):
            ok = ok & F.array_contains(F.element_at(F.col("at"), t), (p + i).cast("int"))
        return ok

    def ids(self, relation: str, term: Term) -> DataFrame:
        """rid of the rows of a relation that hold a term."""
        table = self.catalog.graph.relations[relation].table or relation
        rows = self.phrase_rows(term, {table}) if len(term.tokens) > 1 else self.posted(set(term.tokens), {table})
        return rows.select("rid").distinct()

    def seed_ids(self, relation: str, terms: list[Term]) -> DataFrame:
        """rid, term_bits: which of the terms each row holds."""
        out = None
        for i, t in enumerate(terms):
            part = self.ids(relation, t).withColumn("term_bits", F.lit(1 << i).cast("long"))
            out = part if out is None else out.unionByName(part)
        return out.groupBy("rid").agg(F.bit_or("term_bits").alias("term_bits"))

    def scan(self, relation: str, term: Term) -> Column:
        """The same as a predicate on the relation's own columns."""
        return holds([F.col(a) for a in self.catalog.text_attributes(relation)], term.tokens)

    def seed_rows(self, relation: str, terms: list[Term], hits: dict[tuple[Term, str], TermHit], where: str | None = None) -> DataFrame:
        """rid and join columns of the rows that hold all the terms: by the index, or by a scan if a term is frequent."""
        catalog = self.catalog
        base = catalog.base(relation)
        if where:
            base = base.where(where)
        rare = []
        for t in terms:
            hit = hits[t, relation]
            if hit.df > SCAN_SHARE * hit.rows:
                base = base.where(self.scan(relation, t))
            else:
                rare.append(t)
        rows = base.select(catalog.rid(relation).alias("rid"), *catalog.graph.link_columns(relation))
        for t in rare:
            ids = self.ids(relation, t)
            if self.sizes[self.catalog.graph.relations[relation].table or relation] >= sift.SIFT_FROM:
                rows = sift.sifted(rows, "rid", ids, "rid")
            rows = rows.join(ids, "rid", "left_semi")
        return rows
