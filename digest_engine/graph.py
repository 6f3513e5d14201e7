"""The weighted schema graph: relation nodes, projection edges and directed join edges."""

from __future__ import annotations

from collections import deque
from collections.abc import Iterable, Mapping
from dataclasses import dataclass, field, replace

from pyspark.sql import DataFrame, SparkSession

Weights = Mapping[tuple[str, str], float]


@dataclass(frozen=True, order=True)
class JoinEdge:
    src: str
    dst: str
    src_cols: tuple[str, ...]
    dst_cols: tuple[str, ...]
    weight: float

    def reversed(self) -> JoinEdge:
        return JoinEdge(self.dst, self.src, self.dst_cols, self.src_cols, self.weight)

    @property
    def name(self) -> str:
        return f"{self.src}->{self.dst}"


@dataclass(frozen=True, order=True)
class ProjectionEdge:
    relation: str
    attribute: str
    weight: float


@dataclass(frozen=True)
class Relation:
    """A relation node: its table, the columns that identify a row, and its attributes."""

    name: str
    key: tuple[str, ...]
    attributes: tuple[str, ...] = ()
    table: str = ""


@dataclass
class SchemaGraph:
    relations: dict[str, Relation]
    joins: list[JoinEdge]
    projections: list[ProjectionEdge] = field(default_factory=list)

    def __post_init__(self) -> None:
        for x in (*self.joins, *self.projections):
            if not 0 < x.weight <= 1:
                raise ValueError(f"a weight must lie in (0, 1]: {x}")
        self._out: dict[str, list[JoinEdge]] = {r: [] for r in self.relations}
        for e in sorted(self.joins):
            if e.src not in self.relations or e.dst not in self.relations:
                raise ValueError(f"an edge between unknown relations: {e.name}")
            self._out[e.src].append(e)

    def __len__(self) -> int:
        return len(self.relations)

    def out_edges(self, relation: str) -> list[JoinEdge]:
        return self._out[relation]

    def link_columns(self, relation: str) -> list[str]:
        """The columns of a relation that any join edge uses."""
        cols = {c for e in self.joins for r, cs in ((e.src, e.src_cols), (e.dst, e.dst_cols)) if r == relation for c in cs}
        return sorted(cols)

    def attributes(self, relation: str) -> list[ProjectionEdge]:
        return sorted((p for p in self.projections if p.relation == relation), key=lambda p: (-p.weight, p.attribute))

    def with_weights(self, overlay: Weights, others: float | None = None) -> SchemaGraph:
        """The same graph under another weight profile: given (src, dst) weights, and optionally one for all others."""
        joins = [replace(e, weight=overlay.get((e.src, e.dst), e.weight if others is None else others)) for e in self.joins]
        return SchemaGraph(self.relations, joins, self.projections)

    def best_paths(self, source: str, compose: str = "product", most_joins: int | None = None) -> dict[str, tuple[float, int]]:
        """The weight and joins of the best path to every relation that can be reached; the source has (1, 0)."""
        combine = composer(compose)
        best: dict[str, tuple[float, int]] = {source: (1.0, 0)}
        limit = len(self) if most_joins is None else most_joins
        frontier = {source}
        # each round adds a join, so that a limit on joins and weights that only fall are both respected
        layer = {source: 1.0}
        for hops in range(1, limit + 1):
            fresh: dict[str, float] = {}
            for r in sorted(frontier):
                for e in self.out_edges(r):
                    w = combine(layer[r], e.weight)
                    if w > fresh.get(e.dst, 0.0):
                        fresh[e.dst] = w
            frontier = {r for r, w in fresh.items() if w > best.get(r, (0.0, 0))[0] + 1e-15}
            for r in frontier:
                best[r] = (fresh[r], hops)
            layer = fresh
            if not frontier:
                break
        return best

    def edges_df(self, spark: SparkSession) -> DataFrame:
        rows = [(e.src, e.dst, ",".join(e.src_cols), ",".join(e.dst_cols), e.weight) for e in sorted(self.joins)]
        return spark.createDataFrame(rows, "src string, dst string, src_cols string, dst_cols string, weight double")

    def attrs_df(self, spark: SparkSession) -> DataFrame:
        return spark.createDataFrame([(p.relation, p.attribute, p.weight) for p in sorted(self.projections)], "rel string, attr string, weight double")


def composer(compose: str):
    """How weights combine along a path; both choices never rise when an edge is added."""
    if compose == "product":
        return lambda a, b: a * b
    if compose == "min":
        return min
    raise ValueError(f"weights combine by 'product' or 'min', which never rise; not by {compose!r}")


#: Links of the given tables: child, its columns, parent, its columns, weight child to parent, weight parent to child.
LINKS = (
    ("lineitem", "l_orderkey", "orders", "o_orderkey", 0.95, 0.80),
    ("lineitem", "l_partkey", "part", "p_partkey", 0.90, 0.70),
    ("lineitem", "l_suppkey", "supplier", "s_suppkey", 0.85, 0.60),
    ("orders", "o_custkey", "customer", "c_custkey", 0.90, 0.75),
    ("customer", "c_nationkey", "nation", "n_nationkey", 0.80, 0.55),
    ("supplier", "s_nationkey", "nation", "n_nationkey", 0.80, 0.50),
    ("nation", "n_regionkey", "region", "r_regionkey", 0.85, 0.65),
    ("events", "user_id", "customer", "c_custkey", 0.85, 0.45),
    ("labels", "doc_id", "documents", "doc_id", 0.90, 0.80),
)
#: A link by equal numbers only, off unless asked for.
SOFT_LINKS = (("embeddings", "vec_id", "documents", "doc_id", 0.60, 0.40),)
#: What identifies a row. lineitem has no key; these columns were distinct at every size, which row_id_report checks.
KEYS = {
    "region": ("r_regionkey",),
    "nation": ("n_nationkey",),
    "customer": ("c_custkey",),
    "supplier": ("s_suppkey",),
    "part": ("p_partkey",),
    "orders": ("o_orderkey",),
    "lineitem": ("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_extendedprice", "l_shipdate"),
    "events": ("event_id",),
    "documents": ("doc_id",),
    "embeddings": ("vec_id",),
    "pages": ("page_id",),
    "benchmark": ("item_id",),
    "labels": ("doc_id",),
    "conversations": ("conv_id", "turn"),
}
#: Projection weights by kind of attribute.
NAMES = frozenset("r_name n_name c_name s_name p_name c_mktsegment p_brand p_type o_orderstatus o_orderpriority event_type lang source role".split())
MEASURES = frozenset("c_acctbal s_acctbal o_totalprice p_retailprice p_size l_quantity l_extendedprice value n_chars quality toxic".split())
DATES = frozenset("o_orderdate l_shipdate ts".split())
FLAGS = frozenset("l_returnflag l_linestatus l_discount l_tax".split())


def attribute_weight(attribute: str) -> float:
    return 0.9 if attribute in NAMES else 0.6 if attribute in MEASURES else 0.5 if attribute in DATES else 0.4 if attribute in FLAGS else 0.3


def graph_of(columns: Mapping[str, Iterable[str]], soft_links: bool = False) -> SchemaGraph:
    """The graph of the given tables under the default weights, for the tables present."""
    links = [x for x in (*LINKS, *(SOFT_LINKS if soft_links else ())) if x[0] in columns and x[2] in columns]
    joins = []
    for child, c, parent, p, up, down in links:
        joins += [JoinEdge(child, parent, (c,), (p,), up), JoinEdge(parent, child, (p,), (c,), down)]
    relations = {r: Relation(r, KEYS[r], tuple(cols), r) for r, cols in columns.items()}
    linked = {(e.src, c) for e in joins for c in e.src_cols}
    shown = [ProjectionEdge(r, a, attribute_weight(a)) for r, x in relations.items() for a in x.attributes if (r, a) not in linked and a not in x.key[: 1 if r != "lineitem" else 4]]
    return SchemaGraph(relations, joins, shown)


#: Weight profiles as overlays: (changed weights, weight of all others or None).
PROFILES: dict[str, tuple[Weights, float | None]] = {
    "default": ({}, None),
    "flat": ({}, 0.8),
    "sales": ({("nation", "supplier"): 0.20}, None),
    "ring": ({(a, b): 0.9 for a, b in (("customer", "nation"), ("nation", "supplier"), ("supplier", "lineitem"), ("lineitem", "orders"), ("orders", "customer"))}, 0.1),
}

SALES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events")


def clone_graph(graph: SchemaGraph, n: int, glue: float = 0.5) -> SchemaGraph:
    """n relation nodes: copies of the sales component, each hung under the one before, cut in breadth-first order."""
    base = [r for r in SALES if r in graph.relations]
    copies = -(-n // len(base)) + 1
    tag = lambda r, i: r if i == 0 else f"{r}_{i}"
    relations, joins = {}, []
    for i in range(copies):
        for r in base:
            relations[tag(r, i)] = replace(graph.relations[r], name=tag(r, i))
        joins += [replace(e, src=tag(e.src, i), dst=tag(e.dst, i)) for e in graph.joins if e.src in base and e.dst in base]
        if i:
            joins += [JoinEdge(tag("region", i), tag("nation", i - 1), ("r_regionkey",), ("n_regionkey",), glue), JoinEdge(tag("nation", i - 1), tag("region", i), ("n_regionkey",), ("r_regionkey",), glue)]
    whole = SchemaGraph(relations, joins)
    seen, queue = ["orders"], deque(["orders"])
    while queue:
        for e in whole.out_edges(queue.popleft()):
            if e.dst not in seen:
                seen.append(e.dst)
                queue.append(e.dst)
    keep = set(seen[:n])
    return SchemaGraph({r: relations[r] for r in seen[:n]}, [e for e in joins if e.src in keep and e.dst in keep], [replace(p, relation=tag(p.relation, i)) for i in range(copies) for p in graph.projections if tag(p.relation, i) in keep])
