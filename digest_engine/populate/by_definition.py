"""The conditions on rows written out as SQL with EXISTS, tuple by tuple: an oracle for small tables.

It runs on the registered tables of any engine with the tokenising function given, so tests also run it in DuckDB.
"""

from __future__ import annotations

from digest_engine.catalog import Catalog
from digest_engine.graph import JoinEdge
from digest_engine.populate.common import assignments
from digest_engine.query.parser import Term
from digest_engine.schema.expand import DigestSchema, GrownGraph


def duckdb_tokens(column: str) -> str:
    return f"string_split_regex(lower({column}), '[^\\p{{L}}\\p{{N}}]+')"


def spark_tokens(column: str) -> str:
    return f"split(lower({column}), '[^\\\\p{{L}}\\\\p{{N}}]+')"


class Definition:
    def __init__(self, catalog: Catalog, schema: DigestSchema, dialect: str = "duckdb"):
        self.catalog, self.schema = catalog, schema
        self.tokens, self.contains, self.join_text = (duckdb_tokens, "list_contains", "array_to_string") if dialect == "duckdb" else (spark_tokens, "array_contains", "array_join")

    def holds(self, alias: str, relation: str, term: Term) -> str:
        tests = []
        for a in self.catalog.text_attributes(relation):
            toks = self.tokens(f"{alias}.{a}")
            if len(term.tokens) == 1:
                tests.append(f"{self.contains}({toks}, '{term.tokens[0]}')")
            else:
                tests.append(f"(' ' || {self.join_text}({toks}, ' ') || ' ') LIKE '% {' '.join(term.tokens)} %'")
        return f"coalesce({' OR '.join(tests)}, false)" if tests else "false"

    @staticmethod
    def on(e: JoinEdge, a: str, b: str) -> str:
        return " AND ".join(f"{a}.{x} = {b}.{y}" for x, y in zip(e.src_cols, e.dst_cols, strict=True))

    def tainted(self, g: GrownGraph, relation: str, alias: str, seen: tuple[str, ...] = ()) -> str:
        """The row holds a NOT term or joins, along a path through further relations, a row that does."""
        tests = [self.holds(alias, relation, t) for t in g.negative]
        same = [h for h in self.schema.graphs if h.conjunct == g.conjunct]
        for e in sorted({x for h in same for e in h.edges for x in (e, e.reversed())}):
            if e.src == relation and e.dst not in seen and e.dst != relation:
                inner = f"{alias}_{e.dst}"
                tests.append(f"EXISTS (SELECT 1 FROM {e.dst} {inner} WHERE {self.on(e, alias, inner)} AND ({self.tainted(g, e.dst, inner, (*seen, relation))}))")
        return " OR ".join(tests) if g.negative and tests else "false"

    def clean(self, g: GrownGraph, relation: str, alias: str) -> str:
        return f"NOT ({self.tainted(g, relation, alias)})" if g.negative else "true"

    def core_row(self, g: GrownGraph, relation: str, alias: str) -> str:
        """The row takes part in a joint row of the core in which every positive term has its seed."""
        _, edges = g.core()
        tests = []
        for given in assignments(g):
            def part(r: str, a: str, came: str | None) -> str:
                conditions = [self.clean(g, r, a), *(self.holds(a, r, t) for t in given.get(r, ()))]
                for e in edges:
                    for x in (e, e.reversed()):
                        if x.src == r and x.dst != came:
                            b = f"{a}_{x.dst}"
                            conditions.append(f"EXISTS (SELECT 1 FROM {x.dst} {b} WHERE {self.on(x, a, b)} AND {part(x.dst, b, r)})")
                return " AND ".join(conditions)
            tests.append(f"({part(relation, alias, None)})")
        return " OR ".join(tests) or "false"

    def in_graph(self, g: GrownGraph, relation: str, alias: str) -> str:
        start, edges = g.core()
        if relation in {start, *(r for e in edges for r in (e.src, e.dst))}:
            return f"({self.core_row(g, relation, alias)})"
        tests = []
        for e in g.outward():
            if e.dst == relation:
                b = f"{alias}_{e.src}"
                tests.append(f"EXISTS (SELECT 1 FROM {e.src} {b} WHERE {self.on(e, b, alias)} AND {self.in_graph(g, e.src, b)})")
        return f"({self.clean(g, relation, alias)} AND ({' OR '.join(tests) or 'false'}))"

    def keys_sql(self) -> str:
        """rel, key1, key2, n of the whole digest."""
        parts = []
        for r in sorted(self.schema.relations):
            key = self.catalog.graph.relations[r].key
            key2 = f"CAST(t.{key[1]} AS BIGINT)" if len(key) > 1 else "CAST(NULL AS BIGINT)"
            where = " OR ".join(self.in_graph(g, r, "t") for g in self.schema.graphs if r in g.relations)
            parts.append(f"SELECT '{r}' AS rel, CAST(t.{key[0]} AS BIGINT) AS key1, {key2} AS key2, count(*) AS n FROM {r} t WHERE {where} GROUP BY 1, 2, 3")
        return "\nUNION ALL\n".join(parts)
