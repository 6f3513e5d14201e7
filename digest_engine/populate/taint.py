"""Rows that NOT terms reach: along paths of the answer's schema that visit each relation at most once.

Reached rows are kept as conditions on a relation's own columns (the stored distinct values that they match), not as
lists of row ids: the values are few and narrow, and no relation has to be sent by its row ids to test them.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame

from digest_engine.graph import JoinEdge
from digest_engine.populate.common import Context, Reached
from digest_engine.schema.expand import GrownGraph
from digest_engine.storage import stored


def spread(ctx: Context, edges: list[JoinEdge], starts: dict[str, DataFrame], rows: Callable[[str], DataFrame]) -> dict[str, list[Reached]]:
    """What all rows match that the starting rows reach, by relation; a row is reached if it matches one of them. A
    row-level join has no direction; paths with a common beginning share its steps."""
    links = {(e.src, e.dst, e.src_cols, e.dst_cols): e for x in edges for e in (x, x.reversed())}
    found: dict[str, dict[tuple[str, ...], DataFrame]] = {}

    def add(relation: str, cols: tuple[str, ...], keys: DataFrame) -> None:
        by = found.setdefault(relation, {})
        by[cols] = keys if cols not in by else by[cols].unionByName(keys).distinct()

    def walk(relation: str, df: DataFrame, seen: frozenset[str]) -> None:
        for e in [e for e in sorted(links.values()) if e.src == relation and e.dst not in seen]:
            ctx.report.joins += 1
            keys = Reached.values(df, e.src_cols)
            add(e.dst, e.dst_cols, keys)
            walk(e.dst, Reached(e.dst_cols, keys).among(rows(e.dst)), seen | {e.dst})

    for r in sorted(starts):
        add(r, ("rid",), Reached.values(starts[r], ("rid",)))
        walk(r, starts[r], frozenset([r]))
    return {r: [Reached(cols, keys) for cols, keys in by.items()] for r, by in found.items()}


def scope_of(ctx: Context, g: GrownGraph) -> tuple[list[JoinEdge], list[str]]:
    """The edges and relations along which a graph's NOT terms act: those of all graphs of its conjunct, as a row may
    be reached over one graph and be shown by another; in seed mode only the seed tree's."""
    if ctx.negation == "seed":
        return list(g.tree.edges), list(g.tree.relations)
    same = [h for h in ctx.schema.graphs if h.conjunct == g.conjunct]
    return sorted({e for h in same for e in h.edges}), list(dict.fromkeys(r for h in same for r in h.relations))


def tainted(ctx: Context, g: GrownGraph) -> dict[str, list[Reached]]:
    """For each relation what its rows match that hold a NOT term or join one transitively."""
    edges, relations = scope_of(ctx, g)
    out: dict[str, list[Reached]] = {}
    for t in g.negative:
        starts = {r: ctx.index.seed_rows(r, [t], ctx.hits) for r in relations if (t, r) in ctx.hits}
        for r, found in spread(ctx, edges, starts, ctx.slim).items():
            out.setdefault(r, []).extend(found)
    return out
