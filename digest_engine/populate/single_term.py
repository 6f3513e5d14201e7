"""Predecessor for one term: rows by lists of join values instead of joins; a relation fed from several sides is
completed before anything is fetched from it."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from digest_engine.populate.common import Context, Digest, States, finish, semi
from digest_engine.populate.frontier import Frontier

#: Longer lists of values are not collected; a semi-join takes their place.
LONGEST_LIST = 10_000


def by_list(ctx: Context, rows: DataFrame, cols: tuple[str, ...], source: DataFrame, source_cols: tuple[str, ...], lists: str) -> DataFrame:
    ctx.report.selections += 1
    if lists == "collect" and len(cols) == 1:
        values = [r[0] for r in source.select(source_cols[0]).distinct().limit(LONGEST_LIST + 1).collect()]
        if len(values) <= LONGEST_LIST:
            return rows.where(F.col(cols[0]).isin([v for v in values if v is not None]))
    return semi(rows, cols, source, source_cols)


def populate_single_term(ctx: Context, lists: str = "semi") -> Digest:
    if lists not in ("collect", "semi"):
        raise ValueError(f"unknown kind of list {lists!r}")
    if any(len(g.positive) != 1 or g.negative for g in ctx.schema.graphs):
        raise ValueError("the single-term method takes one term and no NOT")
    states = States(ctx)
    for g in ctx.schema.graphs:
        states.mark(g.tree.root, ctx.seeds(g, g.tree.root, list(g.positive)), g.sid)
    frontier = Frontier(ctx.schema.graphs)
    while (step := frontier.next()) is not None:
        e, sids, _ = step
        for sid in sorted(sids):
            source = states.of[e.src].where(ctx.marks.has(sid))
            states.mark(e.dst, by_list(ctx, ctx.slim(e.dst), e.dst_cols, source, e.src_cols, lists), sid)
        frontier.done(e, sids)
    return finish(ctx, states.of)
