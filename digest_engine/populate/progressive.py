"""Progressive population: seed trees by weight, then best-first over the schema, each shared join once."""

from __future__ import annotations

from pyspark.sql import functions as F

from digest_engine.populate.common import Context, Digest, States, assignments, core_join, finish, reached_by_each_term, unprefixed
from digest_engine.populate.frontier import Frontier
from digest_engine.storage import stored


def populate_progressive(ctx: Context, share_joins: bool = True) -> Digest:
    states = States(ctx)
    if ctx.and_mode == "reach":
        for g in ctx.schema.graphs:
            for r, df in reached_by_each_term(ctx, g).items():
                states.mark(r, df, g.sid)
        return finish(ctx, states.of)
    for g in sorted(ctx.schema.graphs, key=lambda g: g.tree.rank()):
        for given in assignments(g):
            wide, inside = core_join(ctx, g, given)
            wide = stored(wide, "joint") if len(inside) > 1 else wide
            for r in inside:
                states.mark(r, unprefixed(wide, r).distinct(), g.sid)
    frontier = Frontier(ctx.schema.graphs, share_joins)
    graphs = {g.sid: g for g in ctx.schema.graphs}
    while (step := frontier.next()) is not None:
        e, sids, forced = step
        # sids whose NOT terms taint the target differently cannot share its rows
        for group in _same_rows(ctx, graphs, e.dst, sids):
            source = states.of[e.src].withColumn("sids", ctx.marks.within(group)).where(ctx.marks.any())
            keys = source.select(*[F.col(c).alias(f"k__{i}") for i, c in enumerate(e.src_cols)], "sids").groupBy(*[f"k__{i}" for i in range(len(e.src_cols))]).agg(ctx.marks.merged())
            rows = ctx.rows(graphs[min(group)], e.dst)
            if ctx.large(e.dst):
                # the keys are read twice
                keys = stored(keys, "keys")
                rows = ctx.sifted(e.dst, rows, e.dst_cols, keys, ("k__0",))
            condition = F.lit(True)
            for i, c in enumerate(e.dst_cols):
                condition = condition & (rows[c] == keys[f"k__{i}"])
            got = rows.join(keys, condition).select(*rows.columns, "sids")
            ctx.report.joins += 1
            states.add(e.dst, got)
        ctx.report.trace.append((e.name, sorted(sids), forced))
        ctx.report.forced += forced
        ctx.report.deltas += bool(sids != frontier.sids[e] and not forced and share_joins)
        frontier.done(e, sids)
    return finish(ctx, states.of)


def _same_rows(ctx: Context, graphs, relation: str, sids: set[int]) -> list[set[int]]:
    clean = {s for s in sids if relation not in ctx.taint(graphs[s])}
    rest: dict[tuple, set[int]] = {}
    for s in sorted(sids - clean):
        rest.setdefault(ctx.taint_key(graphs[s]), set()).add(s)
    return ([clean] if clean else []) + list(rest.values())
