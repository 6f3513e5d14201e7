"""Baseline: for each grown graph one join over all its relations; results are split by relation and deduplicated."""

from __future__ import annotations

from pyspark.sql import functions as F

from digest_engine.populate.common import Context, Digest, States, assignments, core_join, finish, joined, reached_by_each_term, unprefixed
from digest_engine.storage import stored


def populate_per_tree(ctx: Context, count_duplicates: bool = False) -> Digest:
    states, produced = States(ctx), None
    for g in ctx.schema.graphs:
        if ctx.and_mode == "reach":
            for r, df in reached_by_each_term(ctx, g).items():
                states.mark(r, df, g.sid)
            continue
        for given in assignments(g):
            wide, inside = core_join(ctx, g, given)
            # a relation that several edges fill is joined once for each; names tell the copies apart
            copies = {r: [r] for r in inside}
            for e in g.outward():
                for i, name in enumerate(list(copies.get(e.src, ()))):
                    new = f"{e.dst}_by_{name}_{i}"
                    right = ctx.rows(g, e.dst)
                    if ctx.large(e.dst):
                        # what the join asks for is read twice
                        wide = stored(wide, "joint")
                        right = ctx.sifted(e.dst, right, e.dst_cols, wide, tuple(f"{name}__{c}" for c in e.src_cols))
                    wide = joined(ctx, wide, name, e.src_cols, right, new, e.dst_cols, "left")
                    copies.setdefault(e.dst, []).append(new)
            # every relation's rows come from it, so it is made once
            wide = stored(wide, "joint")
            for r, names in copies.items():
                for name in names:
                    rows = unprefixed(wide, name).where(F.col("rid").isNotNull())
                    if count_duplicates:
                        n = rows.select(F.lit(r).alias("rel"), "rid")
                        produced = n if produced is None else produced.unionByName(n)
                    states.mark(r, rows.distinct(), g.sid)
    if produced is not None:
        total = produced.groupBy("rel", "rid").count().agg(F.sum(F.col("count") - 1)).first()[0]
        ctx.report.duplicates = total or 0
    return finish(ctx, states.of)
