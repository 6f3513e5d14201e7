"""Row caps: rows of heavier trees first, then by row id, so that the same rows stay under any partitioning."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from digest_engine.populate.common import Context


def capped(ctx: Context, rids: dict[str, DataFrame]) -> dict[str, DataFrame]:
    c = ctx.constraints
    if c.max_rows_per_relation is None and c.max_rows_total is None:
        return rids
    weight = F.greatest(*[F.when(ctx.marks.has(g.sid), F.lit(g.tree.weight)).otherwise(F.lit(0.0)) for g in ctx.schema.graphs], F.lit(0.0))
    left = c.max_rows_total
    out = {}
    for r in [r for r in ctx.schema.relations if r in rids]:
        most = c.max_rows_per_relation
        if left is not None:
            n = rids[r].count()  # a total over relations needs their sizes
            most = min(left, n if most is None else most)
            left -= min(most, n)
        out[r] = rids[r].orderBy(weight.desc(), F.col("rid")).limit(most)
    return out
